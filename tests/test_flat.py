"""Flat trees by native distances, and queries that were cut by disk or time, against their SQL."""

import random
import re

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

from treesim import queries
from treesim.functions import branches, encode, matching, ted
from treesim.operators import apps, bounds, flat, join, search
from treesim.plans import cascade
from treesim.sources import markup, tables

from .brute import random_tree


def answers(spark, sf_dir, name):
    con = duckdb.connect()
    for t in ("orders", "lineitem", "events", "part", "documents", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf_dir}/{t}.parquet'")
    got = queries.queries()[name](spark, sf_dir)
    want = con.execute(f"SELECT {', '.join(got.columns)} FROM ({queries.oracle_sql()[name]})").fetchall()
    return sorted(tuple(r) for r in got.collect()), sorted(want)


def test_native_distances_are_edit_distances(spark, small):
    t = bounds.profiles(tables.flat_order_trees(spark, small).filter("tree_id < 200")).cache()
    for bound in ("none", "branch", "histogram"):
        sets = flat.flat(t.filter("tree_id % 7 = 0"), t, bound)
        got = {(r[0], r[1]): r[2:] for r in sets.pairs().select("q.tree_id", "t.tree_id", flat.distance(), flat.distance(1), sets.bound(bound)).collect()}
        known = {r.tree_id: (r.label, r.size, r.depth) for r in t.collect()}
        for (a, b), (whole, cut, low) in got.items():
            exact = ted.edit_distance(known[a], known[b])
            assert (whole, cut) == (exact, min(exact, 2)) and low <= exact
        native = bounds.pairs(t.filter("tree_id % 7 = 0"), t).select("q.tree_id", "t.tree_id", bounds.bound_column(bound)).collect()
        assert all(got[r[0], r[1]][2] == r[2] for r in native)


def test_other_trees_are_not_taken_for_flat(spark):
    t = markup.bracket_trees(spark.createDataFrame([(1, "a(b,c)"), (2, "a(b(c))"), (3, "x(b,c)"), (4, "a(bb,c)"), (5, "a")], "i long, t string"), "i", "t")
    some = lambda *ids: bounds.profiles(t.filter(F.col("tree_id").isin(*ids)))
    assert flat.flat(some(1), some(1, 5)) is not None
    assert all(flat.flat(some(1), some(1, i)) is None for i in (2, 3, 4))


def test_pairs_of_flat_trees_are_not_shuffled(spark, small):
    t = bounds.profiles(tables.flat_order_trees(spark, small).filter("tree_id < 200"))
    assert cascade.exchanges(flat.flat(t, t).pairs().select(flat.distance())) == 1  # that of the trees
    assert rows_of(search.range_search(t, t, 1, "none")) == rows_of(search.range_search(t, t, 1, "branch"))


def rows_of(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("name", ["flat_edit_distance", "flat_result_pct", "flat_distance_distribution", "flat_knn_k5_none", "flat_knn_k20", "flat_knn_k5_histogram", "flat_range_tau2", "flat_range_tau1_histogram", "flat_self_join_tau1", "user_positional_range1_post"])
def test_against_sql(spark, small, name):
    got, want = answers(spark, small, name)
    assert got == want


def test_whole_distances_leave_no_pairs_behind(spark, small, monkeypatch):
    """Pairs went to the disk to be dealt out: now no row with two trees is."""
    monkeypatch.setattr(search, "verified", None)
    assert queries.queries()["flat_edit_distance"](spark, small).count() > 0


@pytest.mark.parametrize("tau", [1, 2])
def test_joins_of_flat_trees_by_deletions(spark, small, monkeypatch, tau):
    monkeypatch.setattr(join, "candidate_ids", None)
    t = bounds.profiles(tables.flat_order_trees(spark, small).filter("tree_id < 300")).cache()
    every = bounds.pairs(t, t).filter("q.tree_id < t.tree_id").select("q.tree_id", "t.tree_id", bounds.edit_distance(tau).alias("dist")).filter(F.col("dist") <= tau)
    assert rows_of(join.self_join(t, tau)) == rows_of(every)


def test_users_of_one_kind_are_worked_on_once(spark, small, tmp_path):
    """As many pairs for three copies of the users as for one, and three times the counts."""
    e = spark.read.parquet(f"{small}/events.parquet")
    copies = [e.withColumns({"user_id": F.col("user_id") + 50_000 * i, "event_id": F.col("event_id") + 10**9 * i}) for i in range(3)]
    copies[0].union(copies[1]).union(copies[2]).write.parquet(f"{tmp_path}/events.parquet")
    _, reps, _ = queries._kinds(tables.user_day_trees(spark, str(tmp_path)), bounds.profiles)
    assert reps.count() <= e.select("user_id").distinct().count()
    one, three = (queries.queries()["user_positional_range1_pre"](spark, d).filter("query_id < 50000") for d in (small, str(tmp_path)))
    assert rows_of(three) == sorted((q, v, 3 * n) for q, v, n in rows_of(one))


def test_groups_make_kinds_once(spark, small, monkeypatch):
    from treesim.functions import branches
    from treesim.operators import apps
    from treesim.plans import scratch

    made = []
    monkeypatch.setattr(join, "representatives", None)  # that of the join
    monkeypatch.setattr(apps, "materialise", lambda d, name: made.append(d.columns) or scratch.materialise(d, name))
    t = branches.vectors(tables.document_trees(spark, small).filter("n < 40"))
    groups = {r.tree_id: r.cluster for r in apps.groups_of(t, 1).collect()}
    assert {r.tree_id for r in apps.deduplicate(t, 1).collect()} == {t for t, c in groups.items() if t == c}
    assert len(groups) == t.count() and not any("ht" in columns for columns in made)


def test_letters_of_orders(spark, tmp_path):
    """Repeated orders and line numbers, orders without lines and lines without order, and orders longer than a batch."""
    spark.createDataFrame([(i,) for i in (1, 1, 2, 4, 5, None)], "o_orderkey long").write.parquet(f"{tmp_path}/orders.parquet")
    rows = [(1, 2, 1, "A", "O"), (1, 1, 9, "N", "F"), (1, 1, 3, None, None), (3, 1, 1, "A", "F"), (None, 1, 1, "A", "F"), (4, None, 1, "R", "F"), (4, 1, 1, "A", "F")]
    rows += [(5, i, 1, "A" if i % 3 else "N", "F" if i % 2 else "O") for i in range(100)]
    lines = spark.createDataFrame(rows, "l_orderkey long, l_linenumber int, l_partkey int, l_returnflag string, l_linestatus string")
    lines.withColumns({"l_suppkey": F.lit(1), "l_extendedprice": F.lit(1.0), "l_quantity": F.lit(1.0), "l_shipdate": F.lit("1998-01-01").cast("date")}).write.parquet(f"{tmp_path}/lineitem.parquet")
    want = {1: "fcb", 4: "ea", 5: "".join("abcdef"[(0 if i % 3 else 2) + (i % 2 == 0)] for i in range(100))}
    for most in ("7", "10000"):
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", most)
        try:
            assert {r.tree_id: r.s for r in tables.flat_order_letters(spark, str(tmp_path)).collect()} == want
        finally:
            spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")


@pytest.mark.parametrize("name", ["flat_range_tau1", "flat_range_tau1_branch", "flat_range_tau1_optimistic", "flat_range_tau1_none", "flat_range_tau1_size", "flat_knn_k5", "flat_knn_k5_branch"])
def test_only_kinds_are_grown(spark, small, monkeypatch, name):
    """Trees of all orders went to the disk and were told apart by digests: now they are letters until one of each kind is grown."""
    sizes = []
    grown = tables.flat_trees
    monkeypatch.setattr(tables, "flat_trees", lambda letters: sizes.append(letters.count()) or grown(letters))
    got, want = answers(spark, small, name)
    assert got == want
    assert sizes == [tables.flat_order_letters(spark, small).select("s").distinct().count()]


def test_native_distance_within_a_column(spark, small):
    t = bounds.profiles(tables.flat_order_trees(spark, small).filter("tree_id < 60")).withColumn("radius", F.col("tree_id").cast("int") % 4)
    p = flat.flat(t, t, keep=("radius",)).pairs().select(flat.distance().alias("d"), flat.distance("q.radius").alias("cut"), F.col("q.radius").alias("r"))
    assert all(x.cut == min(x.d, x.r + 1) for x in p.collect())


def test_outlines_of_one_kind_are_searched_once(spark, small, monkeypatch):
    """Every labelled document was a tree of its own, and bags of all pairs were intersected."""
    sizes = []
    knn = search.knn_search
    monkeypatch.setattr(search, "knn_search", lambda some, reps, k: sizes.append((some.count(), reps.count())) or knn(some, reps, k))
    got, want = answers(spark, small, "knn_classify_documents")
    assert got == want and got
    known = tables.document_letters(spark, small).join(tables.table(spark, small, "labels").select(F.col("doc_id").alias("tree_id")), "tree_id", "left_semi")
    assert sizes == [tuple(known.filter(c).select("s").distinct().count() for c in ("tree_id % 50 = 0", "tree_id % 50 <> 0"))]


@pytest.mark.parametrize("most", [1, 512])
def test_optimistic_rounds_lose_nothing(spark, small, monkeypatch, most):
    monkeypatch.setattr(flat, "MOST_TOKENS", most)  # bags as arrays, as bits
    t = bounds.profiles(tables.flat_order_trees(spark, small).filter("tree_id < 250")).cache()
    some = t.filter("tree_id % 9 = 0")
    assert rows_of(search.knn_search(some, t, 7)) == rows_of(search.sequential_knn(some, t, 7))


RANGES = ["flat_range_tau1_branch", "flat_range_tau1_optimistic", "flat_range_tau1_histogram", "flat_range_tau1_none", "flat_range_tau1_size", "flat_range_tau2"]


@pytest.mark.parametrize("name", RANGES)
def test_ranges_do_not_pair_all_kinds(spark, small, monkeypatch, name):
    """Every asked kind met every kind of like size, or every kind at all."""
    monkeypatch.setattr(flat.Flat, "pairs", None)
    got, want = answers(spark, small, name)
    assert got == want and got


@pytest.mark.parametrize("tau, short, bound", [(1, 32, "histogram"), (2, 5, "branch")])
def test_ranges_by_deletions_lose_nothing(spark, small, monkeypatch, tau, short, bound):
    """With longer trees among them, queries in blocks, no leaves at all and ids that repeat."""
    monkeypatch.setattr(flat, "MOST_VARIANTS", 100)
    monkeypatch.setattr(flat, "SHORT", short)
    t = tables.flat_order_letters(spark, small).filter("tree_id < 120")
    t = bounds.profiles(tables.flat_trees(t.union(t.filter("tree_id < 9"))))
    bare = bounds.profiles(markup.bracket_trees(spark.createDataFrame([(901, "O"), (902, "O(a)"), (903, "O(a,a)")], "i long, t string"), "i", "t"))
    t = t.unionByName(bare).cache()
    some = t.filter("tree_id % 15 = 0 or tree_id > 900 or tree_id < 9")
    want = rows_of(search.sequential_range(some, t, tau))
    assert rows_of(search.range_search(some, t, tau, bound)) == want


def test_counts_of_distances_by_tries(spark, monkeypatch):
    """At 0.1 GB a row for each query and distance left every task."""
    monkeypatch.setattr(flat, "MOST_QUERIES", 9)
    monkeypatch.setattr(flat, "MOST_CELLS", 64)
    words = ["", "a", "b", "ab", "ba", "aab", "abcabc", "fedcba", "aaaaaaaaaa", "é\U0001f600x", "abcdefabcdefabcdef", "z" * 300]
    sides = [spark.createDataFrame([(w, 1 + (i * k) % 4) for i, w in enumerate(words)], "s string, held long").repartition(3) for k in (1, 3)]
    one, two = (d.toDF(x, y) for d, x, y in zip(sides, ("a", "b"), ("m", "n"), strict=True))
    want = one.crossJoin(two).groupBy(F.levenshtein("a", "b").cast("long").alias("value")).agg(F.sum(F.col("m") * F.col("n")).alias("pairs"))
    assert rows_of(flat.distance_counts(*sides)) == rows_of(want)
    none = sides[0].filter("held < 0")
    assert rows_of(flat.distance_counts(none, sides[1])) == rows_of(flat.distance_counts(sides[0], none)) == []


def test_distribution_needs_no_counts_of_queries(spark, small, monkeypatch):
    monkeypatch.setattr(queries, "flat_edit_distance", None)
    got, want = answers(spark, small, "flat_distance_distribution")
    assert got == want and got


@pytest.mark.parametrize("name", ["qgram_filter_parts", "qgram_positional_parts"])
def test_members_of_equal_strings_are_not_broadcast(spark, small, name):
    """A table of few names is a small file, whatever its rows: it was broadcast, twice."""
    plan = queries.queries()[name](spark, small)._jdf.queryExecution().executedPlan().toString()
    top = [line for line in plan.splitlines() if "Join" in line][:2]
    assert len(top) == 2 and all("SortMergeJoin" in line for line in top)
    got, want = answers(spark, small, name)
    assert got == want and got


def test_codes_are_the_trees_of_documents(spark, tmp_path):
    """Words went through the shuffle as strings. With ids that repeat, all kinds of white space, no text at all and long lines."""
    texts = [(1, "a bb\tccc\x0bdddd\r\n\n  eé日本語語語 \x0c"), (1, "again"), (2, None), (3, ""), (4, "w " * 900 + "\nlast one"), (5, "\n"), (6, " x y zzzzzzzzzzzzzzzzzzzzzzzzz"), (7, "a bb\r\nccc")]
    spark.createDataFrame(texts, "doc_id long, text string").coalesce(1).write.parquet(f"{tmp_path}/documents.parquet")
    want = {}
    for i, text in texts:
        lines = [["w%d" % min(len(w) // 3, 5) for w in re.split(r"[ \t\n\x0b\f\r]+", line) if w] for line in (text or "").split("\n")]
        want.setdefault(i, []).extend((k, j, ["line", *line[j : j + 400]]) for k, line in enumerate(lines) for j in range(0, max(len(line), 1), 400))
    want = {i: ["document", *(x for *_, piece in sorted(pieces) for x in piece)] for i, pieces in want.items()}
    got = tables.document_trees(spark, str(tmp_path)).collect()
    assert {r.tree_id: r.label for r in got} == want
    assert all(r.depth == [0 if x == "document" else 1 if x == "line" else 2 for x in r.label] and len(r.label) == r.n for r in got)
    assert {r.tree_id: 1 + len(r.s) for r in tables.document_codes(spark, str(tmp_path)).collect()} == {i: len(x) for i, x in want.items()}


def test_distances_up_to_one_need_no_table():
    rng = random.Random(5)
    trees = [random_tree(rng.randint(1, 6), "ab", rng)[2:] for _ in range(150)]
    trees = [(t[0], t[2], t[3]) for t in trees]
    pairs = [(a, b) for a in trees[:60] for b in trees]
    for limit in (0, 1):
        assert list(ted.edit_distances(pairs, limits=[limit] * len(pairs))) == [min(ted.edit_distance(a, b), limit + 1) for a, b in pairs]


@pytest.mark.parametrize("pieces", [2, 16])
def test_trees_within_one_edit_meet_by_their_labels(spark, monkeypatch, pieces):
    """Every token of every tree was shuffled, several times."""
    monkeypatch.setattr(join, "candidate_ids", None)
    monkeypatch.setattr(join, "PIECES", pieces)
    rng = random.Random(3)
    rows = list({(tuple(t[2]), tuple(t[5])): t for t in (random_tree(rng.randint(1, 7), "ab", rng) for _ in range(220))}.values())
    t = bounds.profiles(spark.createDataFrame([(i, *r[1:]) for i, r in enumerate(rows)], encode.TREE)).cache()
    every = bounds.pairs(t, t).filter("q.tree_id < t.tree_id").select("q.tree_id", "t.tree_id", bounds.edit_distance(1).alias("dist")).filter(F.col("dist") <= 1)
    assert rows_of(join.self_join(t, 1)) == rows_of(every)


@pytest.mark.parametrize("name", ["document_near_copies", "document_cleansing"])
def test_only_documents_that_meet_are_grown(spark, small, monkeypatch, name):
    """Trees and vectors of all documents were written, and shuffled."""
    sizes = []
    grown = tables.coded_trees
    monkeypatch.setattr(tables, "coded_trees", lambda codes: sizes.append(codes.count()) or grown(codes))
    got = queries.queries()[name](spark, small)
    t = grown(tables.document_codes(spark, small))
    groups = apps.groups_of(branches.vectors(t), 1)
    if name == "document_near_copies":
        assert rows_of(got) == rows_of(groups)
    else:
        assert sorted(r.doc_id for r in got.collect()) == sorted(r.tree_id for r in groups.collect() if r.tree_id == r.cluster)
    assert len(sizes) == 1 and sizes[0] < t.count()


@pytest.mark.parametrize("name", ["flat_edit_distance", "flat_result_pct", "flat_knn_k5_none"])
def test_exact_distances_of_all_come_from_tries(spark, small, monkeypatch, name):
    """Every pair was a row, whose distance was worked out by itself."""
    monkeypatch.setattr(flat.Flat, "pairs", None)
    monkeypatch.setattr(flat, "MOST_CELLS", 4000)  # queries in blocks
    got, want = answers(spark, small, name)
    assert got == want and got


def test_counts_and_pairs_by_tries(spark):
    words = ["", "a", "b", "ab", "ba", "aab", "abcabc", "fedcba", "aaaaaaaaaa", "é\U0001f600x", "ab", "z" * 40]
    t = spark.createDataFrame([(i, 1 + len(w), w, 1 + i % 3, i % 4) for i, w in enumerate(words)], "tree_id long, n int, s string, copies long, radius int").repartition(3)
    sets = flat.Flat(t.filter("tree_id % 2 = 0"), t, {})
    every = sets.pairs().select(F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id"), flat.distance().alias("dist"), "t.copies", "q.radius")
    assert rows_of(flat.query_counts(sets, "copies")) == rows_of(every.groupBy("query_id", F.col("dist").cast("long")).agg(F.sum("copies")))
    assert rows_of(flat.within(sets.queries, t, "radius")) == rows_of(every.filter("dist <= radius").select("query_id", "tree_id", "dist"))


@pytest.mark.parametrize("name", [f"user_positional_range1_{m}" for m in ("pre", "post", "relaxed")])
def test_positional_distances_of_all_are_not_pairs(spark, small, monkeypatch, name):
    """Every pair of users was a row, matched by a loop."""
    monkeypatch.setattr(bounds, "pairs", None)
    got, want = answers(spark, small, name)
    assert got == want and got


def test_matching_by_bits(monkeypatch):
    monkeypatch.setattr(matching, "SPACE", 1 << 9)  # shelves of few trees
    rng = random.Random(2)

    def vector(n, branches):
        post = rng.sample(range(1, n + 1), n)
        return [np.array(x, np.int64) for x in zip(*sorted((rng.randrange(-branches, branches), i + 1, post[i]) for i in range(n)), strict=True)]

    trees = [vector(rng.randint(1, 30), rng.choice([1, 2, 6])) for _ in range(130)]
    groups = [matching.groups(*(x.tolist() for x in t)) for t in trees]
    for reach in (0, 1, 3):
        for mode in ("pre", "post", "relaxed"):
            for i in range(0, 130, 13):
                got = [d for *_, both in matching.shelves(*map(list, zip(*trees, strict=True))) for d in matching.shelf_distances(*trees[i], both, reach, mode)]
                assert got == [matching.positional_distance(groups[i], len(trees[i][0]), groups[j], len(trees[j][0]), reach, mode) for j in range(130)]

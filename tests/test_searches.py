"""Builders, index, searches, joins, applications and plans on Spark, against sequential truth."""

import pytest
from pyspark.sql import functions as F

from treesim import sqlapi, workloads
from treesim.functions import branches, encode, histograms
from treesim.operators import apps, bounds, index, join, metrics, relational, search, strings
from treesim.operators.components import components
from treesim.plans import cascade
from treesim.sources import markup, tables
from treesim.sources.synthetic import Shape, synthetic_trees

from . import brute


@pytest.fixture(scope="module")
def synthetic(spark):
    return bounds.profiles(synthetic_trees(spark, Shape(size=14, labels=4), 80, 6)).cache()


@pytest.fixture(scope="module")
def asked(synthetic):
    return synthetic.filter("tree_id % 20 = 3").cache()


def rows(df):
    return sorted(tuple(r) for r in df.collect())


def golden(spark):
    return markup.bracket_trees(spark.createDataFrame([(1, "a(b(c,d),b(c,d),e)"), (2, "a(b(c,d,b(e)),c,d,e)")], "i long, t string"), "i", "t")


def test_golden_branches_and_postings(spark):
    got = rows(branches.branches(golden(spark)).select("tree_id", "pre", "post", F.array_join("branch", ",")))
    assert got[:8] == [(1, 1, 8, "a,b,"), (1, 2, 3, "b,c,b"), (1, 3, 1, "c,,d"), (1, 4, 2, "d,,"), (1, 5, 6, "b,c,e"), (1, 6, 4, "c,,d"), (1, 7, 5, "d,,"), (1, 8, 7, "e,,")]
    p = index.inverted_file(index.branch_rows(golden(spark)))
    v = index.vectors_from_postings(p)
    assert rows(v.select("tree_id", "n")) == [(1, 8), (2, 9)]
    assert all(list(e.pre) == sorted(e.pre) and list(e.post) == sorted(e.post) and e.cnt == len(e.pre) for r in v.collect() for e in r.vector)
    assert rows(v.select("tree_id", F.inline("vector")).select("tree_id", "branch", "cnt")) == rows(index.branch_vectors(index.branch_rows(golden(spark))))
    assert rows(index.branch_distance(index.branch_rows(golden(spark)).filter("tree_id = 1"), index.branch_rows(golden(spark)).filter("tree_id = 2"))) == [(1, 2, 9)]
    assert index.index_size(p).first()["entries"] == 17


def test_golden_bounds(spark):
    for q, want in ((1, 1), (2, 9), (3, 15), (4, 15)):
        p = bounds.profiles(golden(spark), q)
        r = bounds.pairs(p.filter("tree_id = 1"), p.filter("tree_id = 2")).select(bounds.branch_distance(), histograms.distance("height"), histograms.distance("fanout"), histograms.distance("label"), bounds.edit_distance()).first()
        assert tuple(r) == (want, 3, 5, 1, 3)


@pytest.mark.parametrize("q", [1, 2, 3, 4])
def test_branches_against_recursion(spark, synthetic, q):
    t = synthetic.select(*encode.TREE.fieldNames()).limit(10)
    got = rows(branches.branches(t, q).select("tree_id", "pre", "post", "branch"))
    want = sorted((r.tree_id, i, o, list(b)) for r in t.collect() for b, i, o in brute.positioned(tuple(r), q))
    assert got == want


def test_numbering_three_ways(spark, synthetic):
    t = synthetic.select(*encode.TREE.fieldNames())
    nodes = encode.number_nodes(t)
    assert rows(encode.pack(nodes)) == rows(t)
    assert rows(encode.binary_links_window(nodes).select("tree_id", "pre", "label", "first_child", "next_sibling")) == rows(branches.branches(t).select("tree_id", "pre", F.col("branch")[0], F.col("branch")[1], F.col("branch")[2]))
    paths = spark.createDataFrame([(1, [], "a"), (1, [1], "b"), (1, [1, 1], "c"), (1, [2], "d")], "tree_id long, path array<int>, label string")
    assert [(r.pre, r.post, r.label) for r in encode.number_paths(paths).orderBy("pre").collect()] == [(1, 4, "a"), (2, 2, "b"), (3, 1, "c"), (4, 3, "d")]


@pytest.mark.parametrize("bound", bounds.BOUNDS)
@pytest.mark.parametrize("tau", [0, 4])
def test_range_is_complete(synthetic, asked, bound, tau):
    truth = rows(search.sequential_range(asked, synthetic, tau))
    found = search.range_search(asked, synthetic, tau, bound)
    assert rows(found) == truth
    assert metrics.recall(found, search.sequential_range(asked, synthetic, tau)).first()[0] == 1


@pytest.mark.parametrize("bound", ["optimistic", "branch", "histogram", "size", "none"])
def test_knn_is_complete(synthetic, asked, bound):
    for k in (1, 7):
        answers, done = search.knn_rounds(asked, synthetic, k, bound)
        found = search.bounds_of(asked, synthetic, bound)
        assert rows(answers.select("query_id", "tree_id", "dist", "rank")) == rows(search.sequential_knn(asked, synthetic, k).select("query_id", "tree_id", "dist", "rank"))
        accessed = {r.query_id: r.accessed for r in search.knn_accessed(found, answers).collect()}
        assert all(a >= k for a in accessed.values())
        if bound != "optimistic":  # which is only worked out where cheaper bounds leave a pair
            assert all(r.c >= accessed[r.query_id] for r in done.groupBy("query_id").agg(F.count("*").alias("c")).collect())


def test_knn_with_few_trees(synthetic, asked):
    assert search.knn_search(asked.limit(1), synthetic.limit(3), 5).count() == 3


@pytest.mark.parametrize("q", [2, 3])
@pytest.mark.parametrize("mode", ["relaxed", "exact"])
def test_levels_and_modes(spark, q, mode):
    t = bounds.profiles(synthetic_trees(spark, Shape(size=10, labels=3), 40, 4), q)
    some = t.filter("tree_id % 10 = 0")
    assert rows(search.range_search(some, t, 3, "positional", q, mode)) == rows(search.sequential_range(some, t, 3))


@pytest.mark.parametrize("tau", [1, 3])
def test_self_join(synthetic, tau):
    every = bounds.pairs(synthetic, synthetic).filter("q.tree_id < t.tree_id").select(F.col("q.tree_id").alias("a"), F.col("t.tree_id").alias("b"), bounds.edit_distance(tau).alias("dist")).filter(F.col("dist") <= tau)
    assert rows(join.self_join(synthetic, tau)) == rows(every)


def test_join_of_small_trees_without_a_common_branch(spark):
    t = markup.bracket_trees(spark.createDataFrame([(1, "a"), (2, "b"), (3, "a(b)"), (4, "a")], "i long, t string"), "i", "t")
    assert rows(join.self_join(bounds.profiles(t), 1)) == [(1, 2, 1), (1, 3, 1), (1, 4, 0), (2, 3, 1), (2, 4, 1), (3, 4, 1)]


def test_similarity_join_and_chooser(synthetic, asked):
    truth = rows(search.sequential_range(asked, synthetic, 2))
    assert rows(join.similarity_join(asked, synthetic, 2)) == truth
    assert rows(cascade.search(asked, synthetic, 2)) == truth
    assert rows(cascade.lower_bound_pushdown(asked, synthetic, 2)) == truth
    assert [cascade.choose(*x).name for x in ((10, 100, 2, 50), (10, 10**6, 2, 50), (5000, 10**6, 2, 200), (10**6, 10**6, 9, 10))] == ["sequential", "scan", "index", "index"]


def test_apps(spark, synthetic):
    assert rows(components(spark.createDataFrame([(1, 2), (2, 3), (5, 4), (7, 7)], "a long, b long"))) == [(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (7, 7)]
    chain = spark.range(40).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    assert components(chain).select("label").distinct().count() == 1
    kept = apps.deduplicate(synthetic, 1)
    groups = {r.tree_id: r.cluster for r in apps.groups_of(synthetic, 1).collect()}
    assert {r.tree_id for r in kept.collect()} == {t for t, c in groups.items() if t == c} and len(groups) == 80
    assert join.self_join(bounds.profiles(kept.select(*encode.TREE.fieldNames())), 0).count() == 0
    y = synthetic.select("tree_id", (F.col("tree_id") % 2).alias("y"))
    assert apps.knn_classify(synthetic, y, synthetic.limit(4), 1).count() == 4


def test_metrics(synthetic, asked):
    found = search.range_candidates(asked, synthetic, 3, "branch").select(F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id"))
    pct = metrics.accessed_pct(found, asked, 80)
    assert pct.count() == asked.count()
    result = search.range_search(asked, synthetic, 3)
    assert 0 < metrics.precision(found, result).first()[0] <= 1
    assert metrics.relative_access(pct, pct).first()[0] == 1
    t = metrics.tightness(bounds.pairs(asked, synthetic)).first()
    assert all(0 <= x <= 1 for x in t) and t["branch"] <= t["optimistic"]
    assert metrics.mean_distance(synthetic, asked) > 0
    d = metrics.distance_distribution(asked.select(*encode.TREE.fieldNames()), synthetic.select(*encode.TREE.fieldNames()), (2, 3))
    assert all(abs(r[0] - 1) < 1e-9 for r in d.groupBy("measure").agg(F.max("share")).select("max(share)").collect())
    assert metrics.tree_stats(synthetic).first()["trees"] == 80


def test_folding_is_sound(spark, asked, synthetic):
    plain = synthetic.select(*encode.TREE.fieldNames())
    bins = histograms.fold_budget(6.0, 14.0)
    folded = bounds.profiles(plain, 2, bins)
    p = bounds.pairs(folded.filter("tree_id % 20 = 3"), folded).select(histograms.bound().alias("b"), bounds.edit_distance().alias("d"))
    assert p.filter("b > d").count() == 0


def test_pivots(synthetic, asked):
    piv = bounds.pivot_bound(synthetic, synthetic.filter("tree_id in (1, 40)"))
    d = bounds.pairs(asked, synthetic).select(F.col("q.tree_id").alias("x"), F.col("t.tree_id").alias("y"), bounds.edit_distance().alias("d"))
    both = d.join(piv.toDF("x", "px"), "x").join(piv.toDF("y", "py"), "y")
    gap = F.array_max(F.zip_with("px", "py", lambda a, b: F.abs(a - b)))
    assert both.filter(gap > 5 * F.col("d")).count() == 0


def test_qgrams(spark):
    words = ["", "a", "ab", "abc", "abd", "xabc", "hello world", "helo world", "hello wrld", "zzz", "aaaa", "aaab"]
    d = spark.createDataFrame(list(enumerate(words)), "i long, s string")
    for k in (1, 2):
        truth = rows(d.toDF("a", "x").join(d.toDF("b", "y"), F.col("a") < F.col("b")).select("a", "b", F.levenshtein("x", "y").alias("dist")).filter(F.col("dist") <= k))
        for positional in (False, True):
            for q in (2, 3):
                assert rows(strings.within(d, "i", "s", k, q, positional)) == truth


def test_sql_functions(spark):
    t = golden(spark)
    v = branches.vectors(t)
    sqlapi.register(spark, {"golden": v})
    r = spark.sql("""SELECT tree_edit_distance(a.label, a.size, a.depth, b.label, b.size, b.depth) d, positional_distance(a.b, a.pre, a.post, b.b, b.pre, b.post, 1) p,
        optimistic_bound(a.b, a.pre, a.post, b.b, b.pre, b.post) o FROM golden a JOIN golden b ON a.tree_id = 1 AND b.tree_id = 2""").first()
    assert tuple(r) == (3, 11, 2)
    got = rows(spark.sql("SELECT g.tree_id, x.* FROM golden g, LATERAL tree_branches(g.label, g.size, g.depth) x"))
    assert got == rows(branches.branches(t).select("tree_id", "pre", F.col("branch")[0], F.col("branch")[1], F.col("branch")[2]))


def test_sql_tables_and_data_source(spark, tmp_path):
    from treesim.sources import datasource

    sqlapi.register(spark)
    assert rows(spark.sql("SELECT * FROM parse_brackets('a(b,c(d))')")) == [(1, 0, "a"), (2, 1, "b"), (3, 1, "c"), (4, 2, "d")]
    assert spark.sql("SELECT count(*) FROM parse_html('<p>x<p>y')").first()[0] == 3
    assert spark.sql("SELECT branch_distance(array(1L, 2L, 3L), array(2L, 4L)) d, tree_height(array(0, 1, 2)) h").first() == (3, 2)
    markup.write_brackets(golden(spark), f"{tmp_path}/b")
    datasource.register(spark)
    assert rows(spark.read.format("brackets").load(f"{tmp_path}/b")) == rows(golden(spark))


def test_relational(spark):
    a = spark.createDataFrame([(1, i) for i in (1, 5, 9)], "k int, t int")
    b = spark.createDataFrame([(1, 2, 7), (1, 5, 8), (1, 5, 3), (2, 0, 1)], "k int, t int, v int")
    assert {tuple(r) for r in relational.as_of_join(a, b, "k", "t", "v", "w").collect()} == {(1, 1, None), (1, 5, 8), (1, 9, 8)}
    x, y = spark.range(20).toDF("x"), spark.range(20).toDF("y")
    for width in (0, 1, 3):
        assert relational.band_join(x, y, "x", "y", width).count() == sum(abs(i - j) <= width for i in range(20) for j in range(20))
    s = spark.range(100).withColumn("g", F.col("id") % 3)
    assert relational.stratified(s, F.col("g"), "id", 5).count() == 15


def test_builders(spark, small):
    want = {(1, "trees"): 1473, (1, "nodes"): 13473, (2, "nodes"): 19473, (3, "nodes"): 25473}
    for detail in (1, 2, 3):
        s = metrics.tree_stats(tables.order_trees(spark, small, detail)).first()
        assert s["nodes"] == want[detail, "nodes"] and s["trees"] == 1473
    assert metrics.tree_stats(markup.page_trees(spark, small)).first()["nodes"] == 1851
    for build in (tables.flat_order_trees, tables.conversation_trees, tables.document_trees, tables.user_day_trees, tables.nation_trees, tables.part_trees, tables.json_trees):
        for r in build(spark, small).limit(20).collect():
            assert encode.shape(r.tree_id, r.label, r.depth) == tuple(r)


def test_golden_flat_distances(spark, small):
    flat = bounds.profiles(tables.flat_order_trees(spark, small).filter("tree_id < 100"))
    d = bounds.pairs(flat, flat).filter("q.tree_id > t.tree_id").groupBy(bounds.edit_distance().alias("d")).count()
    assert {r["d"]: r["count"] for r in d.collect()} == {0: 9, 1: 118, 2: 565, 3: 1100, 4: 1189, 5: 837, 6: 690, 7: 380, 8: 62}


def test_store(spark, synthetic, tmp_path):
    from treesim.sources import store

    t = synthetic.select(*encode.TREE.fieldNames())
    store.write_trees(t, f"{tmp_path}/t", band=4)
    got = store.read_trees(spark, f"{tmp_path}/t", 12, 15, band=4)
    assert rows(got) == rows(t.filter("n between 12 and 15"))
    assert "PartitionFilters: [isnotnull(band" in cascade.plan_text(got)
    assert metrics.refine_cpu(bounds.pairs(synthetic.limit(3), synthetic)).first()["pairs"] == 3 * 80


def test_files(spark, tmp_path):
    t = golden(spark)
    markup.write_brackets(t, f"{tmp_path}/b")
    assert rows(markup.read_brackets(spark, f"{tmp_path}/b")) == rows(t)
    p = index.inverted_file(index.branch_rows(t))
    index.write_index(p, "golden_postings", 4)
    assert rows(index.read_index(spark, "golden_postings").select("branch", "tree_id", "cnt")) == rows(p.select("branch", "tree_id", "cnt"))
    spark.sql("drop table golden_postings")


def test_plans(spark, synthetic, asked, small, tmp_path):
    plan = cascade.plan_text(search.range_candidates(asked, synthetic, 2, "branch"))
    assert "BroadcastNestedLoopJoin" in plan and "Cartesian" not in plan
    synthetic.select(*encode.TREE.fieldNames()).write.parquet(f"{tmp_path}/trees")
    stored = spark.read.parquet(f"{tmp_path}/trees")
    assert cascade.exchanges(bounds.profiles(stored)) == 0
    narrow = cascade.plan_text(bounds.pairs(stored.filter("n between 5 and 7").select("tree_id", "n"), stored.select("tree_id", "n"), 2))
    assert "PushedFilters: [IsNotNull(n), GreaterThanOrEqual(n,5), LessThanOrEqual(n,7)]" in narrow and "label" not in narrow
    assert "WindowGroupLimit" in cascade.plan_text(search.knn_search(asked.limit(2), synthetic, 2))
    rounds = search.knn_rounds(asked.limit(2), synthetic, 2, "branch")[1]
    assert rounds.count() < 2 * 80 // 2  # bounds of all pairs are written nowhere
    scan = cascade.plan_text(tables.order_trees(spark, small, 1))
    assert "l_comment" not in scan and "o_custkey" not in scan


def test_workloads(spark, small):
    out = workloads.run("W1", spark, small, 24, 3, ("positional", "histogram"), sequential=False)
    assert {r.dataset for r in out.collect()} == set(workloads.FANOUT)
    fig = workloads.figure(out)
    assert {"positional", "histogram", "result_pct"} <= set(fig.columns)
    assert workloads.summary(out).filter("method is null and dataset is null and workload is null").count() == 1
    assert workloads.run("W8", spark, small, 20, 2, ("branch",), sequential=False).count() == 2 * 2 * len(workloads.TAUS)
    measured = workloads.run("T3", spark, small, 20, 2, ("positional",))
    assert {r.dataset for r in measured.collect()} == {"pages_to_31", "pages_32_to_47", "pages_from_48", "user_days"}
    assert all(r.total_share > r.filter_share >= 0 for r in workloads.times(measured).collect())
    assert workloads.figure(measured, without_itself=True).filter("result_pct < 0").count() == 0


def test_workloads_are_registered_whole(spark, monkeypatch):
    import inspect

    from treesim import queries

    asked, shape = {}, inspect.signature(workloads.run)

    def noted(*args, **kw):
        bound = shape.bind(*args, **kw)
        bound.apply_defaults()
        asked[args[0]] = (bound.arguments["n_trees"], bound.arguments["n_queries"], bound.arguments["sequential"])

    monkeypatch.setattr(workloads, "run", noted)
    monkeypatch.setattr(workloads, "figure", lambda rows: rows)
    for n in range(1, 10):
        queries.queries()[f"workload_w{n}"](spark, "")
    assert asked == {f"W{n}": (2000 if n < 7 else None, 100, True) for n in range(1, 10)}


def test_workloads_over_whole_tables(spark, small, monkeypatch):
    monkeypatch.setattr(workloads, "KS", (5,))
    monkeypatch.setattr(workloads, "TAUS", (2,))
    monkeypatch.setattr(workloads, "_datasets", lambda *_: {"orders": lambda: tables.order_trees(spark, small, 1)})
    trees = tables.order_trees(spark, small, 1)
    t = bounds.profiles(trees).cache()
    p = bounds.pairs(t.filter("tree_id % 50 = 0"), t).select(F.col("q.tree_id").alias("query_id"), bounds.branch_bound().alias("bound"), bounds.size_bound().alias("gap"), bounds.edit_distance().alias("dist")).cache()
    got = {}
    for w in ("W7", "W8"):
        out = workloads.run(w, spark, small, None, methods=("branch",), sequential=False).collect()
        assert {r.trees for r in out} == {trees.count()}
        got |= {(w, r.k_or_tau, r.query_id): (r.accessed, r.result) for r in out}
    want = {}
    for query, pairs in {r.query_id: r.x for r in p.groupBy("query_id").agg(F.collect_list(F.struct("bound", "gap", "dist")).alias("x")).collect()}.items():
        for k in workloads.KS:
            kth = sorted(x.dist for x in pairs)[k - 1]
            want["W7", k, query] = (sum(x.bound <= kth for x in pairs), k)
        for tau in workloads.TAUS:
            want["W8", tau, query] = (sum(x.bound <= tau and x.gap <= tau for x in pairs), sum(x.dist <= tau for x in pairs))
    assert got == want
    share = {r.distance: r.share for r in workloads.run("W9", spark, small, None).filter("measure = 'edit'").collect()}
    every = p.count()
    assert share == {d: pytest.approx(p.filter(F.col("dist") <= d).count() / every) for d in share}


def test_more_queries_than_a_block(spark, synthetic, monkeypatch):
    some = synthetic.filter("tree_id % 8 = 1")

    def found():
        return [
            rows(search.range_search(some, synthetic, 3)),
            rows(search.knn_search(some, synthetic, 3)),
            rows(cascade.lower_bound_pushdown(some, synthetic, 3)),
            rows(bounds.pairs(some, synthetic).select("q.tree_id", F.col("t.tree_id").alias("t"))),
        ]

    whole = found()
    monkeypatch.setattr(bounds, "MOST_QUERIES", 6)
    blocks = bounds.query_blocks(some)
    assert len(blocks) > 1 and all(b.count() <= 6 for b in blocks)
    assert found() == whole
    assert len(whole[3]) == 10 * 80


def test_height_of_the_binary_form(spark):
    t = markup.bracket_trees(spark.createDataFrame([(1, "a"), (2, "a(b)"), (3, "a(b,c,d)"), (4, "a(b(c(d)),e)"), (5, "a(b(c(d,e),f),g(h))")], "i long, t string"), "i", "t")
    assert [r.h for r in t.orderBy("tree_id").select(branches.binary_height().alias("h")).collect()] == [1, 2, 4, 4, 5]
    with pytest.warns(UserWarning):
        assert branches.check_level(t, 4) == 0.8
    assert branches.check_level(t, 2) == 0.4


def test_ranks_without_one_big_sort(spark):
    t = spark.range(57).select((F.col("id") * 7 % 57).alias("tree_id"), (F.col("id") % 10 + 3).cast("int").alias("n")).repartition(5)
    want = spark.sql("SELECT 1").count() and sorted((r.n, r.tree_id) for r in t.collect())
    got = relational.ranked(t, "n", "tree_id").orderBy("rank").collect()
    assert [(r.n, r.tree_id) for r in got] == want and [r["rank"] for r in got] == list(range(1, 58))
    from pyspark.sql import Window as W

    plain = t.select("tree_id", "n", F.ntile(8).over(W.orderBy("n", "tree_id")).alias("band"), F.round(F.cume_dist().over(W.orderBy("n")), 6).alias("upto"))
    assert rows(relational.size_bands(t, 8)) == rows(plain)

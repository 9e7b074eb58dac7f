"""Lower bounds of the edit distance on pairs: rows with structs ``q`` and ``t`` of profiled trees.

Size gap, bag of branches and histograms are native expressions; positional ones run on Arrow batches.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import histograms, matching, ted
from ..functions.branches import factor, vectors
from ..plans.scratch import dealt, materialise

BOUNDS = ("none", "size", "branch", "histogram", "positional", "optimistic", "max_rule", "traversal")


def profiles(trees: DataFrame, q: int = 2, bins: tuple[int, int, int] | None = None) -> DataFrame:
    """Trees with vectors of level q and histograms."""
    return histograms.with_histograms(vectors(trees, q), bins)


def counted_profiles(trees: DataFrame, q: int = 2, bins: tuple[int, int, int] | None = None) -> DataFrame:
    """Profiles that keep the column ``copies``: how many trees a row stands for."""
    return profiles(trees, q, bins).join(trees.select("tree_id", "copies"), "tree_id")


#: Queries that are broadcast at a time.
MOST_QUERIES = 10_000


def query_blocks(queries: DataFrame, most: int | None = None) -> list[DataFrame]:
    """The query set in blocks of at most ``most`` rows, by a hash of tree_id; rows of one id stay together."""
    most = most or MOST_QUERIES
    if queries.limit(most + 1).count() <= most:
        return [queries]
    queries = materialise(queries, "queries")
    total, distinct = queries.select(F.count("*"), F.count_distinct("tree_id")).first()
    n = -(-total // most)
    while True:
        block = F.pmod(F.xxhash64("tree_id"), F.lit(n))
        largest = queries.groupBy(block.alias("block")).count().agg(F.max("count")).first()[0]
        if largest <= most or n > 2 * distinct:  # a single id with more rows stays whole
            return [queries.filter(block == b) for b in range(n)]
        n += max(1, n // 4)


def by_block(queries: DataFrame, search: Callable[[DataFrame], DataFrame], most: int | None = None) -> DataFrame:
    """The union of what ``search`` gives for each block; blocks are worked on one after the other."""
    blocks = query_blocks(queries, most)
    if len(blocks) == 1:
        return search(queries)
    return reduce(DataFrame.unionByName, [materialise(search(b), "block") for b in blocks])


def pairs(queries: DataFrame, trees: DataFrame, tau: int | None = None, most_queries: int | None = None) -> DataFrame:
    """Every query with every tree, or those whose sizes differ by at most tau. Queries are broadcast in blocks."""
    t = trees.select(F.struct(*trees.columns).alias("t"))
    near = F.lit(True) if tau is None else F.abs(F.col("q.n") - F.col("t.n")) <= tau
    blocks = [F.broadcast(b.select(F.struct(*b.columns).alias("q"))) for b in query_blocks(queries, most_queries)]
    return reduce(DataFrame.unionByName, [t.join(q, near) for q in blocks])


def size_bound() -> Column:
    return F.abs(F.col("q.n") - F.col("t.n"))


def branch_distance() -> Column:
    """Bag distance of the two vectors."""
    return F.col("q.n") + F.col("t.n") - 2 * F.size(F.array_intersect("q.tok", "t.tok"))


def branch_bound(q: int = 2) -> Column:
    return F.ceil(branch_distance() / factor(q)).cast("int")


def identical_positions_distance() -> Column:
    """The positional distance at range 0: nodes of one branch at the same place."""
    places = lambda s: F.transform(f"{s}.b", lambda b, i: F.xxhash64(b, F.get(f"{s}.pre", i), F.get(f"{s}.post", i)))
    return F.col("q.n") + F.col("t.n") - 2 * F.size(F.array_intersect(places("q"), places("t")))


_VECTOR = ["q.n", "q.b", "q.pre", "q.post", "t.n", "t.b", "t.pre", "t.post"]


def _over_vectors(kernel) -> Column:
    """kernel(groups_q, n_q, groups_t, n_t) -> int, on batches; a query's groups are kept while it repeats."""

    def run(nq: pa.Array, bq: pa.Array, eq: pa.Array, oq: pa.Array, nt: pa.Array, bt: pa.Array, et: pa.Array, ot: pa.Array) -> pa.Array:
        out, seen = [], {}
        for n1, b1, e1, o1, n2, b2, e2, o2 in zip(*(x.to_pylist() for x in (nq, bq, eq, oq, nt, bt, et, ot)), strict=True):
            key = (tuple(b1), tuple(e1), tuple(o1))
            if key not in seen:
                if len(seen) > 1000:
                    seen.clear()
                seen[key] = matching.groups(b1, e1, o1)
            out.append(kernel(seen[key], n1, matching.groups(b2, e2, o2), n2))
        return pa.array(out, pa.int32())

    return F.arrow_udf(run, "int")(*_VECTOR)


def positional_distance(reach: int, mode: str = "relaxed") -> Column:
    return _over_vectors(lambda a, n, b, m: matching.positional_distance(a, n, b, m, reach, mode))


#: Nodes of queries that a task holds.
MOST_NODES = 1 << 20


def positional_counts(queries: DataFrame, trees: DataFrame, reach: int, mode: str = "relaxed", held: str = "copies") -> DataFrame:
    """query_id, value, pairs: for each query how many trees are at each positional distance, of which a row stands for ``held``.
    The distance is that of ``positional_distance``, of one query to many trees at once, by bits; no pair leaves a task."""
    vector = ("b", "pre", "post")
    spark = trees.sparkSession
    parts = min(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * spark.sparkContext.defaultParallelism)  # many trees share an operation

    def lists(rows) -> list[list[np.ndarray]]:
        return [[np.asarray(x.values) for x in rows.column(c)] for c in vector]

    def counted(block: DataFrame) -> DataFrame:
        some = block.select("tree_id", *vector).toArrow().combine_chunks()
        ids, asked = some.column("tree_id").to_numpy(), list(zip(*lists(some), strict=True))

        def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in it:
                own, weights = lists(batch), batch.column(held).to_numpy()
                for i, j, both in matching.shelves(*own):
                    out = []
                    for query, one in zip(ids.tolist(), asked, strict=True):
                        found = np.bincount(matching.shelf_distances(*one, both, reach, mode), weights[i:j])
                        at = np.flatnonzero(found)
                        out.append((np.full(len(at), query), at, np.rint(found[at]).astype(np.int64)))
                    yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x)) for x in zip(*out, strict=True)], schema=pa.schema([(c, pa.int64()) for c in ("query_id", "value", "pairs")])) if out else pa.RecordBatch.from_pylist([], pa.schema([(c, pa.int64()) for c in ("query_id", "value", "pairs")]))

        return dealt(trees.select(*vector, held), parts).mapInArrow(run, "query_id bigint, value bigint, pairs bigint")

    nodes = queries.agg(F.avg("n")).first()[0] or 1
    blocks = query_blocks(queries, max(1, min(MOST_QUERIES, int(MOST_NODES / nodes))))
    return reduce(DataFrame.unionByName, map(counted, blocks)).groupBy("query_id", "value").agg(F.sum("pairs").alias("pairs"))


def optimistic_bound(q: int = 2, mode: str = "relaxed", search: str = "bisect") -> Column:
    c = factor(q)
    return _over_vectors(lambda a, n, b, m: matching.optimistic(a, n, b, m, c, mode, search))


def traversal_bound(tau: int | None = None) -> Column:
    """The larger Levenshtein distance of the label sequences in preorder and in postorder; above tau it is tau + 1.

    Labels become single characters by hash, which can only make distances smaller.
    """
    letter = lambda x: F.decode(F.unhex(F.lpad(F.hex(F.pmod(F.xxhash64(x), F.lit(20_000)) + 0x3400), 4, "0")), "utf-16be")

    def text(side: str, postorder: bool) -> Column:
        letters = F.transform(f"{side}.label", letter)
        if postorder:
            place = F.transform(f"{side}.size", lambda s, i: i + s - F.get(f"{side}.depth", i))
            letters = F.transform(F.array_sort(F.arrays_zip(place.alias("at"), letters.alias("c"))), lambda x: x["c"])
        return F.array_join(letters, "")

    both = F.greatest(*[F.levenshtein(text("q", o), text("t", o)) for o in (False, True)])
    return both if tau is None else F.least(both, F.lit(tau + 1))


def edit_distance(limit: Column | int | None = None, costs: tuple[int, int, int] = (1, 1, 1)) -> Column:
    """Exact, a batch of pairs at once; beyond the limit it is limit + 1."""

    def run(l1: pa.Array, s1: pa.Array, d1: pa.Array, l2: pa.Array, s2: pa.Array, d2: pa.Array, most: pa.Array) -> pa.Array:
        rows = list(zip(*(x.to_pylist() for x in (l1, s1, d1, l2, s2, d2)), strict=True))
        limits = [None if m is None or m < 0 else m for m in most.to_pylist()]
        return pa.array(ted.edit_distances([(r[:3], r[3:]) for r in rows], costs, limits), pa.int32())

    most = limit if isinstance(limit, Column) else F.lit(-1 if limit is None else limit).cast("int")
    return F.arrow_udf(run, "int")("q.label", "q.size", "q.depth", "t.label", "t.size", "t.depth", most.cast("int"))


def bound_column(kind: str, q: int = 2, mode: str = "relaxed", tau: int | None = None) -> Column:
    """A lower bound of the edit distance; 'max_rule' is the larger of the positional one at tau and the optimistic one."""
    if kind == "none":
        return F.lit(0)
    if kind == "size":
        return size_bound()
    if kind == "branch":
        return branch_bound(q)
    if kind == "histogram":
        return histograms.bound()
    if kind == "optimistic":
        return optimistic_bound(q, mode)
    if kind == "traversal":
        return traversal_bound(tau)
    if tau is None:
        raise ValueError(f"{kind} needs tau")
    at_tau = F.ceil(positional_distance(tau, mode) / factor(q)).cast("int")
    if kind == "positional":
        return at_tau
    if kind == "max_rule":
        return F.greatest(at_tau, optimistic_bound(q, mode))
    raise ValueError(f"no bound {kind}: {BOUNDS}")


def prune_at(pairs_: DataFrame, tau: int, q: int = 2, mode: str = "relaxed") -> DataFrame:
    """The pairs that the positional distance at range tau doesn't rule out."""
    return pairs_.filter(positional_distance(tau, mode) <= factor(q) * tau)


def pivot_bound(trees: DataFrame, pivots: DataFrame, q: int = 2) -> DataFrame:
    """tree_id, to_pivots: bag distances to a few broadcast pivots, in pivot order. By the triangle inequality the
    largest difference of two trees' entries, over the factor, bounds their distance from below."""
    d = pairs(pivots, trees).select(F.col("t.tree_id").alias("tree_id"), F.struct(F.col("q.tree_id").alias("p"), branch_distance().alias("d")).alias("x"))
    return d.groupBy("tree_id").agg(F.transform(F.array_sort(F.collect_list("x")), lambda x: x["d"]).alias("to_pivots"))

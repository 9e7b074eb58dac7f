"""Filter-and-refine searches: range and k nearest, with any bound, and what they access.

A range query is a cascade: size gap in the join condition, bag distance natively, the positional test on
Arrow batches, and the exact distance, stopped at tau, for what is left, dealt out anew since pairs differ in cost.
k nearest takes three passes over the bounds, which are never written out. The first counts trees by query and bound; the
k-th smallest bound of a query is one that the k-th smallest distance can't be below, so that every tree with a bound
up to it has to be verified by any search. These give a radius that the answer can't exceed, and every other tree with a bound
up to the radius is verified, cheaper bounds first. No answer is lost, as bounds never exceed distances.
Sets of flat trees are searched with native distances (``flat``).
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions.branches import factor
from ..plans.scratch import dealt, materialise
from . import flat
from .bounds import bound_column, branch_distance, by_block, edit_distance, pairs, positional_distance, query_blocks


def _ids():
    return F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id")


def range_candidates(queries: DataFrame, trees: DataFrame, tau: int, bound: str = "positional", q: int = 2, mode: str = "relaxed") -> DataFrame:
    """The pairs that a filter leaves to be verified, with structs q and t."""
    near = pairs(queries, trees, None if bound in ("none", "histogram") else tau)
    if bound in ("positional", "optimistic", "max_rule"):
        near = near.filter(branch_distance() <= factor(q) * tau)
    if bound == "positional":
        return near.filter(positional_distance(tau, mode) <= factor(q) * tau)
    return near.filter(bound_column(bound, q, mode, tau) <= tau)


def verified(candidates: DataFrame, limit=None, parts: int | None = None) -> DataFrame:
    """query_id, tree_id, dist of pairs, dealt out round-robin first."""
    return dealt(candidates, parts).select(*_ids(), edit_distance(limit).alias("dist"))


def range_search(queries: DataFrame, trees: DataFrame, tau: int, bound: str = "positional", q: int = 2, mode: str = "relaxed") -> DataFrame:
    """query_id, tree_id, dist of all trees within tau."""
    if narrow := flat.flat(queries, trees, bound):
        return flat.range_search(narrow, tau, bound, q)
    return by_block(queries, lambda some: verified(range_candidates(some, trees, tau, bound, q, mode), tau).filter(F.col("dist") <= tau))


def bounds_of(queries: DataFrame, trees: DataFrame, bound: str = "optimistic", q: int = 2, mode: str = "relaxed") -> DataFrame:
    """query_id, tree_id, bound of every pair."""
    return pairs(queries, trees).select(*_ids(), bound_column(bound, q, mode).alias("bound"))


def bounded(pairs_: DataFrame, limit, bound: str = "optimistic", q: int = 2, mode: str = "relaxed") -> DataFrame:
    """The pairs whose bound is at most a limit; the optimistic bound is worked out only where cheaper ones leave a pair."""
    if bound == "optimistic":
        pairs_ = pairs_.filter(F.greatest(bound_column("size"), bound_column("branch", q)) <= limit)
    return pairs_.filter(bound_column(bound, q, mode) <= limit)


def knn_rounds(queries: DataFrame, trees: DataFrame, k: int, bound: str = "optimistic", q: int = 2, mode: str = "relaxed") -> tuple[DataFrame, DataFrame]:
    """(answers, verified): answers have query_id, tree_id, dist, rank; ties go to the smaller tree_id.

    With the optimistic bound, all pairs get the larger of size gap and bag bound, which stay in the JVM; the
    optimistic one is worked out only for pairs that these leave within the radius. Only counts by query and bound, and the
    pairs to be verified, leave a task; what is broadcast is a block of queries. Blocks have their rounds one after the other."""
    if narrow := flat.flat(queries, trees, bound):
        return flat.knn_rounds(narrow, k, bound, q)
    blocks = query_blocks(queries)
    if len(blocks) > 1:
        rounds = [knn_rounds(b, trees, k, bound, q, mode) for b in blocks]
        return tuple(reduce(DataFrame.unionByName, frames) for frames in zip(*rounds, strict=True))
    cheap = F.greatest(bound_column("size"), bound_column("branch", q)) if bound == "optimistic" else bound_column(bound, q, mode)
    by_bound = pairs(queries, trees).groupBy(F.col("q.tree_id").alias("query_id"), cheap.alias("bound")).agg(F.count("*").alias("c"))
    upto = F.sum("c").over(W.partitionBy("query_id").orderBy("bound"))
    least = by_bound.withColumn("upto", upto).groupBy("query_id").agg(F.coalesce(F.min(F.when(F.col("upto") >= k, F.col("bound"))), F.max("bound")).alias("least"))
    least = materialise(least, "least")

    def within(asked: DataFrame, high: str) -> DataFrame:
        """Pairs whose cheap bound is at most ``high`` and, where given, above ``least``; asked: query_id and these."""
        some = queries.join(F.broadcast(asked), queries["tree_id"] == F.col("query_id")).drop("query_id")
        return pairs(some, trees).withColumn("_cheap", cheap).filter(F.col("_cheap") <= F.col(f"q.{high}"))

    first = materialise(verified(within(least, "least")), "first")
    by_dist = W.partitionBy("query_id").orderBy("dist", "tree_id")
    radius = first.withColumn("rank", F.row_number().over(by_dist)).filter(F.col("rank") == k).select("query_id", F.col("dist").alias("radius"))
    near = within(least.join(radius, "query_id"), "radius").filter(F.col("_cheap") > F.col("q.least"))
    if bound == "optimistic":
        near = near.filter(bound_column(bound, q, mode) <= F.col("q.radius"))
    second = materialise(verified(near, F.col("q.radius")), "second")
    done = first.unionByName(second)
    answers = done.withColumn("rank", F.row_number().over(by_dist)).filter(F.col("rank") <= k)
    return answers, done


def knn_search(queries: DataFrame, trees: DataFrame, k: int, bound: str = "optimistic", q: int = 2, mode: str = "relaxed") -> DataFrame:
    return knn_rounds(queries, trees, k, bound, q, mode)[0]


def knn_accessed(bounds: DataFrame, answers: DataFrame) -> DataFrame:
    """query_id, accessed: the trees that a search one after the other, in the order of bounds, has to verify."""
    kth = answers.groupBy("query_id").agg(F.max("dist").alias("kth"))
    return bounds.join(kth, "query_id").groupBy("query_id").agg(F.sum((F.col("bound") <= F.col("kth")).cast("long")).alias("accessed"))


def sequential_range(queries: DataFrame, trees: DataFrame, tau: int) -> DataFrame:
    """The baseline: the exact distance to every tree."""
    if narrow := flat.flat(queries, trees):
        return flat.range_search(narrow, tau, "none", every=True)
    return verified(pairs(queries, trees)).filter(F.col("dist") <= tau)


def sequential_knn(queries: DataFrame, trees: DataFrame, k: int) -> DataFrame:
    if narrow := flat.flat(queries, trees):
        return flat.knn_rounds(narrow, k, "none")[0]
    by_dist = W.partitionBy("query_id").orderBy("dist", "tree_id")
    return verified(pairs(queries, trees)).withColumn("rank", F.row_number().over(by_dist)).filter(F.col("rank") <= k)

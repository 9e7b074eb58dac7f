"""Choice of access path for a predicate on the edit distance, and checks of the physical plan."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.branches import factor
from ..operators import flat
from ..operators.bounds import branch_distance, by_block, edit_distance, pairs, positional_distance
from ..operators.join import similarity_join
from ..operators.search import range_search, sequential_range
from .scratch import dealt

#: Below so many pairs nothing is gained by a filter.
FEW_PAIRS = 2_000
MOST_QUERIES = 10_000


@dataclass(frozen=True)
class Path:
    name: str
    why: str


def lower_bound_pushdown(queries: DataFrame, trees: DataFrame, tau: int, q: int = 2) -> DataFrame:
    """``edit distance <= tau`` as size gap, bag distance, positional test and exact distance, cheapest first. Of flat
    trees the exact distance is cheaper than the positional test, which is left out."""
    if narrow := flat.flat(queries, trees, "positional"):
        return flat.range_search(narrow, tau, "positional", q)
    c = factor(q)

    def one(some: DataFrame) -> DataFrame:
        near = pairs(some, trees, tau).filter(branch_distance() <= c * tau).filter(positional_distance(tau) <= c * tau)
        d = dealt(near).select(F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id"), edit_distance(tau).alias("dist"))
        return d.filter(F.col("dist") <= tau)

    return by_block(queries, one)


def choose(n_queries: int, n_trees: int, tau: int, mean_n: float, q: int = 2) -> Path:
    """sequential for a few pairs; the index join when queries are many and the rare tokens few; else a scan."""
    if n_queries * n_trees <= FEW_PAIRS:
        return Path("sequential", "few pairs")
    prefix = (factor(q) + 1) * tau // 2 + 1
    if n_queries > MOST_QUERIES:
        return Path("index", "too many queries to broadcast")
    if n_queries >= 1_000 and prefix < mean_n / 4:
        return Path("index", "few rare tokens and many queries")
    return Path("scan", "queries are broadcast")


def search(queries: DataFrame, trees: DataFrame, tau: int, q: int = 2) -> DataFrame:
    """query_id, tree_id, dist within tau by the chosen path."""
    stats = trees.agg(F.count("*").alias("c"), F.avg("n").alias("m")).first()
    path = choose(queries.count(), stats["c"], tau, stats["m"] or 0.0, q)
    if path.name == "sequential":
        return sequential_range(queries, trees, tau)
    if path.name == "index":
        return similarity_join(queries, trees, tau, q).toDF("query_id", "tree_id", "dist")
    return range_search(queries, trees, tau, "positional", q)


def plan_text(df: DataFrame) -> str:
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def exchanges(df: DataFrame) -> int:
    """How many shuffles a plan has."""
    return sum(line.lstrip(" :+-*()0123456789").startswith("Exchange") for line in df._jdf.queryExecution().executedPlan().toString().splitlines())

"""What the searches are for: classification, clusters, cleansing; and L1 neighbours of dense vectors."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..plans.scratch import dealt, materialise
from .bounds import by_block
from .components import components
from .join import representatives, self_join
from .search import knn_search


def knn_classify(train: DataFrame, labels: DataFrame, queries: DataFrame, k: int, bound: str = "optimistic") -> DataFrame:
    """query_id, predicted: the label most frequent among the k nearest; ties go to the smaller label. labels: tree_id, y."""
    return majority(knn_search(queries, train, k, bound), labels)


def majority(near: DataFrame, labels: DataFrame) -> DataFrame:
    """near: query_id, tree_id of the k nearest. query_id, predicted, votes; ties go to the smaller label."""
    votes = near.join(labels, "tree_id").groupBy("query_id", "y").agg(F.count("*").alias("votes"))
    best = W.partitionBy("query_id").orderBy(F.desc("votes"), "y")
    return votes.withColumn("r", F.row_number().over(best)).filter("r = 1").select("query_id", F.col("y").alias("predicted"), "votes")


def cluster(links: DataFrame) -> DataFrame:
    """links a, b -> tree_id, cluster (its smallest id)."""
    return components(links).select(F.col("node").alias("tree_id"), F.col("label").alias("cluster"))


def deduplicate(trees: DataFrame, tau: int, q: int = 2, grow: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """The tree with the smallest id of each group linked by distances up to tau, and all trees without links. trees: with or without vectors, or codes of which ``grow`` makes them.

    Groups are made of kinds of equal trees, whose representatives have the smallest id; pairs of copies are never made."""
    reps, _ = representatives(trees)
    reps = materialise(dealt(reps), "kinds")
    groups = cluster(self_join(reps, tau, q, expand=False, kinds=True, grow=grow))
    kept = reps.select("tree_id").join(groups.filter("tree_id <> cluster").select("tree_id"), "tree_id", "left_anti")
    return trees.join(kept, "tree_id", "left_semi")


def groups_of(trees: DataFrame, tau: int, q: int = 2, grow: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """tree_id, cluster (the smallest id of its group) of every tree. trees: with or without vectors, or codes of which ``grow`` makes them."""
    reps, members = representatives(trees)
    reps, members = materialise(dealt(reps), "kinds"), materialise(members, "members")
    groups = cluster(self_join(reps, tau, q, expand=False, kinds=True, grow=grow)).toDF("rep", "cluster")
    return members.join(groups, "rep", "left").select("tree_id", F.coalesce("cluster", "rep").alias("cluster"))


def l1_knn(vectors: DataFrame, queries: DataFrame, k: int, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """query_id, id, dist of the k nearest by L1, natively; queries are broadcast in blocks."""
    asked = queries.select(F.col(id_col).alias("tree_id"), F.col(vec_col).alias("_q"))
    rows = vectors.select(F.col(id_col).alias("id"), F.col(vec_col).alias("_v"))
    l1 = F.aggregate(F.zip_with("_v", "_q", lambda a, b: F.abs(a.cast("double") - b.cast("double"))), F.lit(0.0), lambda s, x: s + x)
    near = W.partitionBy("query_id").orderBy("dist", "id")

    def nearest(some: DataFrame) -> DataFrame:
        d = rows.join(F.broadcast(some), F.lit(True)).select(F.col("tree_id").alias("query_id"), "id", F.round(l1, 6).alias("dist"))
        return d.withColumn("rank", F.row_number().over(near)).filter(F.col("rank") <= k)

    return by_block(asked, nearest)

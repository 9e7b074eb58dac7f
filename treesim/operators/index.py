"""Alphabet of branches, inverted file and vectors, in long form and as stored tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.branches import branches, canonical
from .relational import ranked


def branch_rows(trees: DataFrame, q: int = 2) -> DataFrame:
    """tree_id, branch (canonical string), pre, post of every node."""
    return branches(trees, q).select("tree_id", canonical(F.col("branch")).alias("branch"), "pre", "post")


def branch_dictionary(rows: DataFrame, with_ids: bool = False) -> DataFrame:
    """branch, doc_freq, total_cnt; ids by rank in lexicographic order come only on request."""
    per_tree = rows.groupBy("branch", "tree_id").agg(F.count("*").alias("cnt"))
    d = per_tree.groupBy("branch").agg(F.count("*").alias("doc_freq"), F.sum("cnt").alias("total_cnt"))
    return ranked(d, "branch", name="branch_id") if with_ids else d


def branch_vectors(rows: DataFrame) -> DataFrame:
    """tree_id, branch, cnt: the non-zero dimensions."""
    return rows.groupBy("tree_id", "branch").agg(F.count("*").alias("cnt"))


def inverted_file(rows: DataFrame) -> DataFrame:
    """POSTING: branch, tree_id, cnt, pre, post (positions of the same nodes, by preorder). A row per branch and tree, never one per branch."""
    x = F.array_sort(F.collect_list(F.struct("pre", "post")))
    p = rows.groupBy("branch", "tree_id").agg(F.count("*").alias("cnt"), x.alias("x"))
    return p.select("branch", "tree_id", "cnt", F.transform("x", lambda e: e["pre"]).alias("pre"), F.transform("x", lambda e: e["post"]).alias("post"))


def vectors_from_postings(postings: DataFrame) -> DataFrame:
    """The vectors again, by one pass over the inverted file: tree_id, n, vector (branch, cnt, and the ascending preorder
    and postorder numbers of its nodes), sorted by branch."""
    entry = F.struct("branch", "cnt", "pre", F.array_sort("post").alias("post"))
    return postings.groupBy("tree_id").agg(F.sum("cnt").cast("int").alias("n"), F.array_sort(F.collect_list(entry)).alias("vector"))


def write_index(postings: DataFrame, name: str, buckets: int = 32) -> None:
    """Store postings bucketed and sorted by branch, so that joins on it need no shuffle."""
    postings.write.mode("overwrite").bucketBy(buckets, "branch").sortBy("branch", "tree_id").format("parquet").saveAsTable(name)


def append_index(postings: DataFrame, path: str, batch_id: int) -> None:
    """Add a batch; writing it again replaces it."""
    postings.write.mode("overwrite").parquet(f"{path}/batch={batch_id}")


def read_index(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(name)


def branch_distance(rows_a: DataFrame, rows_b: DataFrame) -> DataFrame:
    """Bag distance of every tree of a with every tree of b that shares a branch, from long vectors:
    n1 + n2 - 2 * overlap. a_id, b_id, bdist."""
    va, vb = branch_vectors(rows_a).toDF("a_id", "branch", "ca"), branch_vectors(rows_b).toDF("b_id", "branch", "cb")
    na, nb = va.groupBy("a_id").agg(F.sum("ca").alias("na")), vb.groupBy("b_id").agg(F.sum("cb").alias("nb"))
    both = va.join(vb, "branch").groupBy("a_id", "b_id").agg(F.sum(F.least("ca", "cb")).alias("common"))
    return both.join(na, "a_id").join(nb, "b_id").select("a_id", "b_id", (F.col("na") + F.col("nb") - 2 * F.col("common")).alias("bdist"))


def index_size(postings: DataFrame) -> DataFrame:
    """rows, entries and about how many bytes of an inverted file."""
    return postings.agg(F.count("*").alias("rows"), F.sum("cnt").alias("entries"), F.sum(F.char_length("branch") + 12 + 8 * F.col("cnt")).alias("bytes"))

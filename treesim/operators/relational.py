"""Relational operators around the searches: band and as-of joins, bag algebra, summaries."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..plans.scratch import materialise


def band_join(left: DataFrame, right: DataFrame, left_col: str, right_col: str, width: int) -> DataFrame:
    """Rows whose integer columns differ by at most ``width``, as an equi-join on bands: the right side is put into its
    band and both neighbours, so a row meets each partner once."""
    step = width + 1
    a = left.withColumn("_band", F.floor(F.col(left_col) / step))
    near = F.explode(F.array(*[F.floor(F.col(right_col) / step) + i for i in (-1, 0, 1)]))
    b = right.withColumn("_near", near)
    return a.join(b, F.col("_band") == F.col("_near")).filter(F.abs(F.col(left_col) - F.col(right_col)) <= width).drop("_band", "_near")


def as_of_join(left: DataFrame, right: DataFrame, key: str, at: str, value: str, name: str) -> DataFrame:
    """left with the value of the last row of right with the same key at or before ``at``; one window, no range join.

    Of right rows at the same time the one with the largest value counts."""
    last = right.groupBy(key, at).agg(F.max(value).alias(name))
    rows = left.withColumns({name: F.lit(None).cast(dict(right.dtypes)[value]), "_mine": F.lit(1)})
    both = rows.unionByName(last.withColumn("_mine", F.lit(0)), allowMissingColumns=True)
    upto = W.partitionBy(key).orderBy(at, "_mine").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn(name, F.last(name, ignorenulls=True).over(upto)).filter("_mine = 1").drop("_mine")


def bag_distance_outer(a: DataFrame, b: DataFrame, item: str) -> DataFrame:
    """The L1 distance of two bags by a full outer join of counts."""
    x, y = a.groupBy(item).agg(F.count("*").alias("x")), b.groupBy(item).agg(F.count("*").alias("y"))
    gap = F.abs(F.coalesce("x", F.lit(0)) - F.coalesce("y", F.lit(0)))
    return x.join(y, item, "full_outer").agg(F.coalesce(F.sum(gap), F.lit(0)).alias("dist"))


def bag_distance_sets(a: DataFrame, b: DataFrame) -> DataFrame:
    """The same by bag differences both ways."""
    return a.exceptAll(b).union(b.exceptAll(a)).agg(F.count("*").alias("dist"))


def ranked(df: DataFrame, *order: str, name: str = "rank") -> DataFrame:
    """df with its rank by columns that tell all rows apart, from 1. Rows are range-partitioned; only a count for each
    partition meets in one task."""
    parts = materialise(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), "ranges")
    counts = parts.groupBy("_part").agg(F.count("*").alias("_c"))
    before = counts.withColumn("_before", F.sum("_c").over(W.orderBy("_part")) - F.col("_c")).drop("_c")
    inside = F.row_number().over(W.partitionBy("_part").orderBy(*order))
    return parts.withColumn("_nth", inside).join(F.broadcast(before), "_part").withColumn(name, (F.col("_nth") + F.col("_before")).cast("long")).drop("_part", "_nth", "_before")


def size_bands(trees: DataFrame, bands: int) -> DataFrame:
    """tree_id, n, band (equal numbers of trees, by size), share of trees that are no larger."""
    rows = ranked(trees.select("tree_id", "n"), "n", "tree_id")
    sizes = rows.groupBy("n").agg(F.count("*").alias("c"))  # as many rows as there are sizes
    whole = sizes.agg(F.coalesce(F.sum("c"), F.lit(0))).first()[0]
    upto = sizes.select("n", F.round(F.sum("c").over(W.orderBy("n")) / F.lit(max(1, whole)), 6).alias("upto"))
    least, more = divmod(whole, bands)
    first = more * (least + 1)  # bands that are one larger come first
    band = F.when(F.col("rank") <= first, F.ceil(F.col("rank") / (least + 1))).otherwise(more + F.ceil((F.col("rank") - first) / max(1, least)))
    return rows.join(upto, "n").select("tree_id", "n", band.cast("int").alias("band"), "upto")


def stratified(df: DataFrame, key: Column, id_col: str, per: int, seed: int = 7) -> DataFrame:
    """At most ``per`` rows of each key, the same ones every time."""
    drawn = W.partitionBy(key).orderBy(F.xxhash64(F.col(id_col), F.lit(seed)), id_col)
    return df.withColumn("_r", F.row_number().over(drawn)).filter(F.col("_r") <= per).drop("_r")


def alphabet_estimate(tokens: DataFrame, column: str, error: float = 0.02) -> DataFrame:
    """About how many different values; for statistics only, never in a bound."""
    return tokens.agg(F.approx_count_distinct(column, error).alias("about"))

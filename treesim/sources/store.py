"""Trees and vectors at rest: parquet partitioned by size band, so a size window reads only its bands."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

BAND = 16


def write_trees(trees: DataFrame, path: str, band: int = BAND, files_per_band: int = 8) -> None:
    """Within a band rows are sorted by size, so row groups can be skipped too; large bands are cut into several files."""
    banded = trees.withColumn("band", F.floor(F.col("n") / band).cast("int"))
    cut = F.pmod(F.xxhash64("tree_id"), F.lit(files_per_band))
    banded.repartition("band", cut).sortWithinPartitions("band", "n").write.mode("overwrite").partitionBy("band").parquet(path)


def read_trees(spark: SparkSession, path: str, low: int | None = None, high: int | None = None, band: int = BAND) -> DataFrame:
    """The trees with sizes from low to high."""
    trees = spark.read.parquet(path)
    if low is not None:
        trees = trees.filter((F.col("band") >= low // band) & (F.col("n") >= low))
    if high is not None:
        trees = trees.filter((F.col("band") <= high // band) & (F.col("n") <= high))
    return trees.drop("band")

"""Cut a lineage by a table in the folder that driver and executors share, and remove such tables again."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_MADE: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """spark.checkpoint.dir of the session. Only where it is unset and all runs on this machine, a temporary folder is set."""
    found = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        if not (spark.sparkContext.master == "local" or spark.sparkContext.master.startswith("local[")):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        found = f"file://{tempfile.mkdtemp(prefix='treesim-')}"
        spark.conf.set("spark.checkpoint.dir", found)
    return found.rstrip("/")


def materialise(df: DataFrame, name: str) -> DataFrame:
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/treesim/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _MADE.append(path)
    out = spark.read.schema(df.schema).parquet(path)
    out.scratch_path = path
    return out


def mark() -> int:
    """For ``release``: what is made from now on."""
    return len(_MADE)


def release(spark: SparkSession, since: int, *keep: DataFrame) -> None:
    """Remove the tables made since a mark, but for those to keep: results must be tables of their own by now."""
    kept = {getattr(d, "scratch_path", None) for d in keep}
    for path in [p for p in _MADE[since:] if p not in kept]:
        _delete(spark, path)
        _MADE.remove(path)


def _delete(spark: SparkSession, path: str) -> None:
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    there.getFileSystem(spark._jsc.hadoopConfiguration()).delete(there, True)


def dealt(df: DataFrame, parts: int | None = None) -> DataFrame:
    """Deal rows out evenly, without a key: for rows that cost much and unequally."""
    return df.repartition(parts or int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def by_id(df: DataFrame, key: str = "tree_id") -> DataFrame:
    """Deal rows out by their id into all shuffle partitions: compact rows that grow later would be put together into few."""
    return df.repartition(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), key)


def clear(spark: SparkSession) -> None:
    """Remove all scratch tables of this engine from the shared folder; results read from them are gone then."""
    _delete(spark, f"{shared_folder(spark)}/treesim")
    _MADE.clear()

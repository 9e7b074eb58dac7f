"""What the operators of this subpackage share: word splitting, tables, shared scratch."""

from __future__ import annotations

import re
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.scratch import materialise, shared_folder

__all__ = ["UPPER", "lower_ascii", "materialise", "py_words", "scratch_path", "shared_folder", "spread", "table", "text_hash", "unused", "without", "words"]

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
#: Characters that are not part of a word, once A-Z are lower case.
SEPARATORS = "".join(chr(c) for c in [*range(0x30), *range(0x3A, 0x41), *range(0x5B, 0x61), *range(0x7B, 0x80)])
WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_LOWER = {ord(c): c.lower() for c in UPPER}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lower_ascii(text: Column) -> Column:
    return F.translate(text, UPPER, UPPER.lower())


def words(text: Column) -> Column:
    """Array of words of a text; null and empty texts have none.

    Letters are lowered and separators blanked in one pass, and a split at single blanks needs no pattern.
    """
    plain = F.translate(F.coalesce(text, F.lit("")), UPPER + SEPARATORS, UPPER.lower() + " " * len(SEPARATORS))
    return F.array_remove(F.split(plain, " "), "")


def py_words(text: str | None) -> list[str]:
    """The same words in Python."""
    return WORD.findall(text.translate(_LOWER)) if text else []


def spread(df: DataFrame) -> DataFrame:
    """For rows that cost much each: deal out anew what comes in fewer partitions than there are cores."""
    cores = df.sparkSession.sparkContext.defaultParallelism
    return df.repartition(cores) if df.rdd.getNumPartitions() < cores else df


def unused(name: str, *frames: DataFrame) -> str:
    """A column name that no frame has."""
    taken = {c.lower() for f in frames for c in f.columns}
    while name.lower() in taken:
        name += "_"
    return name


def without(docs: DataFrame, gone: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """docs without the rows whose id and text hash are in ``gone`` (id, hash); columns of any name are kept."""
    i, h = unused("_id", docs), unused("_hash", docs)
    bad = gone.select(F.col("id").alias(i), F.col("hash").alias(h)).distinct()
    return docs.join(bad, docs[id_col].eqNullSafe(F.col(i)) & (text_hash(F.col(f"`{text_col}`")) == F.col(h)), "left_anti")


def text_hash(text: Column) -> Column:
    return F.xxhash64(F.coalesce(text, F.lit("")))


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/treesim/{name}-{uuid.uuid4().hex}"

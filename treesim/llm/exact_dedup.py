"""Exact dedup by a tree merge of sorted digest runs.

Every input partition becomes a run: its rows' digests in order, one entry for equal ones. A run is cut into
slices, ranges of the digest, which are equally likely, so that no task ever holds a whole run. Runs are merged along
a binomial tree: in round r the run whose number has digit r set (in base ``fan_in``, 2 to a power; 2 is the plain
binomial tree) gives its slices to the run with that digit zero, and equal slices of the ``fan_in`` runs are
merged: their sorted pieces are brought together by one exchange by (run, slice), merged in order of the digest, and
folded entry by entry. After ceil(log_fan_in(runs)) rounds run 0 has one entry per digest. A group of copies is one
entry per run from the start, whatever its size.

At every level the fold keeps the row that stays (most code points, then smallest id, then the place it was read
from) and verifies the merge: entries of one digest must agree in the length of the normalised text and in a
second, independent hash; ``verified`` is false for a group where they don't.

Defined results: null texts count as empty, and empty texts equal each other. A row without id loses to any
row with one. Rows that repeat both text and id are copies; exactly one row of each group stays. An empty
table gives an empty result. Texts of any length are digested whole. Extra columns of any name don't matter to ``report``
and are kept by ``drop_copies``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise

#: Fixed: deleted before texts are compared.
WHITE = " \t\n\x0b\x0c\r"


def _freeze(docs: DataFrame, id_col: str, text_col: str, keep: bool) -> DataFrame:
    """Digest every row once; the written table fixes the row tags, so a lost executor can't change them."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    bare = F.translate(text, WHITE, "")
    row = F.struct(*[F.col(f"`{c}`").alias(c) for c in (docs.columns if keep else [id_col])]).alias("row")
    return materialise(
        docs.select(
            row,
            F.monotonically_increasing_id().alias("tag"),
            F.unhex(F.sha2(bare, 256)).alias("digest"),
            F.struct(F.octet_length(bare).alias("bytes"), F.xxhash64(bare).alias("hash")).alias("check"),
            F.char_length(text).alias("chars"),
        ),
        "digests",
    )


def _fold(entries: DataFrame) -> DataFrame:
    """Entries that come sorted by (run, slice, digest, best), as they are dealt: equal neighbours become one.

    A streaming merge: a batch is folded at once, and its last entry waits for the next batch."""
    order = entries.select("run", "slice", "digest", "best", "copies", "lo", "hi")
    kinds = ", ".join(f"{c} {t}" for c, t in order.dtypes)

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        waiting: pa.Table | None = None
        for batch in it:
            if not batch.num_rows:
                continue
            table = pa.Table.from_arrays(batch.columns, names=batch.schema.names)  # columns may be null or not, all alike
            if waiting is not None:
                table = pa.concat_tables([waiting, table]).combine_chunks()
            whole = _fold_table(table)
            waiting = whole.slice(whole.num_rows - 1)
            if whole.num_rows > 1:
                yield from whole.slice(0, whole.num_rows - 1).combine_chunks().to_batches()
        if waiting is not None:
            yield from waiting.combine_chunks().to_batches()

    return order.mapInArrow(run, kinds)


def _fold_table(table: pa.Table) -> pa.Table:
    """The first of equal neighbours stays with its ``best``; copies are added up, checks get their least and greatest values."""
    n = table.num_rows
    raw = np.frombuffer(b"".join(table.column("digest").to_pylist()), dtype=np.uint64).reshape(n, 4)
    run, cut = np.asarray(table.column("run")), np.asarray(table.column("slice"))
    fresh = np.ones(n, dtype=bool)
    fresh[1:] = (run[1:] != run[:-1]) | (cut[1:] != cut[:-1]) | (raw[1:] != raw[:-1]).any(axis=1)
    first = np.nonzero(fresh)[0]
    if len(first) == n:
        return table
    copies = np.add.reduceat(np.asarray(table.column("copies")), first)
    out = table.take(pa.array(first))
    out = out.set_column(out.schema.get_field_index("copies"), "copies", pa.array(copies, pa.int64()))
    for name, pick in (("lo", np.minimum), ("hi", np.maximum)):
        column = table.column(name).combine_chunks()
        column = column.chunk(0) if isinstance(column, pa.ChunkedArray) else column
        parts = [pa.array(pick.reduceat(np.asarray(x), first), x.type) for x in column.flatten()]
        out = out.set_column(out.schema.get_field_index(name), name, pa.StructArray.from_arrays(parts, fields=list(column.type)))
    return out


def merge_runs(entries: DataFrame, fan_in: int = 4, slices: int | None = None) -> DataFrame:
    """entries: run, digest, best, copies, lo, hi. One row per digest of all runs."""
    if fan_in < 2 or fan_in & (fan_in - 1):
        raise ValueError("fan_in must be a power of 2")
    parts = int(entries.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    cut = F.pmod(F.conv(F.hex(F.substring("digest", 1, 4)), 16, 10).cast("long"), F.lit(slices or parts)).cast("int")
    entries = entries.withColumn("slice", cut)
    runs = (entries.agg(F.max("run")).first()[0] or 0) + 1
    # a run is made where its rows are: equal digests of a partition meet by sorting it
    entries = _fold(entries.sortWithinPartitions("run", "slice", "digest", "best"))
    while True:
        runs = -(-runs // fan_in)
        entries = entries.withColumn("run", F.floor(F.col("run") / fan_in).cast("long"))
        entries = _fold(entries.repartition(parts, "run", "slice").sortWithinPartitions("run", "slice", "digest", "best"))
        if runs <= 1:
            return entries.drop("run", "slice")


def _judged(frozen: DataFrame, id_col: str, fan_in: int) -> DataFrame:
    id_ = F.col(f"row.`{id_col}`")
    entries = frozen.select(
        F.shiftright("tag", 33).alias("run"),  # the partition that made the tag
        "digest",
        F.struct((-F.col("chars")).alias("fewer"), id_.isNull().alias("no_id"), id_.alias("id"), F.col("tag").alias("tag")).alias("best"),
        F.lit(1).cast("long").alias("copies"),
        F.col("check").alias("lo"),
        F.col("check").alias("hi"),
    )
    merged = merge_runs(entries, fan_in).select(F.col("digest").alias("d"), "best", "copies", (F.col("lo") == F.col("hi")).alias("verified"))
    return frozen.join(merged, F.col("digest") == F.col("d"))


def report(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fan_in: int = 4) -> DataFrame:
    """One row per document: id, keep_id, group_size, kept, text_sha256, verified."""
    both = _judged(_freeze(docs, id_col, text_col, False), id_col, fan_in)
    return both.select(
        F.col(f"row.`{id_col}`").alias(id_col),
        F.col("best.id").alias("keep_id"),
        F.col("copies").alias("group_size"),
        (F.col("tag") == F.col("best.tag")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
        "verified",
    )


def drop_copies(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", fan_in: int = 4) -> DataFrame:
    """The rows that stay, with all columns of docs."""
    frozen = _freeze(docs, id_col, text_col, True)
    slim = frozen.withColumn("row", F.struct(F.col(f"row.`{id_col}`").alias(id_col)))
    kept = _judged(slim, id_col, fan_in)
    tags = kept.filter(F.col("tag") == F.col("best.tag")).select(F.col("tag").alias("t"))
    return frozen.join(tags, F.col("tag") == F.col("t"), "left_semi").select("row.*")

"""The three histograms of a tree: heights, fanouts and labels of its nodes, and their folding to fewer bins.

As each histogram has one entry per node, it is kept as an array of tokens (value, occurrence); the L1 distance
of two is n1 + n2 - 2 * common tokens. An insert or delete shifts heights by one in total (divisor 1), changes
fanouts by three (divisor 3); a new label moves one entry (divisor 2). Folding bins can't raise a distance.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .branches import mix

KINDS = ("height", "fanout", "label")
DIVISOR = {"height": 1, "fanout": 3, "label": 2}


def heights(depth: np.ndarray, parent: np.ndarray) -> np.ndarray:
    """Longest way down from each node, for the nodes of many trees at once (parents as global indexes, -1 for roots)."""
    out = np.zeros(len(depth), dtype=np.int32)
    for d in range(int(depth.max(initial=0)), 0, -1):
        at = np.nonzero(depth == d)[0]
        np.maximum.at(out, parent[at], out[at] + 1)
    return out


def _tokens(values: np.ndarray, owner: np.ndarray) -> np.ndarray:
    order = np.lexsort((values, owner))
    v, own = values[order], owner[order]
    fresh = np.ones(len(v), dtype=bool)
    fresh[1:] = (v[1:] != v[:-1]) | (own[1:] != own[:-1])
    nth = np.arange(len(v)) - np.maximum.accumulate(np.where(fresh, np.arange(len(v)), 0))
    return mix(v.astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + mix(nth.astype(np.uint64) + np.uint64(1))).view(np.int64)


def histogram_rows(trees: DataFrame) -> DataFrame:
    """tree_id, pre, height, fanout, label of every node; natively."""
    height = F.transform("depth", lambda d, i: F.array_max(F.slice("depth", i + 1, F.get("size", i))) - d)
    fanout = F.transform("size", lambda s, i: F.size(F.filter("parent", lambda p: p == i)))
    rows = trees.select("tree_id", F.posexplode(F.arrays_zip(height.alias("height"), fanout.alias("fanout"), F.col("label"))).alias("i", "x"))
    return rows.select("tree_id", (F.col("i") + 1).alias("pre"), "x.height", "x.fanout", "x.label")


def with_histograms(trees: DataFrame, bins: tuple[int, int, int] | None = None) -> DataFrame:
    """The columns of trees with height, fanout and label tokens (``ht``, ``ft``, ``lt``), folded to ``bins`` if given. No shuffle."""
    own = trees.columns
    # folded, a label's bin comes from a digest that any engine has
    number = (lambda x: F.conv(F.substring(F.md5(x), 1, 8), 16, 10).cast("long")) if bins else F.xxhash64
    d = trees.withColumn("_l", F.transform("label", lambda x: number(x)))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            flat = {c: batch.column(batch.schema.get_field_index(c)) for c in ("parent", "depth", "_l")}
            sizes = np.asarray(flat["depth"].value_lengths().fill_null(0)).astype(np.int64)
            offsets = np.concatenate([[0], np.cumsum(sizes)])
            owner = np.repeat(np.arange(len(sizes)), sizes)
            parent, depth, label = (np.asarray(x.flatten()) for x in flat.values())
            above = np.where(parent >= 0, parent + offsets[owner], -1)
            high, wide = heights(depth, above), np.bincount(above[above >= 0], minlength=len(depth))
            if bins:
                high, wide, label = np.minimum(high, bins[0] - 1), np.minimum(wide, bins[1] - 1), label.astype(np.int64) % bins[2]
            lists = [pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(_tokens(x, owner))) for x in (high, wide, label)]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(own))), *lists], names=[*own, "ht", "ft", "lt"])

    return d.mapInArrow(run, ", ".join([f"`{c}` {t}" for c, t in trees.dtypes] + ["ht array<bigint>", "ft array<bigint>", "lt array<bigint>"]))


def fold_budget(mean_branches: float, mean_n: float, split: tuple[float, float, float] = (1 / 3, 1 / 3, 1 / 3)) -> tuple[int, int, int]:
    """Bins for the three histograms that together take the space of a branch vector and its positions."""
    whole = mean_branches + 2 * mean_n
    return tuple(max(1, round(whole * s)) for s in split)


def distance(kind: str, a: str = "q", b: str = "t") -> Column:
    column = {"height": "ht", "fanout": "ft", "label": "lt"}[kind]
    return F.col(f"{a}.n") + F.col(f"{b}.n") - 2 * F.size(F.array_intersect(f"{a}.{column}", f"{b}.{column}"))


def bound(a: str = "q", b: str = "t") -> Column:
    """The largest of the three lower bounds."""
    return F.greatest(*[F.ceil(distance(k, a, b) / DIVISOR[k]).cast("int") for k in KINDS])

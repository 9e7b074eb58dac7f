"""Branches of any level, as native columns, and the vectors made of them.

The level-q branch of a node is its label, then the level-(q-1) branch of its first child, then that of its
next sibling; a missing node is a block of fillers. Vectors keep, sorted by branch, one entry per node:
``b`` (64-bit branch key), ``pre``, ``post``, and ``tok``, a key for the i-th node of a branch, so that the
overlap of two bags is the number of common tokens. Keys that collide could only make distances smaller.
"""

from __future__ import annotations

import warnings
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .encode import FILLER, first_child, next_sibling, postorder

MAX_Q = 6


def factor(q: int) -> int:
    """How much one edit operation can change the bag distance: 2 for bare labels, else 4 (q - 1) + 1."""
    if not 1 <= q <= MAX_Q:
        raise ValueError(f"q must be 1 to {MAX_Q}: a branch has 2^q - 1 labels, and at the height of the tree it holds the whole tree")
    return 2 if q == 1 else 4 * (q - 1) + 1


def binary_height() -> Column:
    """The height of the binary form of a tree, in nodes: a child lies one below its parent or its previous sibling."""
    before = lambda below, i: F.when(F.get("depth", i) > F.get("depth", i - 1), F.get(below, i - 1)).otherwise(F.get(F.filter(below, lambda b, j: F.get("parent", j) == F.get("parent", i)), F.size(F.filter("parent", lambda p, j: (j < i) & (p == F.get("parent", i)))) - 1))
    grown_ = F.aggregate(F.sequence(F.lit(1), F.col("n") - 1), F.array(F.lit(1)), lambda below, i: F.concat(below, F.array(before(below, i) + 1)))
    return F.when(F.col("n") == 1, 1).otherwise(F.array_max(grown_))


def check_level(trees: DataFrame, q: int) -> float:
    """The share of trees whose binary form is no higher than q, so that the root's branch holds all of them; a warning if it
    is most of them, as bags then say little more than whether trees are equal."""
    factor(q)
    share = trees.agg(F.avg((binary_height() <= q).cast("double"))).first()[0] or 0.0
    if share > 0.5:
        warnings.warn(f"at level {q} one branch holds the whole tree for {share:.0%} of the trees", stacklevel=2)
    return share


def patterns(trees: DataFrame, q: int = 2) -> DataFrame:
    """The columns of trees with ``branch``: for each node the array of its 2^q - 1 labels."""
    factor(q)
    d = trees.withColumns({"_l": first_child(), "_s": next_sibling(), "branch": F.transform("label", lambda x: F.array(x))})
    for level in range(2, q + 1):
        block = F.array_repeat(F.lit(FILLER), 2 ** (level - 1) - 1)

        d = d.withColumn("branch", _widen(block))
    return d.drop("_l", "_s")


def _widen(block: Column) -> Column:
    part = lambda at: F.when(at < 0, block).otherwise(F.get("branch", F.greatest(at, F.lit(0))))
    return F.transform("label", lambda x, i: F.concat(F.array(x), part(F.get("_l", i)), part(F.get("_s", i))))


def branches(trees: DataFrame, q: int = 2) -> DataFrame:
    """One row per node: tree_id, pre, post, branch."""
    d = patterns(trees, q).select("tree_id", F.posexplode(F.arrays_zip(F.col("branch"), postorder().alias("post"))).alias("i", "x"))
    return d.select("tree_id", (F.col("i") + 1).alias("pre"), F.col("x.post").alias("post"), F.col("x.branch").alias("branch"))


def canonical(branch: Column) -> Column:
    """A string that different branches never share: labels with their lengths."""
    return F.array_join(F.transform(branch, lambda x: F.concat(F.char_length(x).cast("string"), F.lit(":"), x)), "|")


def mix(x: np.ndarray) -> np.ndarray:
    """64 bits well mixed; different numbers stay different."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def sort_vectors(keys: np.ndarray, owner: np.ndarray, post: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, ...]:
    """For the nodes of many trees at once: (b, pre, post, tok), sorted by tree, branch and preorder."""
    pre = np.arange(len(keys)) - first[owner] + 1
    order = np.lexsort((pre, keys, owner))
    b, own = keys[order], owner[order]
    fresh = np.ones(len(b), dtype=bool)
    fresh[1:] = (b[1:] != b[:-1]) | (own[1:] != own[:-1])
    start = np.maximum.accumulate(np.where(fresh, np.arange(len(b)), 0))
    nth = np.arange(len(b)) - start
    tok = mix(b.view(np.uint64) + mix(nth.astype(np.uint64) + np.uint64(1))).view(np.int64)
    return b, pre[order].astype(np.int32), post[order].astype(np.int32), tok


def vectors(trees: DataFrame, q: int = 2, keep: bool = True) -> DataFrame:
    """VECTOR: the columns of trees (or only tree_id and n) with b, pre, post, tok. No shuffle."""
    own = ["tree_id", "n", *(["label", "parent", "size", "depth"] if keep else [])]
    kinds = dict(trees.dtypes)
    d = patterns(trees, q).select(*own, F.transform("branch", lambda x: F.xxhash64(x)).alias("_k"), postorder().alias("_p"))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            table = pa.Table.from_batches([batch])
            k, p = table.column("_k").combine_chunks(), table.column("_p").combine_chunks()
            sizes = np.asarray(k.value_lengths().fill_null(0)).astype(np.int64)
            offsets = np.concatenate([[0], np.cumsum(sizes)])
            owner = np.repeat(np.arange(len(sizes)), sizes)
            got = sort_vectors(np.asarray(k.flatten()).astype(np.int64), owner, np.asarray(p.flatten()), offsets[:-1])
            lists = [pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(x)) for x in got]
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(own))), *lists], names=[*own, "b", "pre", "post", "tok"])

    return d.mapInArrow(run, ", ".join([f"`{c}` {kinds[c]}" for c in own] + ["b array<bigint>", "pre array<int>", "post array<int>", "tok array<bigint>"]))

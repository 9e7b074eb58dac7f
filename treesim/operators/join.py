"""Similarity joins of trees by an inverted file of rare branch tokens.

Two trees within tau share at least (n1 + n2 - c tau) / 2 tokens (a token is a branch and its occurrence number),
so, with sizes at most tau apart, the floor((c + 1) tau / 2) + 1 rarest tokens of one meet those of the other. Trees
that together have at most c tau nodes may share nothing; they meet by size alone. Equal trees are one
representative, so a group of copies is verified once; pairs of copies come out only where they are asked for.
Within one edit no tokens are needed: trees meet by their labels in preorder, and only what meets gets vectors.
Short flat trees have too few tokens for any to be rare: they meet by what is left of their leaves after tau deletions.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from hashlib import blake2b

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.branches import factor, mix, vectors
from ..plans.scratch import dealt, materialise
from . import flat
from .bounds import branch_distance, edit_distance, positional_distance

#: Pieces of a tree's labels, of which those of two trees within one edit differ in one.
PIECES = 16
#: Nodes whose hashes are made at a time.
NODES_AT_ONCE = 1 << 20


def representatives(trees: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(one tree of each kind, membership tree_id -> rep), by label and shape, or by s where trees are codes."""
    whole = F.concat_ws("|", F.array_join(F.transform("label", lambda x: F.concat(F.char_length(x).cast("string"), F.lit(":"), x)), ","), F.array_join("size", ",")) if "label" in trees.columns else F.col("s")
    d = trees.withColumn("_print", F.unhex(F.sha2(whole, 256)))
    first = d.groupBy("_print").agg(F.min("tree_id").alias("rep"))
    members = d.select("tree_id", "_print").join(first, "_print").select("tree_id", "rep")
    return trees.join(first.select(F.col("rep").alias("tree_id")), "tree_id", "left_semi"), members


def prefix_tokens(trees: DataFrame, tau: int, q: int, counts: DataFrame | None = None) -> DataFrame:
    """tree_id, n, all, prefix: a tree's tokens, and the rarest of them by their number of trees, rarest first."""
    rows = trees.select("tree_id", "n", F.explode("tok").alias("t"))
    counts = counts if counts is not None else rows.groupBy("t").agg(F.count("*").alias("df"))
    length = (factor(q) + 1) * tau // 2 + 1
    ranked = rows.join(counts, "t").groupBy("tree_id", "n").agg(F.array_sort(F.collect_list(F.struct("df", "t"))).alias("r"))
    return ranked.select("tree_id", "n", F.transform("r", lambda x: x["t"]).alias("all"), F.slice(F.transform("r", lambda x: x["t"]), 1, length).alias("prefix"))


def candidate_ids(trees: DataFrame, tau: int, q: int = 2) -> DataFrame:
    """a < b: pairs of trees that may be within tau, by their bags.

    Prefixes meet by token and size. A pair comes out where its first common token is, so it comes once, and only if the whole
    bags are near enough, which the rows bring along: what leaves the join is no more than what the bag bound leaves."""
    p = materialise(prefix_tokens(trees, tau, q), "prefixes")
    most = factor(q) * tau
    a = p.select(F.col("tree_id").alias("a"), F.col("n").alias("n_a"), F.col("all").alias("all_a"), F.col("prefix").alias("prefix_a"), F.explode("prefix").alias("t"))
    a = a.withColumn("n_b", F.explode(F.sequence(F.greatest(F.col("n_a") - tau, F.lit(1)), F.col("n_a") + tau)))
    b = p.select(F.col("tree_id").alias("b"), F.col("n").alias("n_b"), F.col("all").alias("all_b"), F.col("prefix").alias("prefix_b"), F.explode("prefix").alias("t"))
    first = F.get(F.array_intersect("prefix_a", "prefix_b"), F.lit(0)) == F.col("t")
    near = F.col("n_a") + F.col("n_b") - 2 * F.size(F.array_intersect("all_a", "all_b")) <= most
    met = a.join(b, ["t", "n_b"]).filter((F.col("a") < F.col("b")) & first & near).select("a", "b", "n_a", "n_b")
    small = trees.filter(F.col("n") <= most).select("tree_id", "n")
    sizes = small.select(F.col("tree_id").alias("a"), F.col("n").alias("n_a"), F.explode(F.sequence(F.greatest(F.col("n") - tau, F.lit(1)), F.col("n") + tau)).alias("n_b"))
    tiny = sizes.join(small.toDF("b", "n_b"), "n_b").filter((F.col("a") < F.col("b")) & (F.col("n_a") + F.col("n_b") <= most)).select("a", "b")
    return met.filter(F.col("n_a") + F.col("n_b") > most).select("a", "b").union(tiny)


def _piece_keys(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """tree_id and labels -> tree_id, v (a hash of the labels without one piece), small: once as the smaller tree of a pair, and once as one that has a node more."""

    def keys(ids: pa.Array, code: np.ndarray, size: np.ndarray) -> Iterator[pa.RecordBatch]:
        end = np.cumsum(size)
        owner = np.repeat(np.arange(len(size)), size)
        place = np.arange(len(owner)) - (end - size)[owner]
        from_left, from_right = (np.concatenate([np.zeros(1, np.uint64), np.cumsum(mix(code + mix(at.astype(np.uint64) + np.uint64(shift))), dtype=np.uint64)]) for at, shift in ((place, 1), (size[owner] - 1 - place, 1 << 40)))
        for small in (True, False):
            most = np.maximum(size - (not small), 0)
            count = np.minimum(np.maximum(most, 1), PIECES)
            t = np.repeat(np.arange(len(size)), count)
            i = np.arange(len(t)) - (np.cumsum(count) - count)[t]
            low, high = most[t] * i // count[t], most[t] * (i + 1) // count[t]
            begin = (end - size)[t]
            before = from_left[begin + low] - from_left[begin]
            after = from_right[end[t]] - from_right[end[t] - (most[t] - high)]
            v = mix(mix(before + mix(most[t].astype(np.uint64))) + mix(after + np.uint64(3)) + mix(i.astype(np.uint64) + np.uint64(1 << 50)))
            fits = np.full(len(t), True) if small else (size > 0)[t]  # a tree without labels is nobody's larger one
            yield pa.RecordBatch.from_arrays([ids.take(pa.array(t[fits])), pa.array(v[fits].view(np.int64)), pa.array(np.full(int(fits.sum()), small))], names=["tree_id", "v", "small"])

    for batch in it:
        held = batch.column(1)
        if pa.types.is_list(held.type):
            size = np.asarray(held.value_lengths().fill_null(0)).astype(np.int64)
            known = held.flatten().dictionary_encode()
            digests = np.array([int.from_bytes(blake2b((x or "").encode(), digest_size=8).digest()) for x in known.dictionary.to_pylist()] or [0], np.uint64)
            code = digests[np.asarray(known.indices)]
        else:
            texts = held.to_pylist()
            size = np.fromiter(map(len, texts), np.int64, len(texts))
            code = np.frombuffer("".join(texts).encode("utf-32-le", "surrogatepass"), np.uint32)
        upto = np.concatenate([[0], np.cumsum(size)])
        cuts = [0, *(np.flatnonzero(np.diff(upto[1:] // NODES_AT_ONCE)) + 1), len(size)]
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            yield from keys(batch.column(0).slice(i, j - i), code[upto[i] : upto[j]].astype(np.uint64), size[i:j])


def neighbour_ids(trees: DataFrame) -> DataFrame:
    """a < b: pairs of trees that may be within one edit, by their labels in preorder.

    An edit changes, adds or takes away one of these labels. Cut the labels of the smaller tree, of m, into pieces: all before
    and all after the piece with the edit, counted from the left and from the right, is the same in both. So each tree goes out
    with m = n, and with m = n - 1 for the smaller ones, once for each piece, by a hash of what is around it."""
    rows = trees.select("tree_id", "label" if "label" in trees.columns else "s").mapInArrow(_piece_keys, "tree_id bigint, v bigint, small boolean")
    a, b = rows.toDF("a", "v", "small_a"), rows.toDF("b", "v", "small_b")
    # one condition on both sides, so that neither is filtered by itself and one shuffle serves both
    met = a.join(b, "v").filter(F.when(F.col("small_b"), F.col("small_a") & (F.col("a") < F.col("b"))).otherwise(F.col("small_a")))
    return met.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def self_join(trees: DataFrame, tau: int, q: int = 2, expand: bool = True, across: str | None = None, kinds: bool = False, grow: Callable[[DataFrame], DataFrame] | None = None) -> DataFrame:
    """a < b and dist of all pairs within tau; without ``expand`` of representatives only. trees: with vectors, or
    without: then these are made for what meets.
    kinds: trees are a table of representatives, which isn't made once more; for use without ``expand``.
    across: a boolean column of trees; then only pairs of trees that differ in it, and pairs inside a side aren't verified.
    grow: makes trees of codes (tree_id, s), which trees are; then only what meets is grown."""
    if kinds:
        reps, members = trees, None
    else:
        reps, members = representatives(trees)
        reps = materialise(dealt(reps), "reps")
    narrow = None if across or tau > 2 or grow else flat.flat(reps, reps)
    if narrow and narrow.trees.agg(F.max("n")).first()[0] <= flat.SHORT:
        close = flat.close_pairs(narrow.trees, tau)
        return _expanded(close, members, across) if expand else close
    ready = lambda d: d if "tok" in d.columns else materialise(vectors(grow(dealt(d)) if grow else d, q), "vectors")
    if tau <= 1:
        ids = materialise(neighbour_ids(reps), "met")
        reps = ready(reps.join(ids.select(F.explode(F.array("a", "b")).alias("tree_id")).distinct(), "tree_id", "left_semi"))
    else:
        reps = ready(reps)
        ids = candidate_ids(reps, tau, q)
    if across:
        marked = members.join(trees.select("tree_id", across), "tree_id")
        members = materialise(marked, "members")
        sides = members.groupBy("rep").agg(F.min(across).alias("low"), F.max(across).alias("high"))
        one, two = sides.toDF("a", "low_a", "high_a"), sides.toDF("b", "low_b", "high_b")
        ids = ids.join(one, "a").join(two, "b").filter("low_a <> high_b or high_a <> low_b").select("a", "b")
    side = lambda name: reps.select(F.col("tree_id").alias("a" if name == "q" else "b"), F.struct(*reps.columns).alias(name))
    both = ids.join(side("q"), "a").join(side("t"), "b").filter(branch_distance() <= factor(q) * tau)
    both = both.filter(positional_distance(tau) <= factor(q) * tau)
    close = dealt(both).select("a", "b", edit_distance(tau).alias("dist")).filter(F.col("dist") <= tau)
    return _expanded(close, members, across) if expand else close


def _expanded(close: DataFrame, members: DataFrame, across: str | None) -> DataFrame:
    """a < b, dist of trees, from those of representatives, and of copies."""
    side_of = [across] if across else []
    a = members.select(F.col("tree_id").alias("x"), F.col("rep").alias("a"), *[F.col(c).alias("s") for c in side_of])
    b = members.select(F.col("tree_id").alias("y"), F.col("rep").alias("b"), *[F.col(c).alias("z") for c in side_of])
    other = F.col("s") != F.col("z") if across else F.lit(True)
    pairs = close.join(a, "a").join(b, "b").filter(other).select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), "dist")
    same = a.join(b, F.col("a") == F.col("b")).filter(F.col("x") < F.col("y")).filter(other).select(F.col("x").alias("a"), F.col("y").alias("b"), F.lit(0).alias("dist"))
    return pairs.union(same)


def similarity_join(left: DataFrame, right: DataFrame, tau: int, q: int = 2) -> DataFrame:
    """left_id, right_id, dist of pairs of two sets within tau; ids are told apart by a mark."""
    marked = lambda d, odd: d.withColumns({"tree_id": F.col("tree_id") * 2 + int(odd), "_odd": F.lit(odd)})
    found = self_join(marked(left, False).unionByName(marked(right, True)), tau, q, across="_odd")
    even, odd = (F.when(F.col("a") % 2 == bit, F.col("a")).otherwise(F.col("b")) for bit in (0, 1))
    return found.select((even / 2).cast("long").alias("left_id"), ((odd - 1) / 2).cast("long").alias("right_id"), "dist")

"""Flat trees, a root with leaves of one character each: distances and bounds as native columns.

If the roots are equal, the edit distance is the Levenshtein distance of the leaves: to pair the roots costs nothing,
and to pair none of them costs two nodes more; a root paired with a leaf leaves all other nodes of both trees without a
partner, which is at least as many as the larger tree has leaves. So a distance needs no batch and no shuffle of pairs. It
costs less than a test by positions, which is therefore left out; size gap, bags and histograms stay filters.
The tokens of such trees are few: a bag is a row of bits, and what two bags have in common is counted in words.
Within few edits short trees meet by what is left of their leaves after deletions, so that a range search makes no pairs of
all trees; what meets goes through size gap, bound and distance as other pairs do.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce
from operator import add

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..functions import histograms, letters
from ..functions.branches import factor
from ..plans.scratch import dealt, materialise
from .bounds import pairs, query_blocks, size_bound

#: Beyond so many different tokens bags stay arrays.
MOST_TOKENS = 512
#: Narrow rows are broadcast in larger blocks.
MOST_QUERIES = 100_000
#: Nodes of the largest tree whose leaves are joined by deletions: their variants grow as a power of the size.
SHORT = 32
#: Edits up to which short trees are searched and joined by deletions.
FEW_EDITS = 2
#: Distances of prefixes that a task holds for a level of its trees.
MOST_CELLS = 1 << 23
#: Nodes of the largest tree whose leaves are made tries of: longer strings have little in common.
TRIE_NODES = 256
#: What is left of queries after deletions, broadcast at a time.
MOST_VARIANTS = 500_000
BAGS = {"branch": ("tok",), "positional": ("tok",), "optimistic": ("tok",), "max_rule": ("tok",), "histogram": ("ht", "ft", "lt")}
_HISTOGRAM = dict(zip(("ht", "ft", "lt"), histograms.KINDS, strict=True))


@dataclass(frozen=True)
class Flat:
    """queries and trees: tree_id, n, s (the leaves), row (its number), bags as ``words`` many longs each (0: as an array), and columns kept."""

    queries: DataFrame
    trees: DataFrame
    words: dict[str, int]

    def bag_distance(self, bag: str) -> Column:
        count = self.words[bag]
        if count:
            common = reduce(add, [F.bit_count(F.col(f"q.{bag}{i}").bitwiseAND(F.col(f"t.{bag}{i}"))) for i in range(count)])
        else:
            common = F.size(F.array_intersect(f"q.{bag}", f"t.{bag}"))
        return F.col("q.n") + F.col("t.n") - 2 * common

    def bound(self, kind: str, q: int = 2) -> Column:
        """The native part of a bound: of those by positions it is size gap and bag."""
        if kind == "none":
            return F.lit(0)
        if kind == "size":
            return size_bound()
        if kind == "traversal":
            return distance()
        if kind == "histogram":
            return F.greatest(*[F.ceil(self.bag_distance(b) / histograms.DIVISOR[k]).cast("int") for b, k in _HISTOGRAM.items()])
        bag = F.ceil(self.bag_distance("tok") / factor(q)).cast("int")
        return bag if kind == "branch" else F.greatest(size_bound(), bag)

    def pairs(self, queries: DataFrame | None = None, tau: int | None = None) -> DataFrame:
        return pairs(self.queries if queries is None else queries, self.trees, tau, MOST_QUERIES)


def distance(limit: int | str | None = None) -> Column:
    """Exact; beyond the limit, a number or a column's name, it is limit + 1."""
    if limit is None:
        return F.levenshtein("q.s", "t.s")
    d = F.expr(f"levenshtein(q.s, t.s, {limit})")
    limit = F.col(limit) if isinstance(limit, str) else F.lit(limit)
    return F.when(d < 0, limit + 1).otherwise(d)


def _words(tokens: np.ndarray):
    """A function from arrays of tokens to arrays of longs with a bit for each."""
    width = -(-len(tokens) // 64)

    def run(bags: pa.Array) -> pa.Array:
        size = np.asarray(bags.value_lengths().fill_null(0)).astype(np.int64)
        at = np.searchsorted(tokens, np.asarray(bags.flatten()).astype(np.int64))
        out = np.zeros((len(bags), width), dtype=np.uint64)
        np.bitwise_or.at(out, (np.repeat(np.arange(len(bags)), size), at // 64), np.uint64(1) << (at % 64).astype(np.uint64))
        offsets = np.arange(len(bags) + 1, dtype=np.int32) * np.int32(width)
        return pa.ListArray.from_arrays(pa.array(offsets), pa.array(out.reshape(-1).view(np.int64)))

    return F.arrow_udf(run, "array<bigint>")


def flat(queries: DataFrame, trees: DataFrame, bound: str = "none", keep: tuple[str, ...] = ()) -> Flat | None:
    """Both sets narrowed to what a search with a bound needs, or None if a tree isn't flat or roots differ. keep: columns of both."""
    leaves = F.slice("label", F.lit(2), F.greatest(F.col("n") - 1, F.lit(0)))
    is_flat = F.coalesce((F.array_max("depth") <= 1) & F.forall(leaves, lambda x: F.char_length(x) == 1), F.lit(False))
    shapes = [d.select(is_flat.alias("flat"), F.get("label", F.lit(0)).alias("root")) for d in (queries, trees)]
    seen = shapes[0].union(shapes[1]).agg(F.min("flat").alias("flat"), F.min("root").alias("low"), F.max("root").alias("high")).first()
    if not seen["flat"] or seen["low"] != seen["high"]:
        return None
    columns, words = [], {}
    for bag in BAGS.get(bound, ()):
        every = queries.select(F.explode(bag).alias("x")).union(trees.select(F.explode(bag).alias("x"))).distinct()
        tokens = np.array(sorted(r[0] for r in every.limit(MOST_TOKENS + 1).collect()), dtype=np.int64)
        words[bag] = -(-len(tokens) // 64) if len(tokens) <= MOST_TOKENS else 0
        columns.append((_words(tokens)(bag) if words[bag] else F.col(bag)).alias(bag))
    spread = [F.get(bag, F.lit(i)).alias(f"{bag}{i}") for bag, count in words.items() for i in range(count)]

    def narrow(d: DataFrame, name: str) -> DataFrame:
        d = d.select("tree_id", "n", F.array_join(leaves, "").alias("s"), *keep, *columns)
        return materialise(d.select("tree_id", "n", "s", *keep, *[b for b, count in words.items() if not count], *spread, F.monotonically_increasing_id().alias("row")), name)

    return Flat(narrow(queries, "flat-queries"), dealt(narrow(trees, "flat-trees")), words)


def _variants(s: str, tau: int) -> Column:
    """Hashes of what is left of a string after up to tau deletions."""

    def shorter(v: Column) -> Column:
        at = F.sequence(F.lit(1), F.char_length(v))
        left = F.transform(at, lambda i: F.concat(F.substring(v, F.lit(1), i - 1), F.substring(v, i + 1, F.char_length(v))))
        return F.when(F.char_length(v) > 0, left).otherwise(F.array().cast("array<string>"))

    last = F.array(s)
    every = [last]
    for _ in range(tau):
        last = F.array_distinct(F.flatten(F.transform(last, shorter)))
        every.append(last)
    return F.transform(F.concat(*every), lambda v: F.xxhash64(v))


def range_search(sets: Flat, tau: int, bound: str, q: int = 2, every: bool = False) -> DataFrame:
    """query_id, tree_id, dist of all trees within tau. Within few edits, short trees are reached by deletions (``close_pairs``
    says why none is lost), and only pairs with a longer one are all made; every: no such index, all pairs are."""
    sized = bound not in ("none", "histogram")

    def refined(near: DataFrame, *more: Column) -> DataFrame:
        if bound not in ("none", "size"):
            near = near.filter(sets.bound(bound, q) <= tau)
        ids = F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id")
        return near.select(*more, *ids, distance(tau).alias("dist")).filter(F.col("dist") <= tau)

    if every or tau > FEW_EDITS:
        return refined(sets.pairs(tau=tau if sized else None))
    is_short = F.col("n") <= SHORT
    some, rest = sets.queries.filter(is_short), sets.trees.filter(is_short)
    parts = int(rest.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    variants = F.explode(_variants("s", tau)).alias("v")
    trees = rest.repartition(parts, "row").select("row", F.struct(*rest.columns).alias("t"), variants)
    count, held = some.select(F.count("*"), F.coalesce(F.sum(F.size(_variants("s", tau))), F.lit(0))).first()
    found = []
    for block in query_blocks(some, max(1, MOST_VARIANTS * count // max(held, MOST_VARIANTS))):
        met = trees.join(F.broadcast(block.select(F.struct(*block.columns).alias("q"), variants)), "v")
        if sized:
            met = met.filter(size_bound() <= tau)
        # a pair meets once for each string in common; as trees are dealt by their row, to tell these apart needs no shuffle
        found.append(refined(met, F.col("row"), F.col("q.row").alias("query_row")).distinct().drop("row", "query_row"))
    if not sets.queries.select("n").union(sets.trees.select("n")).filter(~is_short).isEmpty():
        found.append(refined(pairs(sets.queries.filter(~is_short), sets.trees, tau if sized else None, MOST_QUERIES)))
        found.append(refined(pairs(some, sets.trees.filter(~is_short), tau if sized else None, MOST_QUERIES)))
    return reduce(DataFrame.unionByName, found)


def distance_counts(queries: DataFrame, trees: DataFrame) -> DataFrame:
    """value, pairs: how many pairs of a query and a tree are at each distance. Both: s (the leaves), held (trees that a row stands
    for, of which there are less than 2^53 pairs). No pair leaves a task, only a row for each distance."""

    def counted(block: DataFrame) -> DataFrame:
        rows = block.select("s", "held").toArrow()
        some, weights = rows.column("s").to_pylist(), rows.column("held").to_numpy()

        def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            one, found = letters.Trie(some, weights), np.zeros(0)
            wide = sum(map(len, one.weights))
            for batch in it:
                batch = batch.sort_by("s")  # neighbours have prefixes in common
                step = max(16, MOST_CELLS // wide)
                for i in range(0, len(batch), step):
                    part = batch.slice(i, step)
                    more = letters.counts(one, letters.Trie(part.column("s").to_pylist(), part.column("held").to_numpy()))
                    found, more = (np.pad(x, (0, max(len(found), len(more)) - len(x))) for x in (found, more))
                    found = found + more
            at = np.flatnonzero(found)
            yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(np.rint(found[at]).astype(np.int64))], names=["value", "pairs"])

        return dealt(trees.select("s", "held")).mapInArrow(run, "value bigint, pairs bigint")

    blocks = query_blocks(queries.withColumn("tree_id", F.xxhash64("s")), MOST_QUERIES)
    return reduce(DataFrame.unionByName, map(counted, blocks)).groupBy("value").agg(F.sum("pairs").alias("pairs"))


def _tries(it: Iterator[pa.RecordBatch], wide: int) -> Iterator[tuple[letters.Trie, pa.RecordBatch]]:
    """Tries of neighbouring trees (s, held and more), so many at a time as a table of ``wide`` rows may have."""
    step = max(16, MOST_CELLS // wide)
    for batch in it:
        batch = batch.sort_by("s")
        for i in range(0, len(batch), step):
            part = batch.slice(i, step)
            yield letters.Trie(part.column("s").to_pylist(), part.column("held").to_numpy()), part


def _ranged(trees: DataFrame) -> DataFrame:
    """Trees dealt by the order of their leaves, to some tasks for each core: a task leaves a row for each query and distance."""
    spark = trees.sparkSession
    return trees.repartitionByRange(min(int(spark.conf.get("spark.sql.shuffle.partitions")), 4 * spark.sparkContext.defaultParallelism), "s")


def few_nodes(sets: Flat) -> int:
    """The nodes of the largest tree, 0 if these are too many for tries."""
    most = sets.queries.select("n").union(sets.trees.select("n")).agg(F.max("n")).first()[0] or 1
    return most if most <= TRIE_NODES else 0


def query_counts(sets: Flat, held: str | None = None) -> DataFrame:
    """query_id, value, pairs: for each query how many trees are at each distance; held: a column of trees that a row stands for.
    For sets with ``few_nodes``. Prefixes in common are worked out once on both sides; no pair leaves a task."""
    trees = _ranged(sets.trees.select("s", (F.col(held) if held else F.lit(1)).cast("long").alias("held")))

    def counted(block: DataFrame) -> DataFrame:
        rows = block.select("tree_id", "s").toArrow().combine_chunks()
        ids, some = rows.column("tree_id").to_numpy(), rows.column("s").to_pylist()

        def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            one, found = letters.Trie(some, np.ones(len(some))), np.zeros((len(some), 0))
            for two, _ in _tries(it, sum(map(len, one.weights))):
                more = letters.counts_by_row(one, two)
                found, more = (np.pad(x, ((0, 0), (0, max(found.shape[1], more.shape[1]) - x.shape[1]))) for x in (found, more))
                found = found + more
            at, value = np.nonzero(found)
            yield pa.RecordBatch.from_arrays([pa.array(ids[at]), pa.array(value, pa.int64()), pa.array(np.rint(found[at, value]).astype(np.int64))], names=["query_id", "value", "pairs"])

        return trees.mapInArrow(run, "query_id bigint, value bigint, pairs bigint")

    blocks = query_blocks(sets.queries, max(1, min(MOST_QUERIES, MOST_CELLS // few_nodes(sets))))
    return reduce(DataFrame.unionByName, map(counted, blocks)).groupBy("query_id", "value").agg(F.sum("pairs").alias("pairs"))


def within(queries: DataFrame, trees: DataFrame, limit: str) -> DataFrame:
    """query_id, tree_id, dist of all pairs within the limit, a column of the queries, by tries as in ``query_counts``."""
    trees = _ranged(trees.select("tree_id", "s", F.lit(1).alias("held")))

    def close(block: DataFrame) -> DataFrame:
        rows = block.select("tree_id", "s", F.col(limit).cast("long").alias("limit")).toArrow().combine_chunks()
        ids, some, most = rows.column("tree_id").to_numpy(), rows.column("s").to_pylist(), rows.column("limit").to_numpy()

        def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            one = letters.Trie(some, np.ones(len(some)))
            for two, part in _tries(it, sum(map(len, one.weights))):
                known = part.column("tree_id").to_numpy()
                for a, b, dist in letters.close(one, two, most):
                    yield pa.RecordBatch.from_arrays([pa.array(ids[a]), pa.array(known[b]), pa.array(dist.astype(np.int32))], names=["query_id", "tree_id", "dist"])

        return trees.mapInArrow(run, "query_id bigint, tree_id bigint, dist int")

    return reduce(DataFrame.unionByName, map(close, query_blocks(queries, MOST_QUERIES)))


def _kth(rows: DataFrame, value: Column, k: int, name: str, held: Column | None = None) -> DataFrame:
    """query_id and the k-th smallest value of a query's pairs, the largest if there are fewer. held: trees that a pair stands for."""
    return _kth_counted(rows.groupBy(F.col("q.tree_id").alias("query_id"), value.alias("v")).agg((F.count("*") if held is None else F.sum(held)).alias("c")), k, name)


def _kth_counted(counted: DataFrame, k: int, name: str) -> DataFrame:
    """The same from query_id, v, c: so many trees of a query are at a value."""
    upto = counted.withColumn("upto", F.sum("c").over(W.partitionBy("query_id").orderBy("v")))
    return materialise(upto.groupBy("query_id").agg(F.coalesce(F.min(F.when(F.col("upto") >= k, F.col("v"))), F.max("v")).alias(name)), name)


def knn_rounds(sets: Flat, k: int, bound: str, q: int = 2) -> tuple[DataFrame, DataFrame]:
    """(answers, verified) as those of other trees. Only counts by query and value, and pairs within the radius, leave a task.

    The optimistic bound starts from size gaps, whose counts need no pairs; bags are compared within the radius, and only
    as bits: a distance that stops at the radius costs less than to intersect arrays."""
    cheap = sets.bound(bound, q)
    staged = bound == "optimistic"
    by_dist = W.partitionBy("query_id").orderBy("dist", "tree_id")

    def asked(known: DataFrame) -> DataFrame:
        return sets.queries.join(F.broadcast(known), sets.queries["tree_id"] == F.col("query_id")).drop("query_id")

    if bound == "none" and few_nodes(sets):
        radius = _kth_counted(query_counts(sets).toDF("query_id", "v", "c"), k, "radius")
        every = pairs(sets.queries, sets.trees, None, MOST_QUERIES).select(F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id"), distance().alias("dist"))
        found = materialise(within(asked(radius), sets.trees, "radius"), "within")
        return found.withColumn("rank", F.row_number().over(by_dist)).filter(F.col("rank") <= k), every
    if bound == "none":
        first = sets.pairs()
    elif staged:
        sizes = materialise(sets.trees.groupBy("n").agg(F.count("*").alias("held")), "sizes")
        least = _kth(pairs(sets.queries, sizes, None, MOST_QUERIES), size_bound(), k, "least", F.col("t.held"))
        first = sets.pairs(asked(least)).filter(size_bound() <= F.col("q.least"))
    else:
        least = _kth(sets.pairs(), cheap, k, "least")
        first = sets.pairs(asked(least)).filter(cheap <= F.col("q.least"))
    radius = _kth(first, distance(), k, "radius")
    near = sets.pairs(asked(radius))
    if staged:
        near = near.filter(size_bound() <= F.col("q.radius"))
    left = near.filter(cheap <= F.col("q.radius"))
    ids = F.col("q.tree_id").alias("query_id"), F.col("t.tree_id").alias("tree_id")
    cut = (near if staged and not sets.words["tok"] else left).select(*ids, distance("q.radius").alias("dist"), F.col("q.radius").alias("radius"))  # most pairs end early
    found = materialise(cut.filter(F.col("dist") <= F.col("radius")).drop("radius"), "within")
    return found.withColumn("rank", F.row_number().over(by_dist)).filter(F.col("rank") <= k), left.select(*ids, distance().alias("dist"))


def close_pairs(trees: DataFrame, tau: int) -> DataFrame:
    """a < b and dist of all pairs of different trees within tau. trees: tree_id, s.

    Strings within tau edits have a common string that both become by at most tau deletions: where an edit is a
    replacement, both lose that place, else the longer one does."""
    left = trees.select("tree_id", "s", F.col("s").alias("v"))
    every = left
    for _ in range(tau):
        at = F.explode(F.sequence(F.lit(1), F.char_length("v")))
        left = left.filter(F.char_length("v") > 0).select("tree_id", "s", "v", at.alias("i"))
        left = left.select("tree_id", "s", F.concat(F.expr("substring(v, 1, i - 1)"), F.expr("substring(v, i + 1)")).alias("v")).distinct()
        every = every.union(left)
    every = every.distinct()
    a, b = every.toDF("a", "x", "v"), every.toDF("b", "y", "v")
    near = a.join(b, "v").filter(F.col("a") < F.col("b")).select("a", "b", F.levenshtein("x", "y", tau).alias("dist"))
    return near.filter(F.col("dist") >= 0).distinct()

"""N-gram Jaccard join by a MinHash LSH forest, with exact verification.

A text is the set of its word shingles (five words; a text of one to four words is one shingle). Equal sets
are one node. Each node has a signature from one permutation of its shingles with borrowed empty bins, cut
into trees: a tree's label is a sequence of bytes, kept as one 64-bit number, so that labels in order are the
paths of a prefix trie and a shorter prefix is a shift. A trie node is the nodes of one tree that share a prefix; its
smallest and largest member come from those of the trie nodes one level below, so the levels are built from the
leaves upwards, and only paths that two nodes share somewhere are kept.

Matched prefixes are shortened adaptively. Nodes that share the whole label of a tree are verified first, each
against the smallest of its trie node, and verified links make classes. Then the prefix gets one level shorter, but
only where a trie node still holds several classes; members that are in one class already are done with. This goes on up
to the level at which the chance that two sets at the threshold have met in some tree reaches the target recall
(``prefix_depth``; one level further for sets of less than ``small`` shingles, whose bins repeat). In what is
still mixed there, members of different classes are verified with one another: in pairs in trie nodes of up to
``FEW`` members, else between blocks, whose sets meet in a product; only verified links leave a block.

Links inside a class are counted between blocks too. There a set is held as its difference from one set of its
class, and common shingles follow from common differences, so what travels is what near copies don't share. Exact
counts need every pair of different sets of a class once; copies are one set. A block has about ``BLOCK`` members
and ``BLOCK_BYTES`` at most, but for a single larger set. Verification compares whole sets: Jaccard = common / all, in integers.

Defined results: texts without words (null, empty) have no shingles, no link and a class of their own. A class
is named by its smallest document id. Copies are linked with one another and have the links of their set.
Rows that repeat id and text stay or go together in ``keep_one``, which keeps columns of any name. Texts of any length
are read whole. Empty tables give empty results.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from ..plans.scratch import mark, release
from .common import UPPER, materialise, spread, without

_TABLE = bytes.maketrans(UPPER.encode(), UPPER.lower().encode())
#: The words of UTF-8 text as bytes, once A-Z are lower case.
_WORDS = re.compile(rb"[0-9a-z\x80-\xff]+")
TREES, LEVELS, BLOCK, FEW = 32, 8, 512, 16
BLOCK_BYTES = 16 << 20
#: Shingles that so many sets of a block share are multiplied as pairs, more common ones as a matrix.
RARE = 24
_BINS = TREES * LEVELS
_EMPTY = np.uint64(2**64 - 1)
_BORROW = np.random.default_rng(20_240_229).integers(0, _BINS, size=(64, _BINS))


class WordHashes(dict):
    def __missing__(self, word: bytes) -> int:
        if len(self) > 120_000:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    return x ^ (x >> np.uint64(29))


def shingles(text: bytes, hashes: WordHashes, n: int = 5) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word n-grams."""
    ws = _WORDS.findall(text.translate(_TABLE))
    if not ws:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, ws), dtype=np.uint64, count=len(ws))
    size = min(n, len(h))
    out = np.full(len(h) - size + 1, size, dtype=np.uint64)
    for i in range(size):
        out = _mix(out + h[i : len(h) - size + 1 + i])
    return np.unique(out)


def signature(s: np.ndarray) -> np.ndarray:
    """One label for each tree, as signed 64-bit numbers; the first level is the highest byte."""
    h = _mix(s * np.uint64(0xD1342543DE82EF95) + np.uint64(1))
    low = np.full(_BINS, _EMPTY)
    np.minimum.at(low, (h % np.uint64(_BINS)).astype(np.int64), h // np.uint64(_BINS))
    empty = low == _EMPTY
    for row in _BORROW:
        if not empty.any():
            break
        lent = low[row]
        take = empty & (lent != _EMPTY)
        filled = np.where(take, lent, low)
        empty, low = empty & ~take, np.where(take, filled, low)
    if empty.any():
        low[empty] = low[~empty].min()
    levels = (_mix(low) >> np.uint64(56)).reshape(TREES, LEVELS)
    out = np.zeros(TREES, dtype=np.uint64)
    for k in range(LEVELS):
        out = out << np.uint64(8) | levels[:, k]
    return out.view(np.int64)


def prefix_depth(threshold: float, target: float, trees: int = TREES, levels: int = LEVELS) -> int:
    """The level up to which prefixes are shortened: two sets at the threshold meet in some tree with the target probability."""
    depth = levels
    while depth > 1 and 1 - (1 - threshold**depth) ** trees < target:
        depth -= 1
    return depth


def _features(docs: DataFrame, id_col: str, text_col: str, n: int) -> DataFrame:
    """id, text_hash, node, size, labels of every row."""

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in it:
            nodes, sizes, labels = [], [], []
            for t in batch.column(2).cast(pa.binary()):
                s = shingles(t.as_py(), hashes, n)
                sizes.append(len(s))
                nodes.append(xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None)
                labels.append(signature(s) if len(s) else np.zeros(0, np.int64))
            offsets = np.concatenate([[0], np.cumsum([len(x) for x in labels])]).astype(np.int32)
            flat = np.concatenate([np.zeros(0, np.int64), *labels])
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(nodes, pa.binary()), pa.array(sizes, pa.int32()), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))], names=["id", "text_hash", "node", "size", "labels"])

    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = spread(docs).select(F.col(id_col).alias("id"), F.xxhash64(text).alias("text_hash"), text.alias("text"))
    return rows.mapInArrow(run, f"id {docs.schema[id_col].dataType.simpleString()}, text_hash bigint, node binary, size int, labels array<bigint>")


def _sets(docs: DataFrame, wanted: DataFrame, id_col: str, text_col: str, n: int, broadcast_ids: int) -> DataFrame:
    """wanted: id, node. node, set of those nodes, from one row each."""
    count = wanted.count()
    text = F.coalesce(F.col(text_col), F.lit(""))
    rows = docs.select(F.col(id_col).alias("id"), text.alias("text"))
    ids = wanted.select(F.col("id").alias("_id"), F.col("node").alias("_node"))
    rows = rows.join(F.broadcast(ids) if count <= broadcast_ids else ids, F.col("id").eqNullSafe(F.col("_id"))).select("_node", "text")

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = WordHashes()
        for batch in it:
            nodes, sets = [], []
            for node, t in zip(batch.column(0).to_pylist(), batch.column(1).cast(pa.binary()), strict=True):
                s = shingles(t.as_py(), hashes, n)
                if len(s) and xxhash.xxh3_128_digest(raw := s.tobytes()) == node:  # not another text of the same id
                    nodes.append(node)
                    sets.append(raw)
            yield pa.RecordBatch.from_arrays([pa.array(nodes, pa.binary()), pa.array(sets, pa.binary())], names=["node", "set"])

    found = rows.mapInArrow(run, "node binary, set binary")
    return materialise(found.groupBy("node").agg(F.first("set").alias("set")), "sets")  # rows may repeat an id


def _close(a: bytes, b: bytes, num: int, den: int) -> bool:
    x, y = np.frombuffer(a, np.uint64), np.frombuffer(b, np.uint64)
    if len(x) * den < len(y) * num or len(y) * den < len(x) * num:
        return False
    at = np.minimum(np.searchsorted(x, y), len(x) - 1)
    common = int((x[at] == y).sum())
    return common * den >= num * (len(x) + len(y) - common)


def _verify(pairs: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """The pairs (a, b) whose sets are close."""
    with_a = pairs.join(sets.select(F.col("node").alias("a"), F.col("set").alias("set_a")), "a")
    with_both = with_a.join(sets.select(F.col("node").alias("b"), F.col("set").alias("set_b")), "b").select("a", "b", "set_a", "set_b")

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            keep = [_close(x.as_py(), y.as_py(), num, den) for x, y in zip(batch.column(2), batch.column(3), strict=True)]
            yield batch.select(["a", "b"]).filter(pa.array(keep, pa.bool_()))

    return with_both.mapInArrow(run, "a binary, b binary")


def _close_matrix(sets: list[np.ndarray], num: int, den: int, sizes: np.ndarray | None = None, apart: np.ndarray | None = None, whole: int = 0) -> np.ndarray:
    """Which of the sets are close, all against all; the diagonal is false.

    With sizes, apart and whole, ``sets`` are signed differences from a set of ``whole`` shingles, of which a set lacks ``apart``."""
    n = len(sets)
    if sizes is None:
        sizes, apart = np.array([len(s) for s in sets], dtype=np.int64), np.zeros(n, dtype=np.int64)
    flat, owner = np.concatenate([np.zeros(0, np.uint64), *sets]), np.repeat(np.arange(n), [len(s) for s in sets])
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    fresh = np.ones(len(flat), dtype=bool)
    fresh[1:] = flat[1:] != flat[:-1]
    start = np.nonzero(fresh)[0]
    count = np.diff(np.append(start, len(flat)))
    common = np.zeros(n * n, dtype=np.int64)
    rare = np.nonzero((count > 1) & (count <= RARE))[0]  # what one set has alone is never common
    for part in np.array_split(rare, max(1, int((count[rare] ** 2).sum()) >> 22)):
        times = np.repeat(count[part], count[part])
        left = owner[_runs(start[part], count[part])]
        right = owner[_runs(np.repeat(start[part], count[part]), times)]
        common += np.bincount(np.repeat(left, times) * n + right, minlength=n * n)
    common = common.reshape(n, n)
    often = np.nonzero(count > RARE)[0]
    for low in range(0, len(often), 2048):
        part = often[low : low + 2048]
        x = np.zeros((n, len(part)), dtype=np.float32)
        x[owner[_runs(start[part], count[part])], np.repeat(np.arange(len(part)), count[part])] = 1
        common += (x @ x.T).astype(np.int64)
    common += whole - apart[:, None] - apart[None, :] if whole else 0
    close = common * den >= num * (sizes[:, None] + sizes[None, :] - common)
    np.fill_diagonal(close, False)
    return close


def _runs(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... for length[0] numbers, then the same for the next."""
    ends = np.cumsum(length)
    return np.repeat(start - (ends - length), length) + np.arange(int(ends[-1]) if len(ends) else 0)


def _blocks(count, shingles_) -> "F.Column":
    """How many blocks a group of so many sets, with so many shingles together, is cut into."""
    return F.greatest(F.ceil(count / BLOCK), F.ceil(shingles_ * 8 / BLOCK_BYTES)).cast("int")


def _in_blocks(rows: DataFrame, group: str) -> DataFrame:
    """rows: node, blocks and the group's column. Each node goes to every pair (i, j) of blocks that its own is part of."""
    placed = rows.withColumn("block", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    other = placed.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    return other.withColumns({"i": F.least("block", "other"), "j": F.greatest("block", "other")}).drop("other", "blocks")


def _differences(members: DataFrame, sets: DataFrame) -> DataFrame:
    """members: node, label, copies. node, label, copies, size, apart, whole, set: what a set has more than that of its
    class, and, marked by a flipped lowest bit of the mixed hash, what it lacks."""
    own = members.join(sets, "node").join(sets.select(F.col("node").alias("label"), F.col("set").alias("base")), "label")

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in it:
            sizes, apart, whole, out = [], [], [], []
            for x, y in zip(batch.column(3), batch.column(4), strict=True):
                a, b = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                lacks = np.setdiff1d(b, a, assume_unique=True)
                sizes.append(len(a))
                apart.append(len(lacks))
                whole.append(len(b))
                out.append(np.concatenate([_mix(np.setdiff1d(a, b, assume_unique=True)), ~_mix(lacks)]).tobytes())
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(sizes, pa.int64()), pa.array(apart, pa.int64()), pa.array(whole, pa.int64()), pa.array(out, pa.binary())], names=["node", "label", "copies", "size", "apart", "whole", "set"])

    return own.select("node", "label", "copies", "set", "base").mapInArrow(run, "node binary, label binary, copies bigint, size bigint, apart bigint, whole bigint, set binary")


def _count_inside(members: DataFrame, sets: DataFrame, num: int, den: int) -> DataFrame:
    """members: node, label, copies. For each node the documents linked with it inside its class."""
    several = members.groupBy("label").agg(F.count("*").alias("m")).filter("m > 1").select("label")
    apart = materialise(_differences(members.join(several, "label", "left_semi"), sets), "differences")
    sizes = apart.groupBy("label").agg(_blocks(F.count("*"), F.sum(F.octet_length("set")) / 8).alias("blocks"))
    full = _in_blocks(apart.join(sizes, "label"), "label")

    def run(key, table):
        _, i, j = (k.as_py() for k in key)
        block = np.array(table.column("block"))
        copies, size, lacks = (np.array(table.column(c), dtype=np.int64) for c in ("copies", "size", "apart"))
        close = _close_matrix([np.frombuffer(s.as_py(), np.uint64) for s in table.column("set")], num, den, size, lacks, table.column("whole")[0].as_py())
        if i != j:
            close &= block[:, None] != block[None, :]
        return pa.table({"node": table.column("node"), "links": pa.array(close @ copies, pa.int64())})

    return full.groupBy("label", "i", "j").applyInArrow(run, "node binary, links bigint").groupBy("node").agg(F.sum("links").alias("links"))


class Join:
    """The classes of a table; ``count_links`` adds the number of links of every document."""

    def __init__(self, docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", n: int = 5, threshold: tuple[int, int] = (4, 5), target: float = 0.99999, small: int = 64, broadcast_ids: int = 200_000):
        num, den = self.threshold = threshold
        self.begin = mark()
        self.rows = materialise(_features(docs, id_col, text_col, n), "features")
        self.depth = prefix_depth(num / den, target)
        by_set = self.rows.filter("node is not null").groupBy("node").agg(F.min("id").alias("id"), F.count("*").alias("copies"), F.first("size").alias("size"), F.first("labels").alias("labels"))
        self.nodes = materialise(by_set, "nodes")
        self.last = max(1, self.depth - 1)  # the level of small sets
        # sets of nearly equal size meet at one of the last levels at least; a path counts only where it is shared there
        ends = F.array_compact(F.array(F.lit(self.depth), F.when(F.col("size") * num < small * den, self.last)))
        paths = self.nodes.select("node", "size", F.explode(F.array_distinct(ends)).alias("level"), "labels").select("node", "size", "level", F.posexplode("labels").alias("tree", "label"))
        paths = paths.withColumn("bucket", F.xxhash64("tree", "level", F.expr(f"shiftright(label, {8 * LEVELS} - 8 * level)")))
        shared = paths.groupBy("bucket").agg(F.min("node").alias("x"), F.max("node").alias("y")).filter("x < y").select("bucket")
        self.ends = materialise(paths.join(shared, "bucket").select("bucket", "node", "size", "level", "tree", "label"), "ends")
        self.paths = materialise(self.ends.groupBy("node", "tree").agg(F.first("label").alias("label"), F.first("size").alias("size")), "paths")

        met = self.paths.select("node").distinct()
        self.sets = _sets(docs, self.nodes.select("id", "node").join(met, "node", "left_semi"), id_col, text_col, n, broadcast_ids)
        self.labels, tried = None, None
        for level in range(LEVELS, self.last - 1, -1):
            mixed = self._mixed(self._members(level) if level > self.depth else self.ends.filter(F.col("level") == level).select("bucket", "node", "size"), level)
            stars = mixed.filter("label <> to.label").select(F.least("node", "to.node").alias("a"), F.greatest("node", "to.node").alias("b")).distinct()
            stars = materialise(stars if tried is None else stars.join(tried, ["a", "b"], "left_anti"), "stars")
            tried = stars if tried is None else tried.unionByName(stars)
            self._merge(_verify(stars, self.sets, num, den))
        self.across = materialise(self._across(tried), "across")
        self.merged = None
        if self.across.limit(1).count():
            self.merged = components(self._named(self.across))

    def _members(self, level: int) -> DataFrame:
        """bucket (a trie node), node, size of the paths cut at a level."""
        cut = F.expr(f"shiftright(label, {8 * (LEVELS - level)})")
        return self.paths.select(F.xxhash64("tree", F.lit(level), cut).alias("bucket"), "node", "size")

    def _mixed(self, members: DataFrame, level: int = 0) -> DataFrame:
        """bucket, node, size, label, held, bytes, to of the trie nodes that hold several classes; ``to`` is the member of
        one that the others are verified against: another one at each level."""
        label = F.col("node").alias("label")
        own = members.withColumn("label", label) if self.labels is None else members.join(self.labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
        to = F.min(F.struct(F.xxhash64("node", F.lit(level)).alias("h"), F.col("node").alias("node"), F.col("label").alias("label"))).alias("to")
        several = own.groupBy("bucket").agg(F.min("label").alias("x"), F.max("label").alias("y"), F.count("*").alias("held"), F.sum("size").alias("shingles"), to).filter("x < y").select("bucket", "held", "shingles", "to")
        return materialise(own.join(several, "bucket"), "mixed")

    def _named(self, links: DataFrame) -> DataFrame:
        """Links of nodes as links (a, b) of their classes."""
        for side in "ab":
            links = links.join(self.labels.select(F.col("node").alias(side), F.col("label").alias(f"l{side}")), side, "left").withColumn(f"l{side}", F.coalesce(f"l{side}", side))
        return links.select(F.col("la").alias("a"), F.col("lb").alias("b"))

    def _merge(self, links: DataFrame) -> None:
        links = materialise(links, "verified")
        if self.labels is None:
            self.labels = components(links)
            return
        if not links.limit(1).count():
            return
        into = components(self._named(links)).select(F.col("node").alias("label"), F.col("label").alias("into"))
        fresh = links.select(F.col("a").alias("node")).union(links.select(F.col("b").alias("node"))).distinct().join(self.labels, "node", "left_anti")
        known = self.labels.union(fresh.select("node", F.col("node").alias("label")))
        self.labels = materialise(known.join(into, "label", "left").select("node", F.coalesce("into", "label").alias("label")), "labels")

    def _across(self, tried: DataFrame) -> DataFrame:
        """The links (a, b) between classes that share a bucket: small buckets in pairs, large ones in blocks."""
        num, den = self.threshold
        mixed = self._mixed(self.ends.select("bucket", "node", "size"))
        few = mixed.filter(F.col("held") <= FEW)
        left, right = few.select("bucket", F.col("node").alias("a"), F.col("label").alias("x")), few.select("bucket", F.col("node").alias("b"), F.col("label").alias("y"))
        pairs = left.join(right, "bucket").filter("a < b and x <> y").select("a", "b").distinct().join(tried, ["a", "b"], "left_anti")
        many = mixed.filter(F.col("held") > FEW).withColumn("blocks", _blocks(F.col("held"), F.col("shingles"))).select("bucket", "node", "label", "blocks")
        dealt = _in_blocks(many, "bucket").join(self.sets, "node")

        def run(key, table):
            sets = [np.frombuffer(x.as_py(), np.uint64) for x in table.column("set")]
            close = np.triu(_close_matrix(sets, num, den))
            label = np.array(table.column("label").to_pylist(), dtype=object)
            i, j = np.nonzero(close & (label[:, None] != label[None, :]))
            node = table.column("node")
            one, two = [node[int(k)].as_py() for k in i], [node[int(k)].as_py() for k in j]
            return pa.table({"a": pa.array(list(map(min, one, two)), pa.binary()), "b": pa.array(list(map(max, one, two)), pa.binary())})

        found = dealt.groupBy("bucket", "i", "j").applyInArrow(run, "a binary, b binary")
        return _verify(pairs, self.sets, num, den).union(found).distinct()

    def classes(self) -> DataFrame:
        """node, label, id, copies of every set."""
        out = self.nodes.select("node", "id", "copies").join(self.labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
        if self.merged is not None:
            out = out.join(self.merged.select(F.col("node").alias("label"), F.col("label").alias("into")), "label", "left").withColumn("label", F.coalesce("into", "label")).drop("into")
        return out

    def report(self, count_links: bool = True) -> DataFrame:
        """One row per document: id, text_hash, class_id and n_links."""
        classes = self.classes()
        names = classes.groupBy("label").agg(F.min("id").alias("class_id"))
        out = classes.join(names, "label").select("node", "class_id", "copies")
        if count_links:
            num, den = self.threshold
            inside = self.nodes.select("node", "copies").join(self.labels, "node")
            counted = _count_inside(inside, self.sets, num, den)
            both = self.across.union(self.across.select("b", "a")).toDF("node", "other")
            other = self.nodes.select(F.col("node").alias("other"), F.col("copies").alias("links"))
            counted = counted.union(both.join(other, "other").select("node", "links")).groupBy("node").agg(F.sum("links").alias("links"))
            out = out.join(counted, "node", "left").withColumn("n_links", F.coalesce("links", F.lit(0).cast("long")) + F.col("copies") - 1).drop("links")
        out = materialise(out, "classes")  # as a table, a set with very many copies can be split by the join
        release(out.sparkSession, self.begin, out, self.rows)
        alone = [F.when(F.col("node").isNull(), F.col("id")).otherwise(F.col("class_id")).alias("class_id")]
        alone += [F.coalesce("n_links", F.lit(0).cast("long")).alias("n_links")] if count_links else []
        return self.rows.select("id", "text_hash", "node").join(out, "node", "left").select("id", "text_hash", *alone)


def classify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """One row per document: id, class_id, n_links."""
    return Join(docs, id_col, text_col, **options).report().select(F.col("id").alias(id_col), "class_id", "n_links")


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", **options) -> DataFrame:
    """The documents with the smallest id of their class, with all columns; rows without id stay if they are alone."""
    found = Join(docs, id_col, text_col, **options).report(count_links=False)
    gone = found.filter(~F.col("id").eqNullSafe(F.col("class_id"))).select("id", F.col("text_hash").alias("hash"))
    return without(docs, gone, id_col, text_col)

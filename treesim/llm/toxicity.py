"""Toxicity by the nearest labelled examples: exact TF-IDF cosine over a block-max inverted index.

A text's vector has every one of its words, with the weight (1 + ln tf) * ln(1 + N / df) * log2(2 + a / max(1, c)):
N and df are counted over all documents; a and c are the toxic and the other labelled examples that hold the
word, so that words which set toxic examples apart weigh more. No word is left out, and vectors have length one.
(Words that no labelled example holds can't meet one: they count in the length of a vector, with the weight of a
word of one document, and nowhere else.)

All labelled examples are indexed with all their words. Long postings are cut into blocks of examples, each with its
largest weight. A query adds up its short postings, bounds every example by the largest weights that the long ones
have in its block, takes the k best bounds to get a least cosine, and works out the cosine of those examples alone
whose bound reaches it, so the k nearest are exact. Examples that share their strongest word stand together, which makes bounds tight.

Neighbours vote with weight 1 / (1 + ``sharpness`` * (1 - cosine)); votes are calibrated by isotonic regression on
the examples' own leave-one-out votes. Evidence is the nearest examples with their cosines, and the words that
count most in the cosine with the nearest. Texts are shown to workers as hashes of their words.

Bounds, as parameters: ``max_examples`` labelled rows are learned from (those with the smallest hash of their id;
all if there are fewer), of these as many as have ``max_words`` different words together. Both bound what is broadcast.

Defined results: null and empty texts, and texts without a word of any example, have no neighbour; their score is
the share of toxic ones among examples without words, drawn to the middle. Labels that are null are left out; a row
labelled twice counts as toxic if any label says so; toxic examples with the same words in the same order count once. Without labelled
examples, or with one class only, all scores are the (smoothed) share of toxic examples. Repeated rows give repeated
rows, ties go to the smaller example id. Texts of any length are read whole. Columns of any name are kept, but for
the text and the columns that ``score`` makes, which take their place. Empty tables give empty results.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from ..plans.scratch import mark, release
from .common import materialise, spread, unused, words

BLOCK, COMMON, BATCH = 64, 16, 48
MADE = ("score", "neighbours", "nearest", "cosines", "terms")


def _runs(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... for length[0] numbers, then the same for the next."""
    ends = np.cumsum(length)
    return np.repeat(start - (ends - length), length) + np.arange(int(ends[-1]) if len(ends) else 0)


class BlockMaxIndex:
    """Exact k nearest by inner product of unit vectors, given as (term ids, weights), for many queries at once.

    Short postings are added up for all their examples. Long ones (of words in more than 1 / ``COMMON`` of the examples)
    are cut into blocks of examples with the largest weight of each. A block is evaluated for those queries alone whose
    best sum in it, with the largest weights of the long postings, can still reach their k-th best."""

    def __init__(self, vectors: list[tuple[np.ndarray, np.ndarray]], n_terms: int):
        self.size, self.blocks = len(vectors), -(-len(vectors) // BLOCK)
        sizes = np.array([len(t) for t, _ in vectors], dtype=np.int64)
        term = np.concatenate([np.zeros(0, np.int64), *(t for t, _ in vectors)]).astype(np.int64)
        weight = np.concatenate([np.zeros(0), *(w for _, w in vectors)])
        example = np.repeat(np.arange(self.size, dtype=np.int64), sizes)
        long = long_postings(vectors, n_terms)
        self.row = np.full(n_terms, -1, dtype=np.int64)
        self.row[long] = np.arange(int(long.sum()))
        common = long[term]
        self.long = np.zeros((int(long.sum()), self.size))
        self.long[self.row[term[common]], example[common]] = weight[common]
        self.edges = np.arange(0, self.size, BLOCK)
        self.top = np.maximum.reduceat(self.long, self.edges, axis=1) if self.size else np.zeros((len(self.long), 0))
        term, example, weight = term[~common], example[~common], weight[~common]
        order = np.lexsort((example, term))
        self.who, self.weight = example[order], weight[order]
        self.of_term = np.searchsorted(term[order], np.arange(n_terms + 1))

    def nearest(self, queries: list[tuple[np.ndarray, np.ndarray]], k: int, without: list[int] | None = None) -> Iterator[list[tuple[float, int]]]:
        """For each query (cosine, example), highest first, of equal ones the smallest example; cosines above 0 only.
        without: an example for each query that isn't one of its neighbours."""
        for at in range(0, len(queries), BATCH):
            yield from self._batch(queries[at : at + BATCH], k, None if without is None else without[at : at + BATCH])

    def _batch(self, queries, k, without):
        n, size = len(queries), self.size
        if not size:
            yield from ([] for _ in queries)
            return
        ids, weights = np.concatenate([t for t, _ in queries]), np.concatenate([w for _, w in queries])
        owner = np.repeat(np.arange(n), [len(t) for t, _ in queries])
        short = self.row[ids] < 0
        first, count = self.of_term[ids[short]], self.of_term[ids[short] + 1] - self.of_term[ids[short]]
        posts = _runs(first, count)
        score = np.bincount(np.repeat(owner[short] * size, count) + self.who[posts], np.repeat(weights[short], count) * self.weight[posts], minlength=n * size).astype(np.float64).reshape(n, size)
        gain = np.zeros((n, len(self.long)))
        gain[owner[~short], self.row[ids[~short]]] = weights[~short]
        if without is not None:
            score[np.arange(n), without] = -np.inf
        least = np.full(n, 0.0)
        if size > k + 1:
            tried = np.argpartition(-score, k, axis=1)[:, :k]
            reached = np.take_along_axis(score, tried, 1) + np.einsum("nr,rnk->nk", gain, self.long[:, tried])
            least = np.maximum(0.0, reached.min(axis=1))
        bound = np.maximum.reduceat(score, self.edges, axis=1) + gain @ self.top
        for b in range(self.blocks):
            part = score[:, b * BLOCK : (b + 1) * BLOCK]
            open_ = (bound[:, b] >= least - 1e-11) & (bound[:, b] > 0)
            if len(self.long) and open_.any():
                part[open_] += gain[open_] @ self.long[:, b * BLOCK : (b + 1) * BLOCK]
            part[~open_] = -np.inf
        kth = np.partition(score, size - k, axis=1)[:, size - k] if size > k else np.zeros(n)
        for i in range(n):
            found = np.nonzero((score[i] >= kth[i] - 1e-11) & (score[i] > 0))[0]
            best = sorted((-round(x, 10), e) for x, e in zip(score[i, found].tolist(), found.tolist(), strict=True))[:k]
            yield [(min(1.0, -s), e) for s, e in best]


def long_postings(vectors: list[tuple[np.ndarray, np.ndarray]], n_terms: int) -> np.ndarray:
    """Which words are in more than 1 / COMMON of the examples."""
    return np.bincount(np.concatenate([np.zeros(0, np.int64), *(t for t, _ in vectors)]), minlength=n_terms) * COMMON > len(vectors)


def isotonic(x: list[float], y: list[float]) -> tuple[np.ndarray, np.ndarray]:
    """Pool adjacent violators: steps (left edges, means), each mean drawn to the middle by one pseudo-example of each class."""
    groups: dict[float, list[float]] = {}
    for a, b in sorted(zip(x, y, strict=True)):
        groups.setdefault(a, []).append(b)
    pools: list[list[float]] = []
    for a, group in groups.items():
        pools.append([a, sum(group), len(group)])
        while len(pools) > 1 and pools[-2][1] / pools[-2][2] >= pools[-1][1] / pools[-1][2]:
            _, s, n = pools.pop()
            pools[-1][1] += s
            pools[-1][2] += n
    return np.array([p[0] for p in pools]), np.array([(p[1] + 0.5) / (p[2] + 1) for p in pools])


class Model:
    """What is broadcast: the words' hashes and weights, the index, the examples' ids and labels, the calibration."""

    def __init__(self, examples: list[tuple], df: dict[int, int], documents: int, k: int, sharpness: float, spelled: dict[int, str] | None = None):
        """examples: (id, label, word hashes in order, counts); df: documents that hold a word, by hash."""
        self.k, self.sharpness = k, sharpness
        self.terms = np.unique(np.concatenate([np.zeros(0, np.int64), *(hs for *_, hs, _ in examples)]))
        self.spelled = [(spelled or {}).get(h, str(h)) for h in self.terms.tolist()]
        idf = np.array([math.log(1 + documents / max(1, df.get(h, 0))) for h in self.terms.tolist()])
        self.alone = math.log(1 + documents)
        known = []
        for i, y, hs, cs in sorted(examples, key=lambda e: e[0]):
            known.append((i, y, np.searchsorted(self.terms, hs), cs))
        toxic, other = (np.bincount(np.concatenate([np.zeros(0, np.int64), *(t for _, y, t, _ in known if y == c)]), minlength=len(self.terms)) for c in (1, 0))
        self.idf = idf * np.log2(2 + toxic / np.maximum(1, other))
        vectors = [(i, y, t, self.weights(t, c, 0)) for i, y, t, c in known if len(t)]
        long = long_postings([v[2:] for v in vectors], len(self.terms))
        strongest = lambda t, w: int(t[np.argmax(w)]) if len(t) else -1
        vectors.sort(key=lambda v: (strongest(v[2][long[v[2]]], v[3][long[v[2]]]), strongest(v[2], v[3]), v[0]))  # like ones share blocks
        self.ids, self.labels = [v[0] for v in vectors], np.array([v[1] for v in vectors], dtype=np.float64)
        self.vectors = [(t, w) for _, _, t, w in vectors]
        self.index = BlockMaxIndex(self.vectors, len(self.terms))
        outside = [y for _, y, t, _ in known if not len(t)]
        self.without = (sum(outside) + 0.5) / (len(outside) + 1) if known else 0.5
        share = (float(self.labels.sum()) + 0.5) / (len(self.labels) + 1)
        self.constant = share if not 0 < self.labels.sum() < len(self.labels) else None
        votes = map(self.vote, self.index.nearest(self.vectors, k, list(range(len(self.vectors))))) if self.constant is None else []
        pairs = [(round(v, 6), y) for v, y in zip(votes, self.labels.tolist(), strict=False) if v is not None]
        self.steps = isotonic([v for v, _ in pairs], [y for _, y in pairs]) if pairs else None

    def weights(self, terms: np.ndarray, counts: np.ndarray, unknown: float) -> np.ndarray:
        """unknown: the squares of the weights of words that no example holds."""
        w = (1 + np.log(counts)) * self.idf[terms]
        norm = math.sqrt(float(w @ w) + unknown)
        return w / norm if norm else w

    def vote(self, near: list[tuple[float, int]]) -> float | None:
        if not near:
            return None
        cosines, who = np.array([c for c, _ in near]), [e for _, e in near]
        weight = 1 / (1 + self.sharpness * (1 - cosines))
        return float(weight @ self.labels[who] / weight.sum())

    def judged(self, terms: np.ndarray, weights: np.ndarray, near: list[tuple[float, int]]) -> tuple[float, int, list, list[float], list[str]]:
        vote = self.vote(near)
        if vote is None or self.steps is None:
            return self.without, 0, [], [], []
        at = max(0, int(np.searchsorted(self.steps[0], round(vote, 6), side="right")) - 1)
        t, w = self.vectors[near[0][1]]
        place = np.minimum(np.searchsorted(t, terms), len(t) - 1)
        gain = np.where(t[place] == terms, weights * w[place], 0.0)
        shared = [self.spelled[terms[i]] for i in np.argsort(-gain, kind="stable")[:5] if gain[i] > 0]
        return float(self.steps[1][at]), len(near), [self.ids[e] for _, e in near[:3]], [round(c, 6) for c, _ in near[:3]], shared

    def scores(self, flat: np.ndarray, offsets: np.ndarray) -> Iterator[tuple]:
        """For texts given as word hashes, one behind the other."""
        owner = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))
        order = np.lexsort((flat, owner))
        h, own = flat[order], owner[order]
        fresh = np.ones(len(h), dtype=bool)
        fresh[1:] = (h[1:] != h[:-1]) | (own[1:] != own[:-1])
        first = np.nonzero(fresh)[0]
        h, own, counts = h[first], own[first], np.diff(np.append(first, len(h)))
        at = np.minimum(np.searchsorted(self.terms, h), max(0, len(self.terms) - 1))
        known = self.terms[at] == h if len(self.terms) else np.zeros(len(h), dtype=bool)
        lone = np.where(known, 0.0, ((1 + np.log(counts)) * self.alone) ** 2)
        unknown = np.bincount(own, lone, minlength=len(offsets) - 1)
        at, own, counts = at[known], own[known], counts[known]
        cut = np.searchsorted(own, np.arange(len(offsets)))
        if self.constant is not None or not len(self.ids):
            yield from ((self.constant if len(self.ids) else self.without, 0, [], [], []) for _ in range(len(offsets) - 1))
            return
        place: dict[tuple, int] = {}  # copies come often
        queries, asked = [], []
        for i in range(len(offsets) - 1):
            a, b = cut[i], cut[i + 1]
            key = (at[a:b].tobytes(), counts[a:b].tobytes(), float(unknown[i]))
            if key not in place:
                place[key] = len(queries)
                queries.append((at[a:b], self.weights(at[a:b], counts[a:b], float(unknown[i]))))
            asked.append(place[key])
        found = [self.judged(*q, near) for q, near in zip(queries, self.index.nearest(queries, self.k), strict=True)]
        yield from map(found.__getitem__, asked)


def fit(docs: DataFrame, labels: DataFrame, k: int = 15, sharpness: float = 9.0, max_examples: int = 4_000, max_words: int = 2_000_000, id_col: str = "doc_id", text_col: str = "text", label_col: str = "toxic") -> Model:
    """labels: only the rows that may be learned from."""
    labels = labels.select(F.col(id_col).alias("id"), F.col(label_col).cast("int").alias("y"))
    known = labels.filter(F.col("y").isNotNull() & F.col("id").isNotNull()).groupBy("id").agg(F.max("y").alias("y"))
    spark, begin = docs.sparkSession, mark()
    picked = F.broadcast(materialise(known.orderBy(F.xxhash64("id"), "id").limit(max_examples), "chosen"))  # at most max_examples rows
    texts = docs.select(F.col(id_col).alias("id"), F.col(text_col).alias("text"))
    rows = materialise(texts.join(picked, "id").select("id", "y", words(F.col("text")).alias("w")), "examples")
    rows = rows.select("id", "y", "w", F.xxhash64("id").alias("h"), F.sha2(F.array_join("w", " "), 256).alias("copy"))
    once = F.when(F.col("y") == 1, F.col("copy")).otherwise(F.concat_ws(" ", F.col("id").cast("string"), "copy"))  # copies of a toxic text count once
    rows = rows.withColumn("nth", F.row_number().over(W.partitionBy(once).orderBy("id"))).filter("nth = 1")
    slim = rows.select("h", "id", "copy", F.size(F.array_distinct("w")).cast("long").alias("n")).orderBy("h", "id", "copy").limit(max_examples)
    upto = W.orderBy("h", "id", "copy").rowsBetween(W.unboundedPreceding, 0)  # at most max_examples slim rows
    slim = slim.withColumns({"place": F.row_number().over(upto), "words": F.sum("n").over(upto)}).filter((F.col("words") <= max_words) | (F.col("place") == 1))
    rows = rows.join(F.broadcast(slim.select("id", "copy")), ["id", "copy"], "left_semi")
    rows = rows.select("id", "y", "w", F.transform("w", lambda x: F.xxhash64(x)).alias("hashes"))
    got = rows.select("id", "y", "hashes").toArrow()
    if not got.num_rows:
        return Model([], {}, 0, k, sharpness)
    counted = []
    for i, y, hashes in zip(got.column("id").to_pylist(), got.column("y").to_pylist(), got.column("hashes"), strict=True):
        counted.append((i, y, *np.unique(hashes.values.to_numpy(zero_copy_only=False), return_counts=True)))
    del got
    # at most max_words words: the examples' vocabulary, and in how many of all documents each of them is
    pair = F.explode(F.array_distinct(F.arrays_zip(F.col("hashes").alias("h"), F.col("w").alias("word")))).alias("x")
    vocabulary = materialise(rows.select(pair).select("x.h", "x.word").groupBy("h").agg(F.min("word").alias("word")), "vocabulary")
    each = spread(docs.select(F.col(text_col))).select(F.explode(F.array_distinct(_hashes(text_col))).alias("h"))
    df = each.join(F.broadcast(vocabulary.select("h")), "h", "left_semi").groupBy("h").agg(F.count("*").alias("df"))
    known = vocabulary.join(df, "h", "left").select("h", "word", F.coalesce("df", F.lit(0)).alias("df")).toArrow()
    h = known.column("h").to_pylist()
    model = Model(counted, dict(zip(h, known.column("df").to_pylist(), strict=True)), docs.count(), k, sharpness, dict(zip(h, known.column("word").to_pylist(), strict=True)))
    release(spark, begin)
    return model


def _hashes(text_col: str):
    return F.transform(words(F.col(f"`{text_col}`")), lambda w: F.xxhash64(w))


def _slices(offsets: np.ndarray, most: int = 250_000) -> Iterator[tuple[int, int]]:
    """Runs of texts with about so many words together, as bounds."""
    a = 0
    while a < len(offsets) - 1:
        b = max(a + 1, int(np.searchsorted(offsets, offsets[a] + most, side="right")) - 1)
        yield a, b
        a = b


def score(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: its columns but the text, score, neighbours, nearest ids with cosines, and the words that count most."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    rest = [c for c in docs.columns if c != text_col and c not in MADE]
    rows = spread(docs).select(*[F.col(f"`{c}`") for c in rest], _hashes(text_col).alias(unused("_hashes", docs)))
    id_kind = docs.schema[id_col].dataType.simpleString()
    made = dict(zip(MADE, ("double", "int", f"array<{id_kind}>", "array<double>", "array<string>"), strict=True))
    kinds = ", ".join([f"`{c}` {docs.schema[c].dataType.simpleString()}" for c in rest] + [f"`{c}` {t}" for c, t in made.items()])

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in it:
            lists = batch.column(len(rest))
            flat, offsets = lists.flatten(), np.concatenate([[0], np.cumsum(np.asarray(lists.value_lengths().fill_null(0)))])
            got, flat = [], np.asarray(flat)
            for a, b in _slices(offsets):
                got += m.scores(flat[offsets[a] : offsets[b]], offsets[a : b + 1] - offsets[a])
            cols = list(zip(*got, strict=True)) or [[]] * 5
            types = (pa.float64(), pa.int32(), pa.list_(batch.schema.field(rest.index(id_col)).type), pa.list_(pa.float64()), pa.list_(pa.string()))
            new = [pa.array(list(c), t) for c, t in zip(cols, types, strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], *new], names=[*rest, *MADE])

    return rows.mapInArrow(run, kinds)

"""Token counts by a dynamic program over prefixes.

For a byte-pair vocabulary the tokens of a word are a chain in which every two neighbours *fit*: no merge
would have joined the end of one with the start of the next before both were complete. The last token of
every prefix of a word is therefore the one token that ends there and fits the last token of the prefix in
front of it, and its count is one more than that prefix's. So a single pass from left to right gives the
exact count of every prefix; the count of the text is the last entry, the longest prefix within a budget is
found by looking at the table, and nothing is encoded again.

Two tokens fit unless some constituent x on the right edge of the first and y on the left edge of the second
have a merge m that comes before x is used up in the first and not after y is used up in the second (of equal
merges the left one goes first).

The pattern cuts a text into words; counts inside a word follow from the word alone but for three cases that
are worked out directly: prefixes that end in a run of white space, in an apostrophe ending and in a special
string. Words are searched many at a time, in numpy, and remembered up to a bound.

Defined results: null and empty texts have no tokens. Special strings in a text are one token each, as the
library does by default. Repeated rows give repeated rows; extra columns don't matter.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .sentence_pieces import slices
from .trie import DoubleArray, batches

#: Fixed: the published pattern of this vocabulary, white space as Unicode has it.
PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\p{White_Space}\p{L}\p{N}]+|\p{White_Space}+(?!\P{White_Space})|\p{White_Space}+"
REMEMBERED = 200_000
_NEVER = np.iinfo(np.int32).max


def _byte_letters() -> dict[str, int]:
    """The printable stand-ins of byte-level vocabularies: printable Latin-1 as itself, the rest from 256 on."""
    plain = [*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)]
    rest = [b for b in range(256) if b not in set(plain)]
    return {chr(b): b for b in plain} | {chr(256 + k): b for k, b in enumerate(rest)}


class Merges:
    """Tokens by merge rank (bytes first), the trie of those that encoding can give, and which pairs fit."""

    def __init__(self, byte_order: list[int], pairs: list[tuple[int, int]], special: list[str]):
        n = 256 + len(pairs)
        raw = [bytes([b]) for b in byte_order]
        for a, b in pairs:
            raw.append(raw[a] + raw[b])
        self.raw, self.special = raw, special
        self.keys = np.array([a << 32 | b for a, b in pairs], dtype=np.int64)
        order = np.argsort(self.keys, kind="stable")
        self.keys, self.made = self.keys[order], (order + 256).astype(np.int32)
        left, right = [list(range(n)) for _ in range(2)]
        for k, (a, b) in enumerate(pairs):
            left[256 + k], right[256 + k] = a, b
        self.left_edge, self.left_until = self._edges(left, n)
        self.right_edge, self.right_until = self._edges(right, n)
        ok = np.ones(n, dtype=bool)
        if pairs:
            a, b = np.array(pairs, dtype=np.int64).T
            ok[256:] = self.fits_slowly(a, b, np.arange(256, n, dtype=np.int64))
            for k, (x, y) in enumerate(pairs):
                ok[256 + k] &= ok[x] and ok[y]
        keep = np.nonzero(ok)[0].tolist()
        self.trie = DoubleArray([raw[i] for i in keep], keep)
        bits = 21
        self.seen_key, self.seen_fit, self.shift = np.full(1 << bits, -1, dtype=np.int64), np.zeros(1 << bits, dtype=bool), np.uint64(64 - bits)
        self.known: dict[str, bytes] = {}
        self.pattern = regex.compile(PATTERN)
        self.split = regex.compile("|".join(map(regex.escape, sorted(special, key=len, reverse=True)))) if special else None

    @staticmethod
    def _edges(child: list[int], n: int) -> tuple[np.ndarray, np.ndarray]:
        """For each token, from itself down one edge: the constituents, and the token that uses each up."""
        edges = []
        for t in range(n):
            edge = [t]
            while child[edge[-1]] != edge[-1]:
                edge.append(child[edge[-1]])
            edges.append(edge)
        deep = max(map(len, edges))
        at, until = np.full((n, deep), -1, dtype=np.int32), np.full((n, deep), _NEVER, dtype=np.int32)
        for t, edge in enumerate(edges):
            at[t, : len(edge)] = edge
            until[t, 1 : len(edge)] = edge[:-1]
        return at, until

    @classmethod
    def load(cls, path: str) -> Merges:
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        letters, model = _byte_letters(), spec["model"]
        vocab = model["vocab"]
        singles = sorted((i, letters[t]) for t, i in vocab.items() if len(t) == 1)
        rank = {t: k for k, t in enumerate(sorted((t for t in vocab if len(t) == 1), key=vocab.get))}
        pairs = []
        for k, m in enumerate(model["merges"]):
            a, b = m.split(" ") if isinstance(m, str) else m
            pairs.append((rank[a], rank[b]))
            rank[a + b] = 256 + k
        return cls([b for _, b in singles], pairs, [t["content"] for t in spec.get("added_tokens", [])])

    def merged(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        key = x.astype(np.int64) << 32 | y
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.made[at], _NEVER) if len(self.keys) else np.full(len(x), _NEVER)

    def fits_slowly(self, first: np.ndarray, second: np.ndarray, whole: np.ndarray | None = None) -> np.ndarray:
        """whole: the token that the pair itself makes, if that merge is allowed."""
        fit = np.ones(len(first), dtype=bool)
        for i in range(self.right_edge.shape[1]):
            for j in range(self.left_edge.shape[1]):
                rows = np.nonzero(fit & (self.right_edge[first, i] >= 0) & (self.left_edge[second, j] >= 0))[0]
                if not len(rows):
                    break
                a, b = first[rows], second[rows]
                m = self.merged(self.right_edge[a, i], self.left_edge[b, j])
                clash = (m < self.right_until[a, i]) & (m <= self.left_until[b, j]) & (m != _NEVER)
                if whole is not None:
                    clash &= m < whole[rows]
                fit[rows[clash]] = False
        return fit

    def fits(self, first: np.ndarray, second: np.ndarray) -> np.ndarray:
        key = first.astype(np.int64) << 32 | second
        slot = ((key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)
        hit = self.seen_key[slot] == key
        if not hit.all():
            fresh = np.unique(key[~hit])
            fit = self.fits_slowly(fresh >> 32, fresh & 0xFFFFFFFF)
            at = ((fresh.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> self.shift).astype(np.int64)
            self.seen_key[at], self.seen_fit[at] = fresh, fit
            out = self.seen_fit[slot]
            lost = self.seen_key[slot] != key  # two fresh keys in one slot
            if lost.any():
                out[lost] = self.fits_slowly(first[lost], second[lost])
            return out
        return self.seen_fit[slot]

    def prefix_counts(self, words: list[str]) -> list[bytes]:
        """For each word the token count of each of its prefixes by character, as int32 bytes."""
        out: list[bytes] = [b""] * len(words)
        raw = [w.encode() for w in words]
        for idx, codes, own in batches(raw):
            n, width = len(idx), len(codes)
            last, count = np.full((width + 1, n), -1, dtype=np.int64), np.zeros((width + 1, n), dtype=np.int32)
            for i in range(width):
                rows = np.nonzero(i < own)[0]
                for end, cols, ids in self.trie.matches(codes, i, rows):
                    open_ = last[end, cols] < 0
                    cols, ids = cols[open_], ids[open_]
                    if i and len(cols):
                        fit = self.fits(last[i, cols], ids)
                        cols, ids = cols[fit], ids[fit]
                    last[end, cols], count[end, cols] = ids, count[i, cols] + 1
            by_word = np.ascontiguousarray(count[1:].T)
            starts = (codes.T - 1) & 0xC0 != 0x80  # a byte that begins a character
            ends = np.concatenate([starts[:, 1:], np.ones((n, 1), dtype=bool)], axis=1)
            for k, i in enumerate(idx.tolist()):
                row = by_word[k, : own[k]]
                if len(words[i]) == own[k]:
                    out[i] = row.tobytes()
                else:
                    e = ends[k, : own[k]].copy()
                    e[-1] = True
                    out[i] = row[e].tobytes()
        return out

    def _look_up(self, words: list[str]) -> None:
        known = self.known
        fresh = list({w for w in words if w not in known})
        if fresh:
            if len(known) + len(fresh) > REMEMBERED:
                known.clear()
                fresh = list(set(words))
            for w, c in zip(fresh, self.prefix_counts(fresh), strict=True):
                if w in ("'re", "'ve", "'ll"):  # cut short, it is an apostrophe and a letter
                    c = np.array([1, 2, np.frombuffer(c, np.int32)[-1]], dtype=np.int32).tobytes()
                known[w] = c

    def _plain(self, words: list[str]) -> np.ndarray:
        """Counts of all prefixes of a text without special strings, cut into words that are looked up."""
        parts = list(map(self.known.__getitem__, words))
        inner = np.frombuffer(b"".join(parts), dtype=np.int32)
        if not len(inner):
            return inner
        sizes = np.fromiter(map(len, parts), dtype=np.int64, count=len(parts)) >> 2
        ends = np.cumsum(sizes)
        totals = inner[ends - 1]
        before = np.cumsum(totals) - totals
        counts = inner + np.repeat(before, sizes).astype(np.int32)
        for k in range(len(words) - 1):
            w = words[k]
            if w[-1].isspace() and words[k + 1][0].isspace() and self.pattern.fullmatch(w + words[k + 1][0]) and w.isspace():
                run = w + words[k + 1][0]  # a run of white space is one word while nothing follows it
                counts[ends[k]] = before[k] + np.frombuffer(self.prefix_counts([run])[0], dtype=np.int32)[-1]
        return counts

    def count(self, texts: list[str | None]) -> list[np.ndarray]:
        """For each text the count of each prefix, from the empty one to the whole: len(text) + 1 numbers."""
        cut = []
        for t in texts:
            plain = self.split.split(t or "") if self.split and any(s in (t or "") for s in self.special) else [t or ""]
            cut.append([self.pattern.findall(p) for p in plain])
        self._look_up([w for ws in cut for p in ws for w in p])
        out = []
        for t, ws in zip(texts, cut, strict=True):
            if len(ws) == 1:
                out.append(np.concatenate([[0], self._plain(ws[0])]))
                continue
            got, total, at = [np.zeros(1, dtype=np.int64)], 0, 0
            marks = [m.group() for m in self.split.finditer(t)]
            for k, p in enumerate(ws):
                own = self._plain(p)
                got.append(own + total)
                at += len(own)
                if k < len(marks):
                    tail = "".join(p[-2:])
                    base = total + (int(own[len(own) - len(tail) - 1]) if len(own) > len(tail) else 0)
                    for j in range(1, len(marks[k])):
                        pieces = self.pattern.findall(tail + marks[k][:j])
                        got.append(np.array([base + sum(int(np.frombuffer(c, np.int32)[-1]) for c in self.prefix_counts(pieces))]))
                    total += (int(own[-1]) if len(own) else 0) + 1
                    got.append(np.array([total]))
                    at += len(marks[k])
            out.append(np.concatenate(got))
        return out


def default_vocabulary() -> str:
    from treesim import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.json")


def count_tokens(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", budget: int = 512, vocabulary: str | None = None, with_prefixes: bool = False) -> DataFrame:
    """One row per document: id, n_bytes, n_tokens, chars_in_budget (the longest prefix of at most ``budget`` tokens)
    and, on request, prefix_counts (of every prefix, the empty one first)."""
    shared = docs.sparkSession.sparkContext.broadcast(Merges.load(vocabulary or default_vocabulary()))
    names = [id_col, "n_bytes", "n_tokens", "chars_in_budget"] + ["prefix_counts"] * with_prefixes

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges = shared.value
        for batch in it:
            texts = batch.column(1).to_pylist()
            for a, b in slices(texts, 1_000_000):
                rows, tables = [], []
                for t, counts in zip(texts[a:b], merges.count(texts[a:b]), strict=True):
                    within = len(counts) - 1 if counts[-1] <= budget else int(np.nonzero(counts <= budget)[0][-1])
                    rows.append((len((t or "").encode()), int(counts[-1]), within))
                    if with_prefixes:
                        tables.append(counts.astype(np.int32))
                cols = [pa.array(c, pa.int64()) for c in zip(*rows, strict=True)]
                if with_prefixes:
                    cols.append(pa.array(tables, pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), *cols], names=names)

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(run, f"`{id_col}` {kind}, n_bytes bigint, n_tokens bigint, chars_in_budget bigint" + ", prefix_counts array<int>" * with_prefixes)


def truncate(docs: DataFrame, budget: int, id_col: str = "doc_id", text_col: str = "text", vocabulary: str | None = None) -> DataFrame:
    """One row per document: id, text cut to the longest prefix of at most ``budget`` tokens, n_tokens of that prefix."""
    shared = docs.sparkSession.sparkContext.broadcast(Merges.load(vocabulary or default_vocabulary()))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges = shared.value
        for batch in it:
            texts = [t or "" for t in batch.column(1).to_pylist()]
            for a, b in slices(texts, 1_000_000):
                cut, sizes = [], []
                for t, counts in zip(texts[a:b], merges.count(texts[a:b]), strict=True):
                    at = int(np.nonzero(counts <= budget)[0][-1])
                    cut.append(t[:at])
                    sizes.append(int(counts[at]))
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(cut, pa.string()), pa.array(sizes, pa.int64())], names=[id_col, text_col, "n_tokens"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(run, f"`{id_col}` {kind}, `{text_col}` string, n_tokens bigint")

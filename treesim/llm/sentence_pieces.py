"""SentencePiece encoding and decoding: Viterbi over a double-array trie of pieces with log scores.

A text is taken as one marker and the text with markers in place of spaces. Among all ways to cut it into
pieces the one with the highest sum of scores is taken; a character that no piece covers costs
``UNKNOWN_PENALTY`` below the lowest score and comes out as its UTF-8 bytes. Decoding joins the pieces,
collects byte pieces into UTF-8 (invalid bytes become U+FFFD), turns markers into spaces and drops the first.

No piece has a marker behind another character or a line feed, so the best way for a text is the best ways
of its words put together; this is checked when a vocabulary is loaded. Words are searched many at a time,
in numpy, and remembered up to a bound.

The vocabulary file may be of the merging kind, whose stored scores are minus the rank. Log scores are then
made from the rank by the Zipf-Mandelbrot law: -log(rank + 2.7) (not trained).

Defined results: null and empty texts have no pieces. A marker character in a text decodes as a space.
Repeated rows give repeated rows; extra columns don't matter.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .trie import DoubleArray, batches

MARK = "▁"
UNKNOWN_PENALTY = 10.0
_CHUNK = re.compile(f"\n|{MARK}*[^{MARK}\n]+|{MARK}+")
SLICE_CHARS = 2_000_000
REMEMBERED = 150_000


class Pieces:
    """Vocabulary: what each id stands for, its score, the trie of normal pieces and the ids of bytes."""

    def __init__(self, pieces: list[str], scores: list[float], byte_ids: list[int], special: set[int]):
        self.pieces, self.byte_ids = pieces, np.array(byte_ids, dtype=np.int32)
        skip = special | set(byte_ids)
        normal = [i for i in range(len(pieces)) if i not in skip]
        self.scores = np.array(scores, dtype=np.float32)
        self.unknown = np.float32(min(scores[i] for i in normal) - UNKNOWN_PENALTY)
        self.trie = DoubleArray([pieces[i].encode() for i in normal], normal)
        self.by_word = not any(MARK in pieces[i].lstrip(MARK) or "\n" in pieces[i] for i in normal)
        of_byte = {i: bytes([b]) for b, i in enumerate(byte_ids)}
        self.raw = [of_byte.get(i, b"" if i in special else p.encode()) for i, p in enumerate(pieces)]
        self.known: dict[str, bytes] = {}

    @classmethod
    def load(cls, path: str) -> Pieces:
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        pieces = [model.id_to_piece(i) for i in range(n)]
        bytes_ = sorted((int(pieces[i][3:5], 16), i) for i in range(n) if model.is_byte(i))
        if len(bytes_) != 256:
            raise ValueError("byte fallback needs a piece for each byte")
        special = {i for i in range(n) if model.is_control(i) or model.is_unknown(i) or model.is_unused(i)}
        stored = [model.get_score(i) for i in range(n)]
        normal = [i for i in range(n) if i not in special and not model.is_byte(i)]
        merging = all(stored[i] in (-k, -1e9) for k, i in enumerate(normal))
        scores = list(stored)
        if merging:
            for k, i in enumerate(normal):
                scores[i] = float(np.float32(-np.log(k + 2.7)))
        return cls(pieces, scores, [i for _, i in bytes_], special)

    def best(self, words: list[bytes]) -> list[bytes]:
        """The ids of each word's best pieces, as int32 bytes."""
        out: list[bytes] = [b""] * len(words)
        for idx, codes, own in batches(words):
            n, width = len(idx), len(codes)
            score = np.full((width + 1, n), -np.inf, dtype=np.float32)
            piece = np.full((width + 1, n), -1, dtype=np.int32)
            begin = np.zeros((width + 1, n), dtype=np.int32)
            score[0] = 0
            lead = codes - 1
            step = 1 + (lead >= 0xC0) + (lead >= 0xE0) + (lead >= 0xF0)

            def offer(start: int, end, cols: np.ndarray, ids, gain) -> None:
                cand = score[start, cols] + gain
                up = cand > score[end, cols]
                cols = cols[up]
                end = end if isinstance(end, int) else end[up]
                score[end, cols], begin[end, cols] = cand[up], start
                piece[end, cols] = ids if isinstance(ids, int) else ids[up]

            for i in range(width):
                rows = np.nonzero((score[i] > -np.inf) & (i < own))[0]
                if not len(rows):
                    continue
                single = np.zeros(n, dtype=bool)
                for end, cols, ids in self.trie.matches(codes, i, rows):
                    single[cols[step[i, cols] == end - i]] = True
                    offer(i, end, cols, ids, self.scores[ids])
                if len(rows := rows[~single[rows]]):
                    offer(i, i + step[i, rows], rows, -2, self.unknown)
            cols, at, path = np.arange(n), own.copy(), []
            while at.any():
                path.append((piece[at, cols], at.copy()))
                at = np.where(at > 0, begin[at, cols], 0)
            ids = np.stack([p for p, _ in path[::-1]], axis=1) if path else np.zeros((n, 0), np.int32)
            ends = np.stack([e for _, e in path[::-1]], axis=1) if path else ids
            counts, odd = (ends > 0).sum(axis=1), (ids == -2).any(axis=1)
            for k, i in enumerate(idx.tolist()):
                if not odd[k]:
                    out[i] = ids[k, ids.shape[1] - counts[k] :].tobytes()
                    continue
                got, last = [], 0
                for v, e in zip(ids[k].tolist(), ends[k].tolist(), strict=True):
                    if e:
                        got += [v] if v != -2 else self.byte_ids[np.frombuffer(words[i][last:e], dtype=np.uint8)].tolist()
                        last = e
                out[i] = np.array(got, dtype=np.int32).tobytes()
        return out

    def encode(self, texts: list[str | None]) -> list[np.ndarray]:
        cut = [_CHUNK.findall(MARK + t.replace(" ", MARK)) if self.by_word else [MARK + t.replace(" ", MARK)] for t in (t or "" for t in texts) if t]
        known = self.known
        fresh = list({w for ws in cut for w in ws if w not in known})
        if fresh:
            if len(known) + len(fresh) > REMEMBERED:
                known = self.known = {}
                fresh = list({w for ws in cut for w in ws})
            known.update(zip(fresh, self.best([w.encode() for w in fresh]), strict=True))
        found = iter(cut)
        return [np.frombuffer(b"".join(map(known.__getitem__, next(found))), dtype=np.int32) if t else np.zeros(0, np.int32) for t in texts]

    def decode(self, ids: np.ndarray | list[int]) -> str:
        text = b"".join(map(self.raw.__getitem__, ids.tolist() if isinstance(ids, np.ndarray) else ids)).decode("utf-8", "replace")
        text = text.replace(MARK, " ")
        return text[1:] if text.startswith(" ") else text


def default_model() -> str:
    from treesim import _tokenizer_assets

    return _tokenizer_assets.path("piece_bpe_32k.model")


def slices(texts: list[str | None], most: int = SLICE_CHARS) -> Iterator[tuple[int, int]]:
    """Bounds of runs of texts with about so many characters together."""
    start = held = 0
    for i, t in enumerate(texts):
        held += len(t or "")
        if held >= most:
            yield start, i + 1
            start, held = i + 1, 0
    if start < len(texts):
        yield start, len(texts)


def encode(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str | None = None) -> DataFrame:
    """One row per document: id, n_tokens, token_ids."""
    vocabulary = docs.sparkSession.sparkContext.broadcast(Pieces.load(model or default_model()))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = vocabulary.value
        for batch in it:
            texts = batch.column(1).to_pylist()
            for a, b in slices(texts):
                ids = pieces.encode(texts[a:b])
                sizes = np.fromiter(map(len, ids), dtype=np.int32, count=len(ids))
                offsets = np.concatenate([[0], np.cumsum(sizes)]).astype(np.int32)
                flat = np.concatenate(ids) if ids else np.zeros(0, np.int32)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), pa.array(sizes.astype(np.int64)), pa.ListArray.from_arrays(pa.array(offsets), pa.array(flat))], names=[id_col, "n_tokens", "token_ids"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(run, f"`{id_col}` {kind}, n_tokens bigint, token_ids array<int>")


def decode(tokens: DataFrame, id_col: str = "doc_id", ids_col: str = "token_ids", model: str | None = None) -> DataFrame:
    """One row per row: id, text."""
    vocabulary = tokens.sparkSession.sparkContext.broadcast(Pieces.load(model or default_model()))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = vocabulary.value
        for batch in it:
            lists = batch.column(1)
            texts = [pieces.decode(x.values.to_numpy(zero_copy_only=False)) if x.is_valid else "" for x in lists]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(texts, type=pa.string())], names=[id_col, "text"])

    kind = tokens.schema[id_col].dataType.simpleString()
    return tokens.select(F.col(id_col), F.col(ids_col)).mapInArrow(run, f"`{id_col}` {kind}, text string")


def round_trip(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: str | None = None) -> DataFrame:
    """Encode and decode: id, n_tokens, n_bytes, ids_sha256 (of the ids as little-endian 32-bit), decoded_sha256, same (up to markers)."""
    vocabulary = docs.sparkSession.sparkContext.broadcast(Pieces.load(model or default_model()))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces = vocabulary.value
        for batch in it:
            texts = batch.column(1).to_pylist()
            for a, b in slices(texts):
                rows = []
                for t, ids in zip(texts[a:b], pieces.encode(texts[a:b]), strict=True):
                    back = pieces.decode(ids)
                    rows.append((len(ids), len((t or "").encode()), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256(back.encode()).hexdigest(), back == (t or "").replace(MARK, " ")))
                cols = list(zip(*rows, strict=True))
                kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.bool_())
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, b - a), *map(pa.array, cols, kinds)], names=[id_col, "n_tokens", "n_bytes", "ids_sha256", "decoded_sha256", "same"])

    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(run, f"`{id_col}` {kind}, n_tokens bigint, n_bytes bigint, ids_sha256 string, decoded_sha256 string, same boolean")

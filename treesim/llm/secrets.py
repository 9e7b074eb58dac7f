"""Secret scan: fixed patterns, and strings in a sensitive context that a primed compressor can't shrink.

The compressor is zstandard, primed with a dictionary: identifiers as they stand in code, and before them, on request
(``learned_identifiers``), the most frequent words of the corpus's own identifiers. A candidate is a run of 12 or more
key characters behind a word such as ``key`` or ``bearer``, on the same line or the next. Its novelty is
the number of bytes by which it lengthens the compressed text around it, over the bytes that a random string
of its character classes needs; from ``least`` on it is reported as ``novel``: the compressor alone decides.
Spans found by the patterns stay whatever their novelty, which is reported beside them.

Defined results: null and empty texts have no spans. Spans are in code points, end exclusive, sorted by start
and kind. A candidate that overlaps a pattern's span isn't reported again. Texts of any length are scanned
whole; only the surroundings given to the compressor are bounded. Repeated rows give repeated rows. Extra columns of any
name don't matter. Empty tables give empty results.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: The patterns; the length that the given group must have.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.IGNORECASE | re.ASCII)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]{24,}")
KINDS = ("assign", "access", "hex", "novel")
LEAST_ASSIGN, LEAST_ACCESS = 6, 20

CONTEXT = re.compile(r"(?:key|auth|bearer|credential|private|session|cookie|signature|pwd|secret|token|passw)[a-z_]{0,12}[\"'\s:=>(]{1,8}$", re.IGNORECASE | re.ASCII)
CANDIDATE = re.compile(r"(?<![A-Za-z0-9+/_=-])[A-Za-z0-9+/_=-]{12,}")
#: Fixed: what the compressor knows beforehand.
IDENTIFIERS = """
import return function class public private protected static const string number boolean null undefined true false
password passwd secret token api_key apikey access_key secret_key client_id client_secret authorization bearer basic
username user_name account session session_id cookie signature private_key public_key credentials connection_string
example changeme placeholder xxxxxxxxxxxxxxxx your_api_key_here 0000000000000000 1234567890abcdef abcdefghijklmnopqrstuvwxyz
ABCDEFGHIJKLMNOPQRSTUVWXYZ 0123456789 getElementById addEventListener application/json https://www.example.com/index.html
self.config os.environ settings.get request.headers response.status_code localhost:8080 2024-01-01T00:00:00Z version_1.0.0
""".strip()
AROUND = 256
LEVEL = 3


class Novelty:
    def __init__(self, identifiers: str = IDENTIFIERS):
        primed = zstandard.ZstdCompressionDict(identifiers.encode(), dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        self.compressor = zstandard.ZstdCompressor(level=LEVEL, dict_data=primed, write_checksum=False, write_content_size=False)

    def __call__(self, text: str, start: int, end: int) -> float:
        """Marginal bytes of text[start:end] over those of a random string of its classes and length."""
        around = (text[max(0, start - AROUND) : start] + text[end : end + AROUND]).encode()
        own = text[start:end].encode()
        alone, both = len(self.compressor.compress(around)), len(self.compressor.compress(around + b"\n" + own))
        return max(0, both - alone) / max(1.0, len(own) * math.log2(max(2, _alphabet(text[start:end]))) / 8)


def _alphabet(s: str) -> int:
    if re.fullmatch(r"[0-9a-f]+|[0-9A-F]+", s):
        return 16
    classes = ((r"[0-9]", 10), (r"[a-z]", 26), (r"[A-Z]", 26), (r"[^0-9A-Za-z]", 5))
    return sum(n for p, n in classes if re.search(p, s))


def base_spans(text: str) -> list[tuple[int, int, str]]:
    """(start, end, kind) of what the patterns find, leftmost and without overlap for each kind."""
    found = []
    low = text.lower()
    if any(w in low for w in ("passw", "secret", "token", "api")):
        found += [(m.start(), m.end(), "assign") for m in ASSIGN.finditer(text) if len(m[2]) >= LEAST_ASSIGN]
    if "AKIA" in text:
        found += [(m.start(), m.end(), "access") for m in ACCESS.finditer(text) if m.end() - m.start() >= LEAST_ACCESS]
    found += [(m.start(), m.end(), "hex") for m in HEX.finditer(text)]
    return sorted(found, key=lambda s: (s[0], KINDS.index(s[2])))


def spans(text: str, novelty: Novelty, least: float) -> list[tuple[int, int, str, float]]:
    base = base_spans(text)
    out = [(a, b, kind, novelty(text, a, b)) for a, b, kind in base]
    at, covered = 0, 0  # how many base spans begin before a candidate ends, and how far they reach
    for m in CANDIDATE.finditer(text):
        a, b = m.span()
        while at < len(base) and base[at][0] < b:
            covered = max(covered, base[at][1])
            at += 1
        if covered > a or not CONTEXT.search(text[max(0, a - 40) : a]):
            continue
        if (n := novelty(text, a, b)) >= least:
            out.append((a, b, "novel", n))
    return sorted(out, key=lambda s: (s[0], KINDS.index(s[2])))


def learned_identifiers(docs: DataFrame, text_col: str = "text", most: int = 2_000) -> str:
    """A dictionary from the corpus: identifiers (words with an underscore, a dot or an inner capital) by the number of
    documents they are in, the most frequent last, in front of the fixed ones. ``most`` bounds it."""
    words = F.array_distinct(F.filter(F.split(F.coalesce(F.col(text_col), F.lit("")), r"[^A-Za-z0-9_.]+"), lambda w: w.rlike(r"^[A-Za-z][A-Za-z0-9]{0,29}([_.][A-Za-z0-9]{1,30}){1,4}$|^[a-z]{1,20}([A-Z][a-z]{1,20}){1,4}$")))
    counts = docs.select(F.explode(words).alias("w")).groupBy("w").count().filter("count > 1")
    common = [r["w"] for r in counts.orderBy(F.desc("count"), "w").limit(most).collect()]
    return "\n".join([" ".join(reversed(common)), IDENTIFIERS])


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", least: float = 0.9, identifiers: str = IDENTIFIERS) -> DataFrame:
    """One row per document: id, spans (start, end, kind, novelty)."""
    kind = pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64()), ("kind", pa.string()), ("novelty", pa.float64())]))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        novelty = Novelty(identifiers)
        for batch in it:
            found = [[{"start": a, "end": b, "kind": k, "novelty": round(n, 4)} for a, b, k, n in spans(t.as_py() or "", novelty, least)] for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found, kind)], names=[id_col, "spans"])

    own = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col), F.col(text_col)).mapInArrow(run, f"`{id_col}` {own}, spans array<struct<start:bigint,end:bigint,kind:string,novelty:double>>")

"""WARC archives: a writer that records revisits, and a splittable reader.

Every record is its own gzip member. A reading task gets a byte range of a file, looks for the gzip magic in
it, decodes each candidate and takes it for a member only if it begins with a WARC header and decodes to its
end with the right checksum. A task owns the records that start inside its range and reads past the end of it
to finish the last one. Behind a member the next one is tried at once, so searching happens only at the start
of a range.

Of records with equal payloads (by SHA-1 and length) the one with the smallest id is a response, the others
are revisits that refer to it and carry the HTTP header, so the length stays known, but no payload. Each
writing attempt makes files of its own name, and only files named by the attempts that succeeded are listed
in the manifest, so a lost executor leaves nothing that is read.

Archives are opened through Arrow's file systems, by URI. Defined results: null html is an empty payload, null
URLs are written as an empty target, line breaks and other control characters in URLs are escaped. Rows
without id never take the place of a response with id; rows that repeat an id and its payload are all
responses. An empty table gives no archive and no records. Payloads up to the size of a record in memory.
"""

from __future__ import annotations

import base64
import hashlib
import urllib.parse
import uuid
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, scratch_path

MAGIC = b"\x1f\x8b\x08"
CHUNK = 1 << 20
URN = "urn:x-page:"
SCHEMA = "page_id bigint, target string, record_type string, refers_to bigint, payload_bytes bigint, payload_digest string, path string, offset bigint, intact boolean"


def _sha1(payload: bytes) -> str:
    return base64.b32encode(hashlib.sha1(payload).digest()).decode()


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None, revisit: bool) -> bytes:
    """One gzip member."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    name = lambda i: f"<{URN}{'' if i is None else i}>"
    head = [
        "WARC/1.1",
        f"WARC-Type: {'revisit' if revisit else 'response'}",
        f"WARC-Record-ID: {name(page_id)}",
        "WARC-Date: 1970-01-01T00:00:00Z",
        f"WARC-Target-URI: {urllib.parse.quote(url or '', safe='/:?#[]@!$&()*+,;=%~-._')}",
        f"WARC-Payload-Digest: sha1:{_sha1(payload)}",
        f"WARC-Block-Digest: sha1:{_sha1(block)}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {name(refers_to)}"]
    packer = zlib.compressobj(6, zlib.DEFLATED, 31)
    return packer.compress("\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n") + packer.flush()


def with_revisits(pages: DataFrame, id_col: str, url_col: str, body_col: str, min_bytes: int) -> DataFrame:
    """page_id, url, body, refers_to, revisit. Only digests that occur twice are joined back."""
    body = F.coalesce(F.col(body_col), F.lit(""))
    d = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).alias("url"), body.alias("body"), F.sha1(body).alias("digest"), F.octet_length(body).alias("bytes"))
    first = d.groupBy("digest", "bytes").agg(F.count("*").alias("n"), F.min("page_id").alias("first")).filter((F.col("n") > 1) & (F.col("bytes") >= min_bytes) & F.col("first").isNotNull())
    first = first.select(F.col("digest").alias("_digest"), F.col("bytes").alias("_bytes"), "first")
    both = d.join(first, (F.col("digest") == F.col("_digest")) & (F.col("bytes") == F.col("_bytes")), "left")
    revisit = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    return both.select("page_id", "url", "body", F.when(revisit, F.col("first")).alias("refers_to"), revisit.alias("revisit"))


def write(pages: DataFrame, folder: str | None = None, id_col: str = "page_id", url_col: str = "url", body_col: str = "html", min_bytes: int = 0, file_bytes: int = 1 << 30) -> DataFrame:
    """Write archives to a folder (a URI that all executors share) and return the manifest: path, bytes, records."""
    folder = folder or scratch_path(pages.sparkSession, "warc")

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        system, root = fs.FileSystem.from_uri(folder)
        system.create_dir(root, recursive=True)
        out, name, size, count, done = None, "", 0, 0, []
        for batch in it:
            for page_id, url, body, refers_to, revisit in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if out is None:
                    name, size, count = f"pages-{uuid.uuid4().hex}.warc.gz", 0, 0
                    out = system.open_output_stream(f"{root}/{name}", compression=None)
                member = record(page_id, url, body.encode(), refers_to, revisit)
                out.write(member)
                size, count = size + len(member), count + 1
                if size >= file_bytes:
                    out.close()
                    done.append((f"{folder}/{name}", size, count))
                    out = None
        if out is not None:
            out.close()
            done.append((f"{folder}/{name}", size, count))
        if done:
            yield pa.RecordBatch.from_arrays([pa.array(list(c)) for c in zip(*done, strict=True)], names=["path", "bytes", "records"])

    rows = with_revisits(pages, id_col, url_col, body_col, min_bytes)
    return materialise(rows.mapInArrow(run, "path string, bytes bigint, records bigint"), "manifest")


class _Window:
    """Bytes of a file from any offset on, read in chunks and let go behind."""

    def __init__(self, file: pa.NativeFile, at: int):
        self.file, self.start, self.held, self.size = file, at, b"", file.size()
        file.seek(at)

    def take(self, at: int, n: int) -> bytes:
        if at < self.start or at > self.start + len(self.held):
            self.start, self.held = at, b""
            self.file.seek(at)
        while self.start + len(self.held) < min(at + n, self.size):
            got = self.file.read(CHUNK)
            if not got:
                break
            self.held = self.held[max(0, at - self.start) :] + got
            self.start = max(self.start, at)
        return self.held[at - self.start : at - self.start + n]


def _member(window: _Window, at: int) -> tuple[bytes, int] | None:
    """The decoded member that starts at an offset, and where it ends; None if it isn't one of a WARC file."""
    unpack, out, pos = zlib.decompressobj(31), [], at
    try:
        while not unpack.eof:
            piece = window.take(pos, CHUNK if out else 4096)
            if not piece:
                return None
            out.append(unpack.decompress(piece))
            pos += len(piece)
            if sum(map(len, out[:2])) >= 5 and not b"".join(out[:2]).startswith(b"WARC/"):
                return None
    except zlib.error:
        return None
    whole = b"".join(out)
    return (whole, pos - len(unpack.unused_data)) if whole.startswith(b"WARC/") else None


def _parsed(whole: bytes, path: str, offset: int) -> tuple:
    head, _, rest = whole.partition(b"\r\n\r\n")
    fields = {}
    for line in head.decode("utf-8", "replace").split("\r\n")[1:]:
        k, _, v = line.partition(":")
        fields[k.strip().lower()] = v.strip()
    block = rest[: int(fields.get("content-length", 0))]
    http, _, payload = block.partition(b"\r\n\r\n")
    length = next((int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length:")), len(payload))
    kind, digest = fields.get("warc-type", ""), fields.get("warc-payload-digest", "").removeprefix("sha1:")
    number = lambda name: int(i) if (i := fields.get(name, "").strip("<>").removeprefix(URN)).lstrip("-").isdigit() else None
    intact = _sha1(block) == fields.get("warc-block-digest", "").removeprefix("sha1:") and (kind == "revisit" or (_sha1(payload) == digest and len(payload) == length))
    return (number("warc-record-id"), fields.get("warc-target-uri"), kind, number("warc-refers-to"), length, digest, path, offset, intact)


def read_range(path: str, low: int, high: int) -> Iterator[tuple]:
    """The records that start in [low, high)."""
    system, name = fs.FileSystem.from_uri(path)
    with system.open_input_file(name) as file:
        window, at = _Window(file, low), low
        while at < high:
            if window.take(at, 3) != MAGIC:
                seen = window.take(at, min(CHUNK, high - at + 2))
                found = seen.find(MAGIC)
                if found < 0:
                    if at + len(seen) >= min(high + 2, window.size):
                        return
                    at += max(1, len(seen) - 2)
                    continue
                at += found
                if at >= high:
                    return
            if (got := _member(window, at)) is None:
                at += 1
                continue
            yield _parsed(got[0], path, at)
            at = got[1]


def read(manifest: DataFrame, split_bytes: int | None = None) -> DataFrame:
    """manifest: path and bytes of archives. One row per record; each range is a task of its own. Without
    ``split_bytes``, ranges are such that each core gets four of them, of 1 to 64 MB."""
    if split_bytes is None:
        total = manifest.agg(F.coalesce(F.sum("bytes"), F.lit(0))).first()[0]
        split_bytes = min(64 << 20, max(1 << 20, total // (4 * manifest.sparkSession.sparkContext.defaultParallelism)))
    low = F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.col("bytes") - 1, F.lit(0)), F.lit(split_bytes).cast("long")))
    count = manifest.agg(F.coalesce(F.sum(F.ceil(F.col("bytes") / split_bytes)), F.lit(0))).first()[0]
    ranges = manifest.filter("bytes > 0").select("path", "bytes", low.alias("low")).select("path", "low", F.least(F.col("low") + split_bytes, F.col("bytes")).alias("high"))

    def run(it: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = [f.split()[0] for f in SCHEMA.split(", ")]
        kinds = [pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.bool_()]
        for batch in it:
            rows: list[tuple] = []
            for path, a, b in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                for row in read_range(path, a, b):
                    rows.append(row)
                    if len(rows) >= 4096:
                        yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)
                        rows = []
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    # a given number of partitions, dealt in turn: ranges are tiny rows, which an adaptive shuffle would put into one task
    return ranges.repartition(max(1, int(count))).mapInArrow(run, SCHEMA)

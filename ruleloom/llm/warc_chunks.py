"""WARC archives written and read as a table of chunks.

A payload travels as rows (record, chunk number, bytes) of at most CHUNK bytes; writers and readers hold one chunk at a
time and carry the digest along. The writer cuts an Arrow cell into chunks by offsets, without copying it, and hashes and
compresses chunk by chunk, first into the digest, then into the archive; so beyond the cell that the table itself brings
no record is whole in memory. Each record is a gzip member of its own, as usual for WARC. A file holds the records of one
task; it is written under a name of its own attempt, and only the table of finished files tells readers where to look, so
lost or repeated tasks leave nothing behind that is read.
"""

from __future__ import annotations

import gzip
import hashlib
import os
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Table, scratch_path
from .shingles import text_buffers

CHUNK = 256 * 1024
#: Payloads below this many bytes are never revisits.
LEAST_REVISIT = 100
#: Copies of the table of repeated payloads that a very frequent payload is spread over.
SALTS = 16
VERSION = b"WARC/1.1"


def _open(path: str, mode: str):
    """A file of the shared folder: by plain calls for local paths, by the matching file system of pyarrow for others."""
    scheme, sep, rest = path.partition("://")
    if not sep and path.startswith("file:"):
        scheme, rest = "file", path[5:]
    if scheme == "file" or not (sep or path.startswith("file:")):
        local = "/" + (rest if scheme == "file" else path).lstrip("/")
        if mode == "wb":
            os.makedirs(os.path.dirname(local), exist_ok=True)
        return open(local, mode)
    from pyarrow import fs

    system, inner = fs.FileSystem.from_uri(path)
    if mode == "wb":
        system.create_dir(os.path.dirname(inner), recursive=True)
        return system.open_output_stream(inner)
    return system.open_input_file(inner)


def pieces(buffer: memoryview, size: int = CHUNK) -> Iterator[memoryview]:
    """Views of at most `size` bytes, one after another; an empty payload has one empty piece."""
    for at in range(0, max(1, len(buffer)), size):
        yield buffer[at : at + size]


def digests(pages: DataFrame, size: int = CHUNK) -> DataFrame:
    """(page_id, digest, n_bytes) of pages (page_id, html): SHA-256 carried from chunk to chunk."""

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            data, offsets = text_buffers(batch.column("html"))
            view = memoryview(data)
            found = []
            for lo, hi in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True):
                running = hashlib.sha256()
                for piece in pieces(view[lo:hi], size):
                    running.update(piece)
                found.append(running.hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), pa.array(found, pa.string()), pa.array(np.diff(offsets), pa.int64())], ["page_id", "digest", "n_bytes"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), "html").mapInArrow(scan, "page_id long, digest string, n_bytes long")


def revisits(pages: DataFrame) -> DataFrame:
    """Adds refers_to to (page_id, digest, n_bytes, ...): the smallest page_id with the same payload, null for itself.

    The first page of each payload comes from a combined aggregate; repeated payloads are joined under a salt, so a
    payload that a third of all pages share is met by many tasks.
    """
    first = (
        pages.filter(F.col("n_bytes") >= LEAST_REVISIT)
        .groupBy("digest")
        .agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n"))
        .filter("n > 1")
        .select("digest", "first", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))).alias("salt"))
    )
    salted = pages.withColumn("salt", F.pmod(F.xxhash64("page_id"), F.lit(SALTS)).cast("int"))
    return salted.join(first, ["digest", "salt"], "left").withColumn("refers_to", F.when(F.col("first") != F.col("page_id"), F.col("first"))).drop("salt", "first")


def _header(row: dict) -> bytes:
    kind = "revisit" if row["refers_to"] is not None else "response"
    lines = [
        VERSION,
        b"WARC-Type: " + kind.encode(),
        f"WARC-Record-ID: <urn:page:{row['page_id']}>".encode(),
        b"WARC-Target-URI: " + (row["url"] or "").replace("\r", " ").replace("\n", " ").encode(),
        b"WARC-Date: 2000-01-01T00:00:00Z",
        f"WARC-Payload-Digest: sha256:{row['digest']}".encode(),
        f"X-Payload-Length: {row['n_bytes']}".encode(),
        b"Content-Type: text/html; charset=utf-8",
    ]
    if kind == "revisit":
        lines += [f"WARC-Refers-To: <urn:page:{row['refers_to']}>".encode(), b"WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    lines.append(f"Content-Length: {row['n_bytes'] if kind == 'response' else 0}".encode())
    return b"\r\n".join(lines) + b"\r\n\r\n"


#: Rows of an Arrow batch of whole pages.
PAGE_ROWS = 200


def write_archives(pages: DataFrame, folder: str) -> DataFrame:
    """Writes (page_id, url, html) as WARC files under folder; the finished files as (path, n_records, n_bytes).

    Only ids and digests are shuffled to find what a page revisits; the marks of revisits, which a page's task looks up by
    its id, meet the pages in a join, and the payload then goes from its cell into the archive."""
    own = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", "html")
    known = Table(digests(own), "page-digests", PAGE_ROWS).df
    told = revisits(known.distinct()).filter("refers_to IS NOT NULL").select(F.col("page_id").alias("_p"), F.col("digest").alias("_d"), "refers_to")
    # several payloads under one page_id are told apart by their digests, in the writer
    marks = told.groupBy("_p").agg(F.map_from_entries(F.collect_list(F.struct("_d", "refers_to"))).alias("marks"))
    rows = own.join(marks, F.col("page_id") == F.col("_p"), "left").select("page_id", "url", "html", F.map_keys("marks").alias("same"), F.map_values("marks").alias("refers"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, path, records, written = None, f"{folder}/{uuid.uuid4().hex}.warc.gz", 0, 0
        try:
            for batch in batches:
                if not batch.num_rows:
                    continue
                out = out or _open(path, "wb")
                data, offsets = text_buffers(batch.column("html"))
                view = memoryview(data)
                heads = batch.select(["page_id", "url", "same", "refers"])
                for i in range(batch.num_rows):
                    payload = view[int(offsets[i]) : int(offsets[i + 1])]
                    running = hashlib.sha256()
                    for piece in pieces(payload):
                        running.update(piece)
                    head = heads.slice(i, 1).to_pylist()[0]
                    head |= {"digest": running.hexdigest(), "n_bytes": len(payload)}
                    head["refers_to"] = dict(zip(head["same"] or [], head["refers"] or [], strict=True)).get(head["digest"])
                    member = zlib.compressobj(1, zlib.DEFLATED, 31)
                    written += out.write(member.compress(_header(head)))
                    records += 1
                    if head["refers_to"] is None:
                        for piece in pieces(payload):
                            written += out.write(member.compress(piece))
                    written += out.write(member.compress(b"\r\n\r\n") + member.flush())
        finally:
            if out:
                out.close()
        if records:
            yield pa.RecordBatch.from_pydict({"path": pa.array([path]), "n_records": pa.array([records], pa.int64()), "n_bytes": pa.array([written], pa.int64())})

    return rows.mapInArrow(write, "path string, n_records long, n_bytes long")


RECORDS = "record_id string, record_type string, url string, refers_to string, declared_digest string, declared_bytes long, chunk int, last boolean, bytes binary, digest string, seen_bytes long"


def read_archives(files: DataFrame, with_bytes: bool = True, size: int = CHUNK) -> DataFrame:
    """The chunk rows of WARC files (path): bytes, and the digest and length of the payload up to and with the chunk."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path in batch.column("path").to_pylist():
                yield from _batches(chunk_rows(path, size, with_bytes))

    parts = int(files.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return files.select("path").repartition(parts, "path").mapInArrow(read, RECORDS)


_SCHEMA = pa.schema(
    [("record_id", pa.string()), ("record_type", pa.string()), ("url", pa.string()), ("refers_to", pa.string()), ("declared_digest", pa.string()), ("declared_bytes", pa.int64())]
    + [("chunk", pa.int32()), ("last", pa.bool_()), ("bytes", pa.binary()), ("digest", pa.string()), ("seen_bytes", pa.int64())]
)


def _batches(rows: Iterator[tuple]) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for row in rows:
        held.append(row)
        size += len(row[8] or b"") + 200
        if size > 4 << 20:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*held, strict=True), _SCHEMA.types, strict=True)], schema=_SCHEMA)
            held, size = [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*held, strict=True), _SCHEMA.types, strict=True)], schema=_SCHEMA)


class _Stream:
    """Lines and byte runs of a file, through one buffer of bounded size."""

    def __init__(self, file):
        self.file, self.buffer = file, b""

    def _fill(self) -> bool:
        more = self.file.read(1 << 20)
        self.buffer += more
        return bool(more)

    def line(self) -> bytes | None:
        while (at := self.buffer.find(b"\r\n")) < 0:
            if not self._fill():
                return None
        out, self.buffer = self.buffer[:at], self.buffer[at + 2 :]
        return out

    def take(self, n: int) -> bytes:
        while len(self.buffer) < n:
            if not self._fill():
                raise ValueError("the archive ends inside a record")
        out, self.buffer = self.buffer[:n], self.buffer[n:]
        return out


def chunk_rows(path: str, size: int, with_bytes: bool) -> Iterator[tuple]:
    with _open(path, "rb") as raw, gzip.GzipFile(fileobj=raw) as file:
        stream = _Stream(file)
        while (line := stream.line()) is not None:
            if line != VERSION:
                raise ValueError(f"no record where one should start: {line[:40]!r}")
            head: dict[str, str] = {}
            while line := stream.line():
                name, _, value = line.partition(b": ")
                head[name.decode().lower()] = value.decode()
            left, chunk, seen, digest = int(head["content-length"]), 0, 0, hashlib.sha256()
            while True:
                piece = stream.take(min(size, left))
                left -= len(piece)
                seen += len(piece)
                digest.update(piece)
                yield (
                    _bare(head["warc-record-id"]),
                    head["warc-type"],
                    head.get("warc-target-uri"),
                    _bare(head.get("warc-refers-to")),
                    head.get("warc-payload-digest", "").removeprefix("sha256:"),
                    int(head.get("x-payload-length", "0")),
                    chunk,
                    not left,
                    piece if with_bytes else None,
                    digest.hexdigest(),
                    seen,
                )
                chunk += 1
                if not left:
                    break
            if stream.take(4) != b"\r\n\r\n":
                raise ValueError("a record does not end where its length says")


def _bare(name: str | None) -> str | None:
    return name.removeprefix("<urn:page:").removesuffix(">") if name else None


def archive_round_trip(spark: SparkSession, pages: DataFrame) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to as read back from archives of pages.

    A null html is an empty payload. Rows that repeat page_id and payload are one record each and never refer to
    themselves; a null page_id is written as None, comes back null and is nobody's reference unless it stands alone. A
    response's length and digest are those of the bytes read; a revisit has its response's, from its own headers.
    """
    folder = scratch_path(spark, "warc")
    files = Table(write_archives(pages.select("page_id", "url", "html"), folder), "archives", PAGE_ROWS).df
    ends = read_archives(files, with_bytes=False).filter("last")
    own = F.col("record_type") == "response"
    number = lambda c: F.when(F.col(c) != "None", F.col(c)).cast("long")
    return ends.select(
        number("record_id").alias("page_id"),
        F.when(own, F.col("seen_bytes")).otherwise(F.col("declared_bytes")).alias("payload_bytes"),
        F.when(own, F.col("digest")).otherwise(F.col("declared_digest")).alias("payload_digest"),
        "record_type",
        number("refers_to").alias("refers_to"),
    )

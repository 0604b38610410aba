"""WARC archives: a writer and a sequential reader.

Writing: each record is a gzip member of its own, in files of about ARCHIVE_BYTES in the shared folder.  Records with payloads of at
least REVISIT_BYTES and equal digests are stored once (the record of the largest page id); the others become revisit records, which
keep the HTTP header with the payload's length.  A task writes files under fresh names and returns them as rows of a manifest, and only
files of the manifest are read, so a task that runs twice leaves at most an unread file.

Reading: an archive is read in chunks of CHUNK bytes through an incremental zlib object; the end of a member starts the next one; the
block is framed by Content-Length; block and payload digests are verified.  Memory is bounded by the largest record.

Defined cases: a null html is an empty payload; null urls have no target header; a null page id gives a record without page id; rows
repeated with the largest page id are all responses; empty tables give no archive and no rows.
"""

from __future__ import annotations

import base64
import hashlib
import io
import re
import uuid
import zlib
from collections.abc import Iterator
from typing import BinaryIO
from urllib.parse import quote, unquote, urlparse

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

ARCHIVE_BYTES, REVISIT_BYTES, CHUNK = 128 << 20, 1000, 1 << 16
_DATE, _PAGE = "2000-01-01T00:00:00Z", "urn:page:"


def _stream(uri: str, mode: str) -> BinaryIO:
    """Open a file of the shared folder: a local path, or any store that pyarrow reaches."""
    at = urlparse(uri)
    if at.scheme in ("", "file"):
        return open(unquote(at.path) if at.scheme else uri, mode)  # noqa: SIM115
    from pyarrow import fs

    store, path = fs.FileSystem.from_uri(uri)
    return store.open_output_stream(path) if "w" in mode else store.open_input_stream(path)


def _digest(data: bytes) -> str:
    return "sha1:" + base64.b32encode(hashlib.sha1(data).digest()).decode()


def record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None = None, revisit: bool = False) -> bytes:
    """One record: a response with its payload, or a revisit with the HTTP header alone."""
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if revisit else http + payload
    head = ["WARC/1.1", f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <{f'{_PAGE}{page_id}' if page_id is not None else uuid.uuid4().urn}>", f"WARC-Date: {_DATE}"]
    if url is not None:
        head.append(f"WARC-Target-URI: {quote(url, safe='%:/?#[]@!$&()*+,;=~')}")
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <{_PAGE}{refers_to}>"]
    head += ["Content-Type: application/http;msgtype=response", f"WARC-Payload-Digest: {_digest(payload)}", f"WARC-Block-Digest: {_digest(block)}", f"Content-Length: {len(block)}"]
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def member(data: bytes, level: int = 4) -> bytes:
    z = zlib.compressobj(level, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def members(f: BinaryIO) -> Iterator[bytes]:
    """The decompressed members of a gzip file, one by one."""
    z, parts = zlib.decompressobj(31), []
    while chunk := f.read(CHUNK):
        while chunk:
            parts.append(z.decompress(chunk))
            chunk = z.unused_data
            if z.eof:
                yield b"".join(parts)
                z, parts = zlib.decompressobj(31), []
    if any(parts):
        raise ValueError("the last member is cut off")


_FIELD = re.compile(rb"([^:\r\n]+):[ \t]*([^\r\n]*)\r\n")


def parse(data: bytes) -> dict:
    """Fields of one record, framed by its length and verified against its digests."""
    end = data.find(b"\r\n\r\n")
    if not data.startswith(b"WARC/1.") or end < 0:
        raise ValueError("no WARC record")
    head = {k.decode().lower(): v.decode() for k, v in _FIELD.findall(data[: end + 2], data.index(b"\r\n") + 2)}
    size = int(head["content-length"])
    block = data[end + 4 : end + 4 + size]
    if len(block) != size or data[end + 4 + size :] != b"\r\n\r\n":
        raise ValueError("the block does not fit its length")
    if _digest(block) != head["warc-block-digest"]:
        raise ValueError("the block does not fit its digest")
    http, _, payload = block.partition(b"\r\n\r\n")
    length = int(dict((k.decode().lower(), v) for k, v in _FIELD.findall(http + b"\r\n", http.index(b"\r\n") + 2))["content-length"])
    kind = head["warc-type"]
    if kind == "response" and (len(payload) != length or _digest(payload) != head["warc-payload-digest"]):
        raise ValueError("the payload does not fit its digest")
    page = lambda s: int(s.strip("<>").removeprefix(_PAGE)) if s and s.strip("<>").startswith(_PAGE) else None
    url = head.get("warc-target-uri")
    return {"page_id": page(head["warc-record-id"]), "url": unquote(url) if url is not None else None, "record_type": kind, "payload": payload if kind == "response" else None, "payload_bytes": length, "payload_digest": base64.b32decode(head["warc-payload-digest"].removeprefix("sha1:")).hex(), "refers_to": page(head.get("warc-refers-to", ""))}


def write(pages: DataFrame, folder: str, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Write the archives of a table of pages; returns the manifest (path, records)."""
    common.ship(pages.sparkSession)
    body = F.coalesce(F.col(html), F.lit("")).cast("binary")
    rows = pages.select(F.col(key).cast("long").alias("page_id"), F.col(url).alias("url"), body.alias("payload")).withColumn("sha", F.unhex(F.sha1("payload")))
    rows = rows.withColumn("same", F.when(F.octet_length("payload") >= REVISIT_BYTES, F.col("sha")))  # null: never a revisit
    kept = rows.where("same is not null").groupBy("same").agg(F.count(F.lit(1)).alias("n"), F.max("page_id").alias("of")).where("n > 1")
    rows = common.join_per_key(rows, common.materialize(kept, "warc-equal"), "same", "n", "page_id")
    revisit = F.col("of").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("of"))
    rows = rows.select("page_id", "url", "payload", "of", revisit.alias("revisit"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, path, n, size = None, "", 0, 0
        done: list[tuple[str, int]] = []
        for batch in batches:
            for page_id, link, payload, of, again in zip(*[c for c in batch.columns], strict=True):
                if out is None:
                    path, n, size = f"{folder}/{uuid.uuid4().hex}.warc.gz", 0, 0
                    out = _stream(path, "wb")
                data = member(record(page_id.as_py(), link.as_py(), payload.as_py(), of.as_py(), again.as_py()))
                out.write(data)
                n, size = n + 1, size + len(data)
                if size >= ARCHIVE_BYTES:
                    out.close()
                    done.append((path, n))
                    out = None
        if out is not None:
            out.close()
            done.append((path, n))
        yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in done], pa.string()), pa.array([x[1] for x in done], pa.int64())], names=["path", "records"])

    return common.materialize(rows.mapInArrow(run, "path string, records long"), "warc-manifest")


FIELDS = {"page_id": pa.int64(), "url": pa.string(), "record_type": pa.string(), "payload": pa.binary(), "payload_bytes": pa.int64(), "payload_digest": pa.string(), "refers_to": pa.int64()}
_SQL = {pa.int64(): "long", pa.string(): "string", pa.binary(): "binary"}


def read(manifest: DataFrame, columns: tuple[str, ...] = tuple(FIELDS)) -> DataFrame:
    """The records of the archives of a manifest; one archive is read by one task, in order."""
    common.ship(manifest.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, records in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                seen, rows, size = 0, [], 0
                with _stream(path, "rb") as f:
                    for data in members(io.BufferedReader(f) if isinstance(f, io.RawIOBase) else f):
                        rows.append(parse(data))
                        seen, size = seen + 1, size + len(data)
                        if size > 8 << 20 or len(rows) >= 2000:
                            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], FIELDS[c]) for c in columns], names=list(columns))
                            rows, size = [], 0
                if seen != records:
                    raise ValueError(f"{path} holds {seen} of {records} records")
                yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], FIELDS[c]) for c in columns], names=list(columns))

    spread = manifest.repartition(manifest.sparkSession.sparkContext.defaultParallelism * 2, "path")
    return spread.select("path", "records").mapInArrow(run, ", ".join(f"{c} {_SQL[FIELDS[c]]}" for c in columns))


def folder(spark: SparkSession) -> str:
    """A new folder for archives in the shared folder, made by Spark's own file system layer."""
    path = common.shared_path(spark, "warc")
    jvm = spark.sparkContext._jvm
    at = jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(at)
    return path


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    manifest = write(common.table(spark, sf_dir, "pages"), folder(spark))
    return read(manifest, ("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"))


SQL = """
WITH p AS (SELECT page_id, coalesce(html, '') AS t, sha1(coalesce(html, '')) AS d, octet_length(encode(coalesce(html, ''))) AS n FROM pages),
m AS (SELECT d, max(page_id) AS top, count(*) AS c FROM p WHERE n >= 1000 GROUP BY d)
SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, p.d AS payload_digest, CASE WHEN n >= 1000 AND page_id <> top THEN 'revisit' ELSE 'response' END AS record_type,
CASE WHEN n >= 1000 AND page_id <> top THEN top END AS refers_to FROM p LEFT JOIN m ON p.d = m.d
"""

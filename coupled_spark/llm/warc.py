"""WARC archives as a chunked record table.

A record is never one value: its bytes lie in rows ``(record_key, record_id, chunk_no,
data, running_digest, last)`` of at most ``chunk_bytes`` of payload. Chunk 0 opens with
the WARC header block, the last chunk ends with the record's closing blank lines,
so the ``data`` of the rows in order are the bytes of a valid WARC 1.1 file
(``export_files`` writes them as gzip members). Each row carries the digest of
the payload so far, so a reader verifies a record while it streams and holds one
chunk at a time.

Payload digests come first, in SQL functions; identifiers and digests alone are
shuffled to find, for each payload of at least ``min_revisit_bytes``, the record
with the smallest identifier. It becomes a response, the others are revisits that
name it. Records of a single chunk are read back in place; those of several
chunks are shuffled by record and streamed in chunk order. ``record_key`` numbers
the records of an archive, as identifiers may be missing or repeat.

Defined cases: null html is an empty payload and an ordinary record; a null url
is written as ``urn:none``. Rows that repeat the smallest identifier of a payload
are all responses, and so is a row without an identifier. Empty tables give empty archives. Other columns are ignored.
"""

from __future__ import annotations

import base64
import gzip
import hashlib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from coupled_spark.llm.common import map_arrow, materialise, maybe_ids, settle, table, utf8

_CHUNKS = "record_key long, record_id long, chunk_no long, data binary, running_digest string, last boolean"
_READ = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long"
_EPOCH = "2024-01-01T00:00:00Z"
_URN = "urn:x-record:"


def base32(digest: bytes) -> str:
    return base64.b32encode(digest).decode()


def urn(record_id: int | None) -> str:
    return f"<{_URN}{'' if record_id is None else record_id}>"


def header(record_id: int | None, url: str, digest: str, size: int, refers_to: int | None) -> bytes:
    kind = "response" if refers_to is None else "revisit"
    lines = ["WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {urn(record_id)}", f"WARC-Date: {_EPOCH}", f"WARC-Target-URI: {re.sub(r'[\x00-\x20]', '', url) or 'urn:none'}", f"WARC-Payload-Digest: sha1:{digest}", f"X-Payload-Length: {size}"]
    if refers_to is not None:
        lines += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: {urn(refers_to)}"]
    lines += ["Content-Type: application/octet-stream", f"Content-Length: {size if refers_to is None else 0}"]
    return ("\r\n".join(lines) + "\r\n\r\n").encode()


def record_chunks(record_id: int | None, url: str, payload: memoryview, refers_to: int | None, chunk_bytes: int) -> Iterator[tuple[int, bytes, str, bool]]:
    """Chunk number, bytes, digest so far and whether it is the last, chunk by chunk."""
    whole = hashlib.sha1(usedforsecurity=False)
    for lo in range(0, len(payload), chunk_bytes):
        whole.update(payload[lo : lo + chunk_bytes])
    head = header(record_id, url, base32(whole.digest()), len(payload), refers_to)
    body = payload if refers_to is None else payload[:0]
    running = hashlib.sha1(usedforsecurity=False)
    last = max(0, (len(body) - 1) // chunk_bytes)
    for k in range(last + 1):
        part = body[k * chunk_bytes : (k + 1) * chunk_bytes]
        running.update(part)
        yield k, (head if k == 0 else b"") + bytes(part) + (b"\r\n\r\n" if k == last else b""), base32(running.digest()), k == last


class RecordReader:
    """Takes the chunks of one record in order and verifies them while they pass."""

    def __init__(self):
        self.digest = hashlib.sha1(usedforsecurity=False)
        self.fields: dict[str, str] = {}
        self.left = 0

    def feed(self, data: bytes, running: str, last: bool) -> None:
        view = memoryview(data)
        if not self.fields:
            end = data.index(b"\r\n\r\n")
            lines = data[:end].decode().split("\r\n")
            if not lines[0].startswith("WARC/"):
                raise ValueError("not a WARC record")
            self.fields = dict(x.split(": ", 1) for x in lines[1:])
            self.left = int(self.fields["Content-Length"])
            view = view[end + 4 :]
        body = view[: min(self.left, len(view))]
        self.left -= len(body)
        self.digest.update(body)
        if base32(self.digest.digest()) != running or last and (self.left or bytes(view[len(body) :]) != b"\r\n\r\n"):
            raise ValueError(f"damaged record {self.fields['WARC-Record-ID']}")

    def result(self) -> tuple[int | None, int, str, str, int | None]:
        f = self.fields
        number = lambda name: int(x) if (x := f[name].strip("<>").removeprefix(_URN)) else None
        said = f["WARC-Payload-Digest"].removeprefix("sha1:")
        if f["WARC-Type"] == "response" and base32(self.digest.digest()) != said:
            raise ValueError(f"payload digest differs in record {f['WARC-Record-ID']}")
        return number("WARC-Record-ID"), int(f["X-Payload-Length"]), said, f["WARC-Type"], number("WARC-Refers-To") if "WARC-Refers-To" in f else None


#: So many revisits (16 bytes each) are broadcast; more are joined with the records that may be among them.
_BROADCAST_REVISITS = 500_000


def find_revisits(pages: DataFrame, id_col: str, payload_col: str, min_revisit_bytes: int) -> DataFrame:
    """``id, refers_to`` of every record whose payload an earlier identifier has."""
    digests = pages.select(F.col(id_col).alias("id"), utf8(F.col(payload_col)).alias("p")).select("id", F.unhex(F.sha1("p")).alias("digest"), F.octet_length("p").alias("size")).filter(F.col("size") >= min_revisit_bytes)
    digests = materialise(digests, "payload-digests")
    # both sides of the join are tables, so that a payload of very many records can be split
    firsts = materialise(digests.groupBy("digest").agg(F.min("id").alias("refers_to"), F.count("*").alias("n")).filter("n > 1"), "first-records")
    return digests.join(firsts, "digest").filter("id <> refers_to").select("id", "refers_to").distinct()


def _with_references(rows: DataFrame, revisits: DataFrame) -> DataFrame:
    """``rows`` with ``refers_to``: no payload is shuffled but, past the broadcast, those of likely revisits."""
    if revisits.count() <= _BROADCAST_REVISITS:
        return rows.join(F.broadcast(revisits), "id", "left")
    none = F.lit(None).cast("long").alias("refers_to")
    tested = maybe_ids(rows, revisits.select("id"), "id")
    return tested.filter("__maybe").drop("__maybe").join(revisits, "id", "left").unionByName(tested.filter("not __maybe").select(*rows.columns, none))


def write_archive(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", *, min_revisit_bytes: int = 0, chunk_bytes: int = 1 << 16) -> DataFrame:
    """The chunked record table of ``pages``, written once to the shared folder."""
    return settle(lambda: _chunk_rows(pages, id_col, url_col, payload_col, min_revisit_bytes, chunk_bytes), "warc")


def _chunk_rows(pages: DataFrame, id_col: str, url_col: str, payload_col: str, min_revisit_bytes: int, chunk_bytes: int) -> DataFrame:
    revisits = materialise(find_revisits(pages, id_col, payload_col, min_revisit_bytes), "revisits")
    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), utf8(F.col(payload_col)).alias("payload"))
    rows = _with_references(rows, revisits).select(F.monotonically_increasing_id().alias("key"), "id", "url", "payload", "refers_to")

    def make():
        def step(batch):
            out: list[tuple] = []
            held = 0
            payloads = batch.column("payload")
            for i, (key, rid, url, refers) in enumerate(zip(batch.column("key").to_pylist(), batch.column("id").to_pylist(), batch.column("url").to_pylist(), batch.column("refers_to").to_pylist(), strict=True)):
                for k, data, running, last in record_chunks(rid, url or "", memoryview(payloads[i].as_buffer()), refers, chunk_bytes):
                    out.append((key, rid, k, data, running, last))
                    held += len(data)
                    if held > 8 << 20:
                        yield _chunk_batch(out)
                        out, held = [], 0
            if out:
                yield _chunk_batch(out)

        return step

    return map_arrow(rows, make, _CHUNKS)


def _chunk_batch(rows: list[tuple]) -> pa.RecordBatch:
    key, rid, k, data, running, last = zip(*rows, strict=True)
    return pa.RecordBatch.from_arrays([*[pa.array(x, pa.int64()) for x in (key, rid, k)], pa.array(data, pa.binary()), pa.array(running), pa.array(last)], names=["record_key", "record_id", "chunk_no", "data", "running_digest", "last"])


def read_archive(chunks: DataFrame) -> DataFrame:
    """Per record: identifier, size and digest of the payload, type, and what a revisit refers to."""

    def stream(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader = RecordReader()
        for batch in batches:
            out = []
            for data, running, last in zip(batch.column("data"), batch.column("running_digest").to_pylist(), batch.column("last").to_pylist(), strict=True):
                reader.feed(data.as_py(), running, last)
                if last:
                    out.append(reader.result())
                    reader = RecordReader()
            a = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([pa.array(a[0], pa.int64()), pa.array(a[1], pa.int64()), pa.array(a[2], pa.string()), pa.array(a[3], pa.string()), pa.array(a[4], pa.int64())], names=["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"])
        if reader.fields:
            raise ValueError("an archive ends within a record")

    single = chunks.filter("chunk_no = 0 and last")
    several = chunks.filter("not (chunk_no = 0 and last)").repartition("record_key").sortWithinPartitions("record_key", "chunk_no")
    return single.mapInArrow(stream, _READ).unionByName(several.mapInArrow(stream, _READ))


def export_files(chunks: DataFrame, folder: str, n_files: int = 1) -> list[str]:
    """Write a chunk table as ``.warc.gz`` files, a gzip member a record, by any store that pyarrow reaches."""
    from pyarrow import fs

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        store, base = fs.FileSystem.from_uri(folder)
        store.create_dir(base)
        name = f"{base}/part-{TaskContext.get().partitionId():05d}.warc.gz"
        with store.open_output_stream(name, compression=None) as sink:
            member = None
            for batch in batches:
                for data, last in zip(batch.column("data"), batch.column("last").to_pylist(), strict=True):
                    member = member or gzip.GzipFile(fileobj=sink, mode="wb", mtime=0)
                    member.write(data.as_py())
                    if last:
                        member.close()
                        member = None
        yield pa.RecordBatch.from_arrays([pa.array([name])], names=["file"])

    ordered = chunks.repartition(n_files, "record_key").sortWithinPartitions("record_key", "chunk_no")
    return [r.file for r in ordered.mapInArrow(write, "file string").collect()]


def op9_warc_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read_archive(write_archive(table(spark, sf_dir, "pages")))


# base32 of SHA-1: hex digits as bits, five bits a letter
ORACLE = """
WITH p AS (
  SELECT page_id, encode(coalesce(html, '')) AS payload FROM pages
), h AS (
  SELECT page_id, octet_length(payload) AS payload_bytes, sha1(payload) AS hex FROM p
), b AS (
  SELECT page_id, payload_bytes, hex,
         list_aggregate(list_transform(range(1, 41), lambda i: lpad(bin(instr('0123456789abcdef', hex[i]) - 1), 4, '0')), 'string_agg', '') AS bits
  FROM h
), d AS (
  SELECT page_id, payload_bytes,
         list_aggregate(list_transform(range(0, 32), lambda i: 'ABCDEFGHIJKLMNOPQRSTUVWXYZ234567'[1 + 16 * bits[5 * i + 1]::INT + 8 * bits[5 * i + 2]::INT + 4 * bits[5 * i + 3]::INT + 2 * bits[5 * i + 4]::INT + bits[5 * i + 5]::INT]), 'string_agg', '') AS payload_digest
  FROM b
), f AS (
  SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first_id FROM d
)
SELECT page_id, payload_bytes::BIGINT AS payload_bytes, payload_digest,
       CASE WHEN page_id = first_id THEN 'response' ELSE 'revisit' END AS record_type,
       CASE WHEN page_id = first_id THEN NULL ELSE first_id END AS refers_to
FROM f
"""

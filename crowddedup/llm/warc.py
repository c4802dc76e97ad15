"""WARC archives as a chunked record table.

Writing: every partition of records becomes archives of its own in a shared folder, one gzip member a
record. A payload goes through SHA-1 and the compressor in chunks of ``CHUNK`` bytes, straight from
Arrow's buffer. Reading returns rows (record, chunk number, bytes) with the digest *so far* on each
row, so a record of any size streams through one chunk of memory; the last chunk's row carries the
digest of the whole payload and is checked against the header.

Records with equal payloads (same length and SHA-256) of at least ``min_revisit_bytes`` bytes are
stored once: the smallest ``page_id`` is the response, the others are revisits that refer to it.

Defined cases: a null payload is empty; a null url has no target line; rows with a null ``page_id``
sort last and read back as null; of repeated rows one is the response, the others revisit it; an empty
table writes no archive and reads back empty; further columns are ignored.

A file is named by task attempt and only files listed in the manifest count, so a repeated or killed
task leaves nothing that is read. Paths are opened by ``pyarrow.fs``, which knows the common stores.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import pyarrow as pa
from pyarrow.fs import FileSystem
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.plans.scratch import fresh_path, materialise

CHUNK = 1 << 20
ARCHIVE_BYTES = 1 << 30
MANIFEST = "path string, records bigint, bytes bigint"
CHUNKS = (
    "archive string, record_no bigint, record_id string, record_type string, refers_to string, target_uri string, "
    "chunk_no bigint, data binary, bytes_so_far bigint, digest_so_far string, last boolean"
)


def base32_sha1(state) -> str:
    return base64.b32encode(state.digest()).decode()


def assign_types(pages: DataFrame, min_revisit_bytes: int = 0) -> DataFrame:
    """``page_id, url, html, refers_to``; ``refers_to`` is a record id for revisits, else null.

    Only ids and hashes are grouped (with a partial minimum per task) and joined; the payloads are
    shuffled once, next to the few rows that mark revisits. Both branches number the rows, which needs an
    input that reads the same twice: one that comes from a shuffle is written down first.
    """
    if "Exchange" in pages._jdf.queryExecution().executedPlan().toString():
        pages = materialise(pages.select("page_id", "url", "html"), "pages")
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html")).withColumn("row", F.monotonically_increasing_id())
    keys = rows.select("page_id", "row", F.octet_length("html").alias("n"), F.unhex(F.sha2("html", 256)).alias("sha"))
    keys = keys.where(F.col("n") >= min_revisit_bytes)
    order = F.struct(F.col("page_id").isNull().alias("null_id"), "page_id", "row")
    first = keys.groupBy("sha", "n").agg(F.min(order).alias("first"), F.count("*").alias("copies")).where("copies > 1")
    revisits = keys.join(first, ["sha", "n"]).where(F.col("row") != F.col("first.row"))
    revisits = revisits.select("row", F.concat(F.lit("urn:page:"), F.coalesce(F.col("first.page_id").cast("string"), F.lit("null"))).alias("refers_to"))
    return rows.join(revisits, "row", "left").select("page_id", "url", "html", "refers_to")


def _head(fields: list[tuple[str, str | int | None]], first: str) -> bytes:
    lines = [first, *(f"{k}: {v}" for k, v in fields if v is not None)]
    return ("\r\n".join(lines) + "\r\n\r\n").encode()


def _plain_uri(url: str | None) -> str | None:
    return None if url is None else re.sub(r"[\x00-\x20\x7f]", lambda m: f"%{ord(m[0]):02X}", url)


def _write_record(out, page_id, url, payload: memoryview, refers_to, date: str) -> int:
    state = hashlib.sha1()
    for at in range(0, len(payload), CHUNK):
        state.update(payload[at : at + CHUNK])
    http = _head([("Content-Type", "text/html; charset=utf-8"), ("Content-Length", len(payload))], "HTTP/1.1 200 OK")
    stored = len(payload) if refers_to is None else 0
    head = _head(
        [
            ("WARC-Type", "response" if refers_to is None else "revisit"),
            ("WARC-Record-ID", f"<urn:page:{'null' if page_id is None else page_id}>"),
            ("WARC-Date", date),
            ("WARC-Target-URI", _plain_uri(url)),
            ("WARC-Payload-Digest", f"sha1:{base32_sha1(state)}"),
            ("WARC-Refers-To", None if refers_to is None else f"<{refers_to}>"),
            ("WARC-Profile", None if refers_to is None else "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"),
            ("Content-Type", "application/http;msgtype=response"),
            ("Content-Length", len(http) + stored),
        ],
        "WARC/1.1",
    )
    gz = zlib.compressobj(1, zlib.DEFLATED, 31)
    written = out.write(gz.compress(head + http))
    for at in range(0, stored, CHUNK):
        written += out.write(gz.compress(payload[at : at + CHUNK]))
    return written + out.write(gz.compress(b"\r\n\r\n") + gz.flush())


def write_archives(records: DataFrame, folder: str | None = None, date: str = "2024-01-01T00:00:00Z", archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Write typed records (``page_id, url, html, refers_to``) and return the manifest of archives."""
    spark = records.sparkSession
    folder = folder or fresh_path(spark, "warc")

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task = TaskContext.get()
        fs, root = FileSystem.from_uri(folder)
        fs.create_dir(root, recursive=True)
        done, out, path, n, size = [], None, "", 0, 0

        def close() -> None:
            nonlocal out
            if out is not None:
                out.close()
                done.append((f"{folder}/{path}", n, size))
            out = None

        for batch in batches:
            ids, urls, refs = (batch.column(c).to_pylist() for c in ("page_id", "url", "refers_to"))
            html = batch.column("html")
            for i in range(batch.num_rows):
                if out is None or size >= archive_bytes:
                    close()
                    path, n, size = f"part-{task.partitionId():06d}-{task.taskAttemptId()}-{len(done)}.warc.gz", 0, 0
                    out = fs.open_output_stream(f"{root}/{path}", compression=None)
                payload = memoryview(html[i].as_buffer())
                size += _write_record(out, ids[i], urls[i], payload, refs[i], date)
                n += 1
        close()
        yield pa.RecordBatch.from_pydict({k: [d[j] for d in done] for j, k in enumerate(("path", "records", "bytes"))}, schema=_MANIFEST_ARROW)

    return materialise(records.select("page_id", "url", "html", "refers_to").mapInArrow(write, MANIFEST), "warc-manifest")


_MANIFEST_ARROW = pa.schema([("path", pa.string()), ("records", pa.int64()), ("bytes", pa.int64())])
_CHUNKS_ARROW = pa.schema(
    [("archive", pa.string()), ("record_no", pa.int64()), ("record_id", pa.string()), ("record_type", pa.string()), ("refers_to", pa.string()), ("target_uri", pa.string())]
    + [("chunk_no", pa.int64()), ("data", pa.binary()), ("bytes_so_far", pa.int64()), ("digest_so_far", pa.string()), ("last", pa.bool_())]
)


class _Inflated:
    """Bytes of a file of gzip members, a chunk at a time."""

    def __init__(self, raw, chunk: int):
        self.raw, self.chunk, self.gz, self.rest, self.buffer = raw, chunk, None, b"", b""

    def _more(self) -> bool:
        while True:
            if not self.rest:
                self.rest = self.raw.read(self.chunk)
                if not self.rest:
                    return False
            if self.gz is None:
                self.gz = zlib.decompressobj(31)
            got = self.gz.decompress(self.rest, self.chunk)
            self.rest = self.gz.unused_data if self.gz.eof else self.gz.unconsumed_tail
            if self.gz.eof:
                self.gz = None
            if got:
                self.buffer += got
                return True

    def until(self, mark: bytes) -> bytes | None:
        while (at := self.buffer.find(mark)) < 0:
            if not self._more():
                if self.buffer:
                    raise ValueError("an archive ends within a head")
                return None
        got, self.buffer = self.buffer[:at], self.buffer[at + len(mark) :]
        return got

    def pieces(self, n: int) -> Iterator[bytes]:
        while n:
            if not self.buffer and not self._more():
                raise ValueError("an archive ends within a record")
            got, self.buffer = self.buffer[: min(n, self.chunk)], self.buffer[min(n, self.chunk) :]
            n -= len(got)
            yield got


def _fields(head: bytes) -> dict[str, str]:
    return {k.strip().lower(): v.strip() for k, _, v in (x.partition(":") for x in head.decode().split("\r\n")[1:])}


def _records(stream: _Inflated) -> Iterator[tuple]:
    """(id, type, refers_to, uri, chunk_no, data, bytes so far, digest so far, last) of each chunk."""
    while (head := stream.until(b"\r\n\r\n")) is not None:
        warc = _fields(head)
        http = stream.until(b"\r\n\r\n")
        body = int(warc["content-length"]) - len(http) - 4
        about = (warc["warc-record-id"].strip("<>"), warc["warc-type"], warc.get("warc-refers-to", "").strip("<>") or None, warc.get("warc-target-uri"))
        told = warc["warc-payload-digest"].removeprefix("sha1:")
        if about[1] == "revisit":
            yield (*about, 0, b"", int(_fields(http)["content-length"]), told, True)
        else:
            state, seen, k = hashlib.sha1(), 0, 0
            for piece in stream.pieces(body) if body else iter([b""]):
                state.update(piece)
                seen += len(piece)
                yield (*about, k, piece, seen, base32_sha1(state), seen == body)
                k += 1
            if base32_sha1(state) != told:
                raise ValueError(f"{about[0]}: the payload does not match its digest")
        if b"".join(stream.pieces(4)) != b"\r\n\r\n":
            raise ValueError(f"{about[0]}: no end of record")


def read_archives(manifest: DataFrame, with_data: bool = True, chunk: int = CHUNK) -> DataFrame:
    """The chunk table of all archives in a manifest. ``with_data=False`` leaves ``data`` null."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        held = 0
        for batch in batches:
            for uri in batch.column("path").to_pylist():
                fs, path = FileSystem.from_uri(uri)
                with fs.open_input_stream(path, compression=None) as raw:
                    no, last_id = -1, None
                    for rec in _records(_Inflated(raw, chunk)):
                        no += rec[4] == 0
                        rows.append((uri, no, *rec[:5], rec[5] if with_data else None, *rec[6:]))
                        held += len(rec[5]) * with_data + 200
                        if held >= 8 * chunk:
                            yield _arrow(rows)
                            rows, held = [], 0
        yield _arrow(rows)

    return manifest.select("path").repartition(max(1, manifest.count())).mapInArrow(read, CHUNKS)


def _arrow(rows: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], f.type) for i, f in enumerate(_CHUNKS_ARROW)], schema=_CHUNKS_ARROW)


def digest(chunks: DataFrame) -> DataFrame:
    """One row per record from its last chunk's row."""
    number = lambda c: F.regexp_extract(c, r"^urn:page:(-?\d+)$", 1).try_cast("bigint")
    return chunks.where("last").select(
        number("record_id").alias("page_id"),
        F.col("bytes_so_far").alias("payload_bytes"),
        F.col("digest_so_far").alias("payload_digest"),
        "record_type",
        number("refers_to").alias("refers_to"),
    )


def round_trip(spark: SparkSession, pages: DataFrame, min_revisit_bytes: int = 0) -> DataFrame:
    return digest(read_archives(write_archives(assign_types(pages, min_revisit_bytes)), with_data=False))

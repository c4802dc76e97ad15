"""Helpers for Arrow-batched functions over texts: bounded slices and word hashes in numpy."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import SparkSession

SLICE_BYTES = 4 << 20


def text_slices(batch: pa.RecordBatch, column: str = "text", max_bytes: int = SLICE_BYTES) -> Iterator[pa.RecordBatch]:
    """Cut a batch into runs of rows whose texts hold about ``max_bytes``; one long text is a run of its own."""
    sizes = pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False)
    start, held = 0, 0
    for i, n in enumerate(sizes):
        if i > start and held + n > max_bytes:
            yield batch.slice(start, i - start)
            start, held = i, 0
        held += int(n)
    if start < len(sizes):
        yield batch.slice(start)


@contextmanager
def small_batches(spark: SparkSession, rows: int = 256):
    """While eager steps run, hand Python at most ``rows`` rows at once: whole texts make large batches."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, str(rows))
    try:
        yield
    finally:
        spark.conf.set(key, before)


_C1, _C2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
GOLDEN = np.uint64(0x9E3779B97F4A7C15)


def mix64(x: np.ndarray) -> np.ndarray:
    """The splitmix64 finaliser, elementwise."""
    x = x ^ (x >> np.uint64(30))
    x = x * _C1
    x = x ^ (x >> np.uint64(27))
    x = x * _C2
    return x ^ (x >> np.uint64(31))


_WORD_BYTE = np.array([b >= 128 or chr(b).isalnum() for b in range(256)])
_TOKEN_BYTE = np.array([b != 0x20 and not 0x09 <= b <= 0x0D for b in range(256)])
#: Bytes that are hashed at once: the working arrays take some forty times as much.
_PIECE = 4 << 20


def word_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of all texts in order, and the row that each word is in.

    A word is a run of ASCII letters and digits and non-ASCII characters, in lower case.
    """
    return _run_hashes([t.lower().encode() for t in texts], _WORD_BYTE)


def token_hashes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """The same for runs of characters other than ASCII white space, A-Z in lower case."""
    return _run_hashes([t.encode("utf-8", "surrogatepass").lower() for t in texts], _TOKEN_BYTE)


def _run_hashes(blobs: list[bytes], inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    data = np.frombuffer(b" ".join(blobs) + b" ", np.uint8)
    ends = np.cumsum([len(b) + 1 for b in blobs])
    hashes, starts, at = [], [], 0
    while at < len(data):
        stop = _cut(data, inside, at)
        h, s = _piece_hashes(data[at:stop], inside)
        hashes.append(h)
        starts.append(s + at)
        at = stop
    return np.concatenate(hashes), np.searchsorted(ends, np.concatenate(starts), side="right")


def _cut(data: np.ndarray, inside: np.ndarray, at: int) -> int:
    """The end of the piece from ``at``: behind a byte that is in no run."""
    stop = at + _PIECE
    while stop < len(data):
        out = np.flatnonzero(~inside[data[stop - _PIECE : stop]])
        if len(out):
            return stop - _PIECE + int(out[-1]) + 1
        stop += _PIECE  # a run longer than a piece
    return len(data)


def _piece_hashes(data: np.ndarray, inside_byte: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    inside = inside_byte[data]
    before = np.empty_like(inside)
    before[0] = False
    before[1:] = inside[:-1]
    starts = np.flatnonzero(inside & ~before)
    if not len(starts):
        return np.empty(0, np.uint64), starts
    stops = np.flatnonzero(before & ~inside)
    lengths = stops - starts
    kept = np.flatnonzero(inside)
    first = np.concatenate(([0], np.cumsum(lengths)[:-1]))
    offset = np.arange(len(kept)) - np.repeat(first, lengths)
    powers = _powers(int(lengths.max()))
    terms = (data[kept].astype(np.uint64) + np.uint64(1)) * powers[offset]
    return mix64(np.add.reduceat(terms, first) ^ (lengths.astype(np.uint64) * GOLDEN)), starts


def _powers(n: int) -> np.ndarray:
    out = np.ones(n, np.uint64)
    out[1:] = np.uint64(0x100000001B3 * 0x9E3779B1 & (2**64 - 1) | 1)
    return np.cumprod(out, dtype=np.uint64)

"""Pairs of similar records, block against block, with nothing but hashed tokens written down.

A token is a 64-bit hash; a second hash proves that no two tokens share one, else another seed is taken. Records
are written once, as their hashes in an order that all records share: rarer first, by a sketch of the document
frequencies. A task reads two blocks of records from the shared folder and counts which tokens the prefixes
have in common, so that pairs of records are neither shuffled nor written before they are verified.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSelector, FileSystem
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowddedup.plans.scratch import fresh_path
from crowddedup.plans.shipping import ship_package

SKETCH_BITS = 20
#: Bytes of hashes in a block: two of them, and the index of one, have to fit into a Python worker.
BLOCK_BYTES, GROUP_BYTES = 64 << 20, 8 << 20
#: Meetings and pairs of one step, pairs and hashes verified at once, and most tasks.
STEP, PENDING, TOKENS, MOST_TASKS = 1 << 18, 1 << 18, 1 << 22, 4000
BAND = 1.2
SLACK = 1e-6


def _vocabulary(records: DataFrame, seed: int) -> DataFrame:
    both = F.transform("tokens", lambda t: F.struct(F.xxhash64(F.lit(seed), t).alias("h"), F.xxhash64(F.lit(-1 - seed), t).alias("other")))
    return records.select(F.explode(both).alias("t")).groupBy("t.h").agg(F.count("*").alias("df"), F.min("t.other").alias("lo"), F.max("t.other").alias("hi"))


def write_sketch(records: DataFrame, seeds=range(100)) -> tuple[str, int]:
    """The largest document frequency of every bucket of hashes, and the first seed under which all tokens differ."""
    for seed in seeds:
        path = fresh_path(records.sparkSession, "token-sketch")
        bucket = F.col("h").bitwiseAND(F.lit((1 << SKETCH_BITS) - 1)).alias("bucket")
        found = _vocabulary(records, seed).groupBy(bucket).agg(F.max("df").alias("df"), F.count_if(F.col("lo") != F.col("hi")).alias("shared"))
        found.write.parquet(path)
        if found.sparkSession.read.schema(found.schema).parquet(path).where("shared > 0").isEmpty():
            return path, seed
    raise RuntimeError("no seed tells all tokens apart")


def _files(fs: FileSystem, root: str) -> list[str]:
    return sorted(x.path for x in fs.get_file_info(FileSelector(root)) if x.base_name.endswith(".parquet"))


@lru_cache(maxsize=2)
def _sketch(folder: str) -> np.ndarray:
    fs, root = FileSystem.from_uri(folder)
    out = np.zeros(1 << SKETCH_BITS, np.int64)
    for path in _files(fs, root):
        t = pq.read_table(path, filesystem=fs, columns=["bucket", "df"])
        out[t["bucket"].to_numpy()] = t["df"].to_numpy()
    return out


def write_ordered(records: DataFrame, sketch: str, seed: int) -> str:
    """Every record with tokens: its id and its hashes, rarest first, as bytes."""
    ship_package(records.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            lists = batch.column(1)
            off, h = lists.offsets.to_numpy(), lists.values.to_numpy(zero_copy_only=False)
            h, off = h[off[0] : off[-1]], off - off[0]
            rank = _sketch(sketch)[h & ((1 << SKETCH_BITS) - 1)]
            h = h[np.lexsort((h, rank, np.repeat(np.arange(len(off) - 1), np.diff(off))))]
            toks = pa.Array.from_buffers(pa.binary(), len(off) - 1, [None, pa.py_buffer((off * 8).astype(np.int32)), pa.py_buffer(h)])
            yield pa.RecordBatch.from_arrays([batch.column(0), toks], ["rid", "toks"])

    path = fresh_path(records.sparkSession, "ordered-tokens")
    hashed = records.where(F.size("tokens") > 0).select("rid", F.transform("tokens", lambda t: F.xxhash64(F.lit(seed), t)).alias("h"))
    written = hashed.mapInArrow(run, "rid bigint, toks binary").write.option("parquet.block.size", GROUP_BYTES)
    written.option("parquet.enable.dictionary", "false").parquet(path)
    return path


def blocks_of(folder: str, block_bytes: int) -> list[list[tuple[str, int]]]:
    """Row groups of the folder's files, put together up to a block's size."""
    fs, root = FileSystem.from_uri(folder)
    out, held = [], block_bytes
    for path in _files(fs, root):
        with fs.open_input_file(path) as source:
            meta = pq.ParquetFile(source).metadata
            for i in range(meta.num_row_groups):
                size = meta.row_group(i).total_byte_size
                if held + size > block_bytes:
                    out.append([])
                    held = 0
                out[-1].append((path, i))
                held += size
    return out


class Block:
    """Records by size and id, with their hashes."""

    def __init__(self, rid: np.ndarray, n: np.ndarray, off: np.ndarray, toks: np.ndarray):
        self.rid, self.n, self.off, self.toks = rid, n, off, toks

    def take(self, rows: np.ndarray) -> Block:
        n = self.n[rows]
        off = np.concatenate(([0], np.cumsum(n)))
        return Block(self.rid[rows], n, off, self.toks[_spans(self.off[rows], n)])


def _spans(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """The places of ranges, one after the other."""
    before = np.cumsum(length) - length
    return np.repeat(start - before, length) + np.arange(int(length.sum()))


def read_block(folder: str, groups: list[tuple[str, int]]) -> Block:
    """Row group by row group into place, so that the hashes are held once."""
    fs, _ = FileSystem.from_uri(folder)

    def read(columns: list[str]) -> Iterator[pa.RecordBatch]:
        for path in dict.fromkeys(p for p, _ in groups):
            with fs.open_input_file(path) as source:
                file = pq.ParquetFile(source)
                for i in (i for p, i in groups if p == path):
                    yield from file.read_row_group(i, columns).to_batches()

    def lists(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
        col = batch.column("toks")
        off = np.frombuffer(col.buffers()[1], np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
        return np.diff(off) // 8, np.frombuffer(col.buffers()[2], np.int64, int(off[-1] - off[0]) // 8, int(off[0]))

    none = [np.zeros(0, np.int64)]
    heads = [(b.column("rid").to_numpy(), lists(b)[0]) for b in read(["rid", "toks"]) if len(b)]
    rid, n = np.concatenate(none + [r for r, _ in heads]), np.concatenate(none + [m for _, m in heads])
    order = np.lexsort((rid, n))
    off = np.concatenate(([0], np.cumsum(n[order])))
    to = np.empty(len(n), np.int64)
    to[order] = off[:-1]
    toks, at = np.empty(off[-1], np.int64), 0
    for batch in read(["rid", "toks"]):
        if len(batch):
            m, h = lists(batch)
            toks[_spans(to[at : at + len(batch)], m)] = h
            at += len(batch)
    return Block(rid[order], n[order], off, toks)


def surplus(n: np.ndarray) -> np.ndarray:
    """Tokens that a prefix is longer than needed for one in common: as many have to be in common then."""
    return 2 + n // 32


def _prefixes(n: np.ndarray, c: float, other: float) -> np.ndarray:
    """Prefix lengths against partners of ``other`` tokens at least: of an overlap above c * (n + other), all but
    as many tokens as may follow the prefix lie in it."""
    return np.clip(n - np.floor(c * (n + other) + 1e-9).astype(np.int64) + surplus(n), 0, n)


def _bands(n: np.ndarray) -> list[tuple[int, int]]:
    """Ranges of rows whose sizes differ by a small factor."""
    out, at = [], 0
    while at < len(n):
        end = int(np.searchsorted(n, max(n[at] + 1, int(n[at] * BAND)), "left"))
        out.append((at, end))
        at = end
    return out


def _ids(toks: np.ndarray, bits: int) -> np.ndarray:
    """Buckets of hashes; two tokens in one only add pairs to verify."""
    return (toks >> SKETCH_BITS) & ((1 << bits) - 1)


class Index:
    """Postings of a band of records, by bucket, each with its place in the record."""

    def __init__(self, block: Block, lo: int, hi: int, length: np.ndarray):
        rows = np.repeat(np.arange(hi - lo), length)
        at = _spans(block.off[lo:hi], length)
        place = at - np.repeat(block.off[lo:hi], length)
        self.bits = min(24, max(8, int(len(at)).bit_length()))
        ids = _ids(block.toks[at], self.bits)
        order = np.sort((ids << 32) | np.arange(len(ids)))
        by = order & 0xFFFFFFFF
        self.ids, self.rows, self.place = order >> 32, rows[by], place[by]

    def within(self, length: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Where every bucket begins, and the rows, of postings within shorter prefixes."""
        kept = self.place < length[self.rows]
        begin = np.concatenate(([0], np.cumsum(np.bincount(self.ids[kept], minlength=1 << self.bits))))
        return begin, self.rows[kept]


def _steps(meetings: np.ndarray, width: int) -> Iterator[tuple[int, int]]:
    """Ranges of records with at most STEP meetings or cells, one record at least."""
    total, at = np.concatenate(([0], np.cumsum(meetings))), 0
    while at < len(meetings):
        end = max(at + 1, min(int(np.searchsorted(total, total[at] + STEP, "right")) - 1, at + max(1, STEP // width)))
        yield at, end
        at = end


def _often(keys: np.ndarray, cells: int, least: int) -> tuple[np.ndarray, np.ndarray]:
    """Keys that occur at least so many times, and how many times."""
    if len(keys) * 16 < cells:
        found, count = np.unique(keys, return_counts=True)
        kept = count >= least
        return found[kept], count[kept]
    count = np.bincount(keys, minlength=cells)
    found = np.flatnonzero(count >= least)
    return found, count[found]


def possible(small: Block, large: Block, tau: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Rows of ``small`` and ``large`` that may be similar, the first before the second by size and id."""
    c = tau / (1 + tau)
    parts = _bands(small.n)
    for ylo, yhi in _bands(large.n):
        ny = large.n[ylo:yhi]
        near = [(lo, hi) for lo, hi in parts if small.n[lo] <= ny[-1] and small.n[hi - 1] > tau * ny[0] - SLACK]
        if not near:
            continue
        index = Index(large, ylo, yhi, _prefixes(ny, c, max(small.n[near[0][0]], tau * ny[0])))
        for xlo, xhi in near:
            nx = small.n[xlo:xhi]
            ly, lx = _prefixes(ny, c, max(nx[0], tau * ny[0])), _prefixes(nx, c, ny[0])
            begin, rows = index.within(ly)
            ids = _ids(small.toks[_spans(small.off[xlo:xhi], lx)], index.bits)
            start = begin[ids]
            count = begin[ids + 1] - start
            ends = np.concatenate(([0], np.cumsum(lx)))
            met = np.add.reduceat(np.append(count, 0), np.minimum(ends[:-1], len(count))) * (lx > 0)
            restx, resty = nx - lx, ny - ly
            least = max(1, int(np.ceil(min(surplus(nx[:1])[0], c * (nx[0] + ny[0])) - SLACK)))
            for lo, hi in _steps(met, yhi - ylo):
                part = slice(ends[lo], ends[hi])
                owner = np.repeat(np.arange(hi - lo) * (yhi - ylo), lx[lo:hi])
                keys = rows[_spans(start[part], count[part])]
                keys += np.repeat(owner, count[part])
                found, times = _often(keys, (hi - lo) * (yhi - ylo), least)
                x, y = lo + found // (yhi - ylo), found % (yhi - ylo)
                both = nx[x] + ny[y]
                good = (times + np.maximum(restx[x], resty[y]) > c * both - SLACK) & (nx[x] > tau * ny[y] - SLACK)
                x, y = x[good] + xlo, y[good] + ylo
                first = (small.n[x] < large.n[y]) | ((small.n[x] == large.n[y]) & (small.rid[x] < large.rid[y]))
                if first.any():
                    yield x[first], y[first]


def _same(toks: np.ndarray) -> np.ndarray:
    """Numbers of hashes, the same for the same."""
    bits = max(1, int(len(toks) - 1).bit_length())
    low = (1 << bits) - 1
    order = np.sort((toks & ~low) | np.arange(len(toks))) & low
    by = toks[order]
    new = by[1:] != by[:-1]
    if (new & ((by[1:] ^ by[:-1]) >> bits == 0)).any():  # told apart by the bits that were left out
        return np.unique(toks, return_inverse=True)[1]
    out = np.empty(len(toks), np.int64)
    out[order] = np.concatenate(([0], np.cumsum(new)))
    return out


def overlaps(small: Block, large: Block, x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Tokens that the rows of each pair have in common, by whole hashes.

    63 rows of ``large`` at a time leave a bit at each of their tokens, where the rows of ``small`` look it up.
    """
    ux, ix = np.unique(x, return_inverse=True)
    uy, iy = np.unique(y, return_inverse=True)
    xs, ys = small.take(ux), large.take(uy)
    ids = _same(np.concatenate((xs.toks, ys.toks)))
    idx, idy = ids[: len(xs.toks)], ids[len(xs.toks) :]
    marks = np.zeros(int(ids.max()) + 1, np.int64)
    out = np.zeros(len(x), np.int64)
    by = np.argsort(iy, kind="stable")
    ends = np.searchsorted(iy[by], np.arange(len(uy) + 1))
    for lo in range(0, len(uy), 63):
        hi = min(lo + 63, len(uy))
        for k in range(lo, hi):
            marks[idy[ys.off[k] : ys.off[k + 1]]] |= 1 << (k - lo)
        pairs = by[ends[lo] : ends[hi]]
        for a, b in _steps(xs.n[ix[pairs]], 1):
            part = pairs[a:b]
            i, n = ix[part], xs.n[ix[part]]
            hit = marks[idx[_spans(xs.off[i], n)]] >> np.repeat(iy[part] - lo, n) & 1
            out[part] = np.add.reduceat(hit, np.cumsum(n) - n)
        marks[idy[ys.off[lo] : ys.off[hi]]] = 0
    return out


def similar(small: Block, large: Block, tau: float) -> Iterator[pa.RecordBatch]:
    def verified(held: list[tuple[np.ndarray, np.ndarray]]) -> pa.RecordBatch:
        x, y = (np.concatenate(v) for v in zip(*held, strict=True))
        both = overlaps(small, large, x, y)
        f = both / (small.n[x] + large.n[y] - both)
        x, y, f = x[f > tau], y[f > tau], f[f > tau]
        p, q = small.rid[x], large.rid[y]
        return pa.RecordBatch.from_arrays([pa.array(np.minimum(p, q)), pa.array(np.maximum(p, q)), pa.array(f)], ["a", "b", "f"])

    held, n = [], 0
    for x, y in possible(small, large, tau):
        # bounded by the hashes of the rows that take part, too
        for at in range(0, len(x), PENDING):
            part = x[at : at + PENDING], y[at : at + PENDING]
            held.append(part)
            n += int(small.n[np.unique(part[0])].sum()) + int(large.n[np.unique(part[1])].sum())
            if n >= TOKENS or sum(len(v) for v, _ in held) >= PENDING:
                yield verified(held)
                held, n = [], 0
    if held:
        yield verified(held)


def similar_pairs(records: DataFrame, tau: float, tasks: int = 12, block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """``a, b, f``: all pairs above ``tau``; few blocks are dealt over several tasks, so that there are ``tasks`` at least."""
    spark = records.sparkSession
    folder = write_ordered(records, *write_sketch(records))
    blocks = blocks_of(folder, block_bytes)
    n = len(blocks)
    parts = -(-tasks // max(1, n * n))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read = lru_cache(maxsize=1)(lambda k: read_block(folder, blocks[k]))
        for batch in batches:
            for task in batch.column(0).to_pylist():
                i, j, part = task // parts // n, task // parts % n, task % parts
                large = read(i)
                small = large if i == j else read_block(folder, blocks[j])
                yield from similar(small if parts == 1 else small.take(np.arange(part, len(small.n), parts)), large, tau)
                del small

    every = n * n * parts
    return spark.range(0, every, 1, max(1, min(every, MOST_TASKS))).mapInArrow(run, "a bigint, b bigint, f double")

"""Benchmark decontamination by the q-gram lemma and banded alignment.

A benchmark item of m characters occurs in a document if some region of the document is within
e = floor(``error_rate`` * m) edits of it. Such a region shares at least T = m + 1 - q (e + 1) of the
item's q-grams, and the shared ones lie on at most e + 1 neighbouring diagonals (position in the text
minus position in the item). Diagonals are cut into bins of e + 1; two neighbouring bins, that is
overlapping bands, hold every such set. Bands with fewer than T shared q-grams are ruled out without
loss; for each item q is the largest up to ``max_q`` with T >= 1. What is left is aligned within its
band, so an answer is never a guess.

Texts are compared as lower-case letters and digits with one blank for every run of other characters.

Items are held in blocks of at most ``block_chars`` characters, and one block is broadcast at a time;
the documents are not shuffled.

Defined cases: null and empty texts have no match; items without a letter or digit and null items
match nothing, nor do items of fewer than ``min_chars`` compared characters; repeated items each match; a
null ``item_id`` is reported as null; an empty table gives an empty result; further columns pass through,
and one named ``matches`` comes back as ``matches_in``.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from numpy.lib.stride_tricks import sliding_window_view
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from crowddedup.llm.arrow_text import text_slices
from crowddedup.llm.columns import by_position, with_added

MATCH = "array<struct<item_id:bigint,start:bigint,stop:bigint,distance:int>>"
_BASE = np.uint64(0x9E3779B97F4A7C15)


def normalised(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Code points of the compared form, and the place of each in the text."""
    low = text.lower()
    if len(low) != len(text):
        low = "".join(c.lower() if len(c.lower()) == 1 else c for c in text)
    codes = np.frombuffer(low.encode("utf-32-le", "surrogatepass"), np.uint32).copy()
    if not len(codes):
        return codes, np.empty(0, np.int64)
    word = _word_table()[np.minimum(codes, 0xFFFF)]
    if int(codes.max()) >= 0xFFFF:
        high = np.flatnonzero(codes >= 0xFFFF)
        word[high] = [chr(c).isalnum() for c in codes[high].tolist()]
    codes[~word] = 32
    keep = word.copy()
    keep[1:] |= word[:-1]  # the first blank of a run
    at = np.flatnonzero(keep)
    if len(at) and codes[at[-1]] == 32:
        at = at[:-1]
    return codes[at], at


@lru_cache(1)
def _word_table() -> np.ndarray:
    """Whether a code point below 2**16 is a letter or digit."""
    return np.array([chr(c).isalnum() for c in range(1 << 16)])


def packed_grams(symbols: np.ndarray, q: int) -> np.ndarray:
    """All q-grams (q <= 8) of an array of byte-sized symbols, packed into 64 bits by doubling."""
    n = len(symbols) - q + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    by_length = {1: symbols}
    for k, kind in ((1, np.uint16), (2, np.uint32), (4, np.uint64)):
        if 2 * k <= q:
            half = by_length[k]
            wide = half[:-k].astype(kind)
            wide <<= kind(8 * k)
            wide |= half[k:]
            by_length[2 * k] = wide
    out, at = None, 0
    for k in (8, 4, 2, 1):
        if q & k:
            part = by_length[k][at : at + n]
            out = part.astype(np.uint64) if out is None else (out << np.uint64(8 * k)) | part
            at += k
    return out


@dataclass
class GramIndex:
    """Where each q-gram stands in the items that use this q."""

    q: int
    grams: np.ndarray
    first: np.ndarray
    items: np.ndarray
    places: np.ndarray
    seen: np.ndarray

    _BITS = 20

    @classmethod
    def build(cls, q: int, items: dict[int, np.ndarray]) -> GramIndex:
        grams = {i: packed_grams(c, q) for i, c in items.items()}
        g = np.concatenate(list(grams.values()))
        item = np.concatenate([np.full(len(x), i) for i, x in grams.items()])
        place = np.concatenate([np.arange(len(x)) for x in grams.values()])
        order = np.argsort(g, kind="stable")
        known, first = np.unique(g[order], return_index=True)
        seen = np.zeros(1 << cls._BITS, bool)
        seen[cls._slot(known)] = True
        return cls(q, known, np.append(first, len(g)), item[order], place[order], seen)

    @classmethod
    def _slot(cls, grams: np.ndarray) -> np.ndarray:
        return ((grams * _BASE) >> np.uint64(64 - cls._BITS)).view(np.int64)

    def hits(self, symbols: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(item, diagonal) of every q-gram that text and item share."""
        g = packed_grams(symbols, self.q)
        at = np.flatnonzero(self.seen[self._slot(g)])
        here = g[at]
        k = np.searchsorted(self.grams, here)
        k[k == len(self.grams)] = 0
        same = self.grams[k] == here
        at, k = at[same], k[same]
        n = self.first[k + 1] - self.first[k]
        entry = np.repeat(self.first[k] - np.concatenate(([0], np.cumsum(n)[:-1])), n) + np.arange(n.sum())
        return self.items[entry], np.repeat(at, n) - self.places[entry]


def banded_distance(item: np.ndarray, text: np.ndarray, low: int, high: int) -> tuple[int, int]:
    """Least edits that turn ``item`` into a piece of ``text`` on diagonals low..high, and where it stops."""
    m, n = len(item), len(text)
    diag = np.arange(low, high + 1)
    far = m + n + 1
    cost = np.where((diag >= 0) & (diag <= n), 0, far)
    padded = np.concatenate([text, np.zeros(1, text.dtype)])
    for i in range(m):
        j = diag + i
        inside = (j >= 0) & (j < n)
        change = cost + (padded[np.where(inside, j, n)] != item[i])
        change[~inside] = far
        drop = np.append(cost[1:], far) + 1
        best = np.minimum(change, drop)
        best = np.minimum.accumulate(best - diag) + diag
        best[(j + 1 < 0) | (j + 1 > n)] = far
        cost = best
    k = int(np.argmin(cost))
    return int(cost[k]), int(diag[k] + m)


class Matcher:
    """One block of items, ready to be matched against texts.

    For the filter, the items' characters become byte-sized symbols; characters that no item has become
    0, and past 255 kinds several share a symbol, which can only let more bands through.
    """

    def __init__(self, items: list[tuple[int | None, np.ndarray]], error_rate: float, max_q: int):
        self.ids = [i for i, _ in items]
        self.codes = [c for _, c in items]
        self.budget = np.array([int(error_rate * len(c)) for c in self.codes])
        self.longest = max(len(c) for c in self.codes)
        kinds = np.unique(np.concatenate(self.codes))
        self.symbol = np.zeros(0x110000, np.uint8)
        self.symbol[kinds] = np.arange(len(kinds)) % 255 + 1
        by_q: dict[int, dict[int, np.ndarray]] = {}
        q_of = [min(max_q, 8, len(c) // (e + 1)) for c, e in zip(self.codes, self.budget.tolist(), strict=True)]
        self.least = np.array([len(c) + 1 - q * (e + 1) for c, q, e in zip(self.codes, q_of, self.budget.tolist(), strict=True)])
        for i, q in enumerate(q_of):
            by_q.setdefault(q, {})[i] = self.symbol[self.codes[i]]
        self.indexes = [GramIndex.build(q, block) for q, block in sorted(by_q.items())]

    def bands(self, symbols: np.ndarray) -> Iterator[tuple[int, int, int]]:
        """(item, lowest diagonal, highest diagonal) of the runs of bands that hold enough q-grams."""
        for index in self.indexes:
            item, diag = index.hits(symbols)
            if not len(item):
                continue
            width = self.budget[item] + 1
            shift = 1 << 40
            key, count = np.unique(item * (4 * shift) + (diag // width + shift), return_counts=True)
            both = count.copy()
            near = np.flatnonzero(key[1:] == key[:-1] + 1)
            both[near] += count[near + 1]
            who = key // (4 * shift)
            good = np.flatnonzero(both >= self.least[who])
            k = 0
            while k < len(good):
                stop = k
                while stop + 1 < len(good) and key[good[stop + 1]] <= key[good[stop]] + 1:
                    stop += 1
                i = int(who[good[k]])
                w = int(self.budget[i]) + 1
                first, last = (int(key[good[x]] % (4 * shift)) - shift for x in (k, stop))
                yield i, first * w, (last + 2) * w - 1
                k = stop + 1

    def match_all(self, texts: list[str | None]) -> list[list[dict]]:
        """Matches of each text; the texts of a slice are filtered as one array, with gaps between."""
        forms = [normalised(t or "") for t in texts]
        gap = np.zeros(8, np.uint8)
        sizes = np.array([len(c) for c, _ in forms])
        begin = np.concatenate(([0], np.cumsum(sizes + len(gap))[:-1]))
        joined = np.concatenate([x for c, _ in forms for x in (self.symbol[c], gap)])
        found: list[list[dict]] = [[] for _ in texts]
        for i, low, high in self.bands(joined):
            e = int(self.budget[i])
            first = max(0, int(np.searchsorted(begin, low - e, side="right")) - 1)
            last = int(np.searchsorted(begin, high + e + len(self.codes[i]), side="left"))
            for d in range(first, last):
                if hit := self._align(i, *forms[d], low - int(begin[d]), high - int(begin[d])):
                    found[d].append(hit)
        for f in found:
            f.sort(key=lambda m: (m["start"], m["stop"], m["item_id"] is not None, m["item_id"] or 0))
        return found

    def _align(self, i: int, codes: np.ndarray, places: np.ndarray, low: int, high: int) -> dict | None:
        item, e = self.codes[i], int(self.budget[i])
        start, stop = max(0, low - e), min(len(codes), high + len(item) + e)
        if stop - start < len(item) - e:
            return None
        region = codes[start:stop]
        # an occurrence without edits is one diagonal that agrees everywhere
        straight = np.flatnonzero((sliding_window_view(region, len(item)) == item).all(axis=1)) if len(region) >= len(item) else ()
        if len(straight):
            distance, at = 0, int(straight[0])
            end = at + len(item)
        else:
            distance, end = banded_distance(item, region, low - e - start, high + e - start)
            if distance > e:
                return None
            _, length = banded_distance(item[::-1], region[:end][::-1], -e, e)
            at = end - length
        return {"item_id": self.ids[i], "start": int(places[start + at]), "stop": int(places[start + end - 1]) + 1, "distance": distance}


#: Least length, in compared characters, of an item that the queries look for: a few letters stand in any text.
ITEM_CHARS = 16


def _blocks(benchmark: DataFrame, block_chars: int, min_chars: int) -> Iterator[list[tuple[int | None, np.ndarray]]]:
    block, held = [], 0
    for row in benchmark.select("item_id", "text").toLocalIterator():
        codes, _ = normalised(row["text"] or "")
        if len(codes) >= max(1, min_chars):
            if block and held + len(codes) > block_chars:
                yield block
                block, held = [], 0
            block.append((row["item_id"], codes))
            held += len(codes)
    yield block


def find_matches(documents: DataFrame, benchmark: DataFrame, error_rate: float = 0.1, max_q: int = 8, block_chars: int = 2_000_000, min_chars: int = 1) -> DataFrame:
    """The documents with ``matches``: item, span of the text and edits of every occurrence."""
    inner, at = by_position(documents)
    spark, names, text = documents.sparkSession, inner.columns, at["text"]
    out = inner.withColumn("matches", F.array().cast(MATCH))
    schema = T.StructType([*inner.schema.fields, T.StructField("matches", out.schema["matches"].dataType)])
    for block in _blocks(benchmark, block_chars, min_chars):
        if not block:
            continue
        shared = spark.sparkContext.broadcast((block, error_rate, max_q))

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            matcher = Matcher(*shared.value)
            for batch in batches:
                for part in text_slices(batch, text):
                    before = part.column("matches").to_pylist()
                    got = [b + m for b, m in zip(before, matcher.match_all(part.column(text).to_pylist()), strict=True)]
                    yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(got, _MATCH_ARROW)], names=[*names, "matches"])

        out = out.mapInArrow(run, schema)
    return with_added(out, documents.columns, {"matches": F.col("matches")})


_MATCH_ARROW = pa.list_(pa.struct([("item_id", pa.int64()), ("start", pa.int64()), ("stop", pa.int64()), ("distance", pa.int32())]))


def digest(matched: DataFrame) -> DataFrame:
    return matched.select(
        "doc_id",
        (F.size("matches") > 0).alias("contaminated"),
        F.size("matches").cast("bigint").alias("n_matches"),
        F.array_sort(F.array_distinct(F.transform("matches", lambda m: m["item_id"]))).alias("item_ids"),
        F.array_min(F.transform("matches", lambda m: m["distance"])).alias("least_distance"),
    )

"""Near duplicates by ProbMinHash signatures, banding and exact verification.

A document is the multiset of its five-word shingles; its weights are the shingles' counts. The
probability Jaccard similarity of x and y is the sum over shared shingles d of
1 / sum over e of max(x_e / x_d, y_e / y_d); for sets it is the Jaccard similarity.

Signature: every shingle is a Poisson process with its weight as rate, seeded by the shingle's hash
alone. Each arrival falls on a random register; a register keeps the shingle of its earliest arrival.
Arrivals are drawn in rounds, and a shingle stops as soon as its next arrival is later than the latest
register of its document. Two documents agree in a register with the probability given by the measure.
Registers are grouped in ``bands`` of ``rows``; documents that agree in a whole band are candidates.

Links: texts with one shingle multiset are one class from the start, held by their smallest ``doc_id``.
The member of a bucket with most companions over all its buckets lies near the middle of its group and
leads the bucket; a document's anchor is the heaviest lead that it meets. Every document is verified
against its anchor and the components of these links are contracted. Pairs of a bucket that are still in
different components come next. As 1 - similarity is a metric, a pair whose distances to a common anchor
differ by more than 1 - ``similarity`` is no link, and as a second sieve four bits of every register are
compared, which a link fails with probability below 1e-5. What is left, each pair once, is verified
exactly. So n like documents cost n verifications, and no cap is set on the size of a bucket.

Defined cases: null and empty texts have no shingle and are one class; texts of one to four words have
one shingle, all their words; repeated rows of one ``doc_id`` are one document; rows with a null
``doc_id`` take no part and are not returned; an empty table gives an empty result; further columns are
ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowddedup.llm.arrow_text import GOLDEN, mix64, small_batches, text_slices, word_hashes
from crowddedup.operators.graph import components
from crowddedup.plans.scratch import materialise


@dataclass(frozen=True)
class NearDuplicates:
    """Parameters: shingle length in words, least similarity, bands, registers a band and further ones."""

    words: int = 5
    similarity: float = 0.8
    bands: int = 40
    rows: int = 7
    more: int = 168  # registers outside the bands, for the sieve

    @property
    def registers(self) -> int:
        return self.bands * self.rows + self.more

    @property
    def words_of_nibbles(self) -> int:
        return -(-self.registers // 16)

    @property
    def most_different(self) -> int:
        """Registers whose four bits may differ: 4.5 standard deviations above the mean at the bound."""
        p = (1 - self.similarity) * 15 / 16
        return int(self.registers * p + 4.5 * (self.registers * p * (1 - p)) ** 0.5) + 1


def shingle_counts(texts: list[str], words: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, shingle hash, count) of the distinct shingles of every text, sorted by row and hash."""
    hashes, row = word_hashes(texts)
    per_row = np.bincount(row, minlength=len(texts)) if len(row) else np.zeros(len(texts), np.int64)
    ends = np.cumsum(per_row)
    n = len(hashes)
    order = np.arange(n)
    last = ends[row] if n else order
    # a window that would leave its text is kept only for the first word of a short text
    stop = np.minimum(order + words, last)
    full = order + words <= last
    short = (~full) & (order == last - per_row[row]) if n else full
    mixed = np.zeros(n, np.uint64)
    padded = np.concatenate([hashes, np.zeros(words, np.uint64)])
    for k in range(words):
        inside = order + k < stop
        mixed = mixed * GOLDEN + np.where(inside, padded[k : k + n] + np.uint64(1), np.uint64(0))
    use = full | short
    row, mixed = row[use], mix64(mixed[use])
    by = np.lexsort((mixed, row))
    row, mixed = row[by], mixed[by]
    first = np.flatnonzero(np.concatenate(([True], (row[1:] != row[:-1]) | (mixed[1:] != mixed[:-1])))) if len(row) else np.empty(0, np.int64)
    return row[first], mixed[first], np.diff(np.append(first, len(row)))


def prob_minhash(row: np.ndarray, element: np.ndarray, weight: np.ndarray, n_rows: int, registers: int) -> np.ndarray:
    """Register values (n_rows x registers) of weighted sets; a row without elements has zeros."""
    earliest = np.full(n_rows * registers, np.inf)
    value = np.zeros(n_rows * registers, np.uint64)
    latest = np.full(n_rows, np.inf)
    active = np.arange(len(row))
    now = np.zeros(len(row))
    rounds = 0
    while len(active):
        rounds += 1
        bits = mix64(element[active] + np.uint64(rounds * int(GOLDEN) & 2**64 - 1))
        gap = -np.log(((bits >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53) / weight[active]
        now[active] += gap
        live = now[active] < latest[row[active]]
        active, bits = active[live], bits[live]
        slot = row[active] * registers + (mix64(bits) % np.uint64(registers)).astype(np.int64)
        arrival = now[active]
        np.minimum.at(earliest, slot, arrival)
        won = earliest[slot] == arrival
        value[slot[won]] = element[active[won]]
        # the latest register falls only once every register of the row is filled
        touched = np.unique(row[active])
        if len(touched):
            latest[touched] = earliest.reshape(n_rows, registers)[touched].max(axis=1)
            active = active[now[active] < latest[row[active]]]
    return value.reshape(n_rows, registers)


def probability_jaccard(a: np.ndarray, x: np.ndarray, b: np.ndarray, y: np.ndarray) -> float:
    """Exact similarity of two weighted sets given as sorted hashes and counts."""
    if not len(a) or not len(b):
        return float(len(a) == len(b))
    common, i, j = np.intersect1d(a, b, assume_unique=True, return_indices=True)
    if not len(common):
        return 0.0
    x, y = x.astype(np.float64), y.astype(np.float64)
    xs, ys = x[i], y[j]
    # elements outside the intersection always count on their own side
    base_x, base_y = x.sum() - xs.sum(), y.sum() - ys.sum()
    # max(x_e / x_d, y_e / y_d) is x_e / x_d where x_e / y_e >= x_d / y_d: sort by the ratio and use prefix sums
    ratio = xs / ys
    by = np.argsort(ratio, kind="stable")
    r = ratio[by]
    px, py = np.concatenate(([0.0], np.cumsum(xs[by]))), np.concatenate(([0.0], np.cumsum(ys[by])))
    cut = np.searchsorted(r, r, side="left")
    denominator = (base_x + px[-1] - px[cut]) / xs[by] + (base_y + py[cut]) / ys[by]
    return float((1 / denominator).sum())


def _digests(row: np.ndarray, element: np.ndarray, weight: np.ndarray, n_rows: int) -> tuple[np.ndarray, np.ndarray]:
    """A 128-bit digest of each row's multiset: two sums of mixed (element, weight)."""
    w = weight.astype(np.uint64)
    sums = []
    for seed in (np.uint64(0x51ED270B), np.uint64(0xB5297A4D)):
        term = mix64(element ^ mix64(w * GOLDEN + seed))
        total = np.zeros(n_rows, np.uint64)
        np.add.at(total, row, term)
        sums.append(total.view(np.int64))
    return sums[0], sums[1]


_SIGNED = "doc_id bigint, d1 bigint, d2 bigint, bands array<bigint>, nibbles array<bigint>"


def signatures(documents: DataFrame, how: NearDuplicates) -> DataFrame:
    """``doc_id``, the multiset's digest, one hash a band and four bits a register; no text and no shingles."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, max_bytes=1 << 20):
                n = part.num_rows
                row, element, weight = shingle_counts([t or "" for t in part.column("text").to_pylist()], how.words)
                value = prob_minhash(row, element, weight.astype(np.float64), n, how.registers)
                band = np.zeros((n, how.bands), np.uint64)
                for r in range(how.rows):
                    band = mix64(band * GOLDEN + value[:, r * how.bands : (r + 1) * how.bands])
                wide = np.zeros((n, how.words_of_nibbles * 16), np.uint8)
                wide[:, : how.registers] = (mix64(value) & np.uint64(15)).astype(np.uint8)
                packed = (wide[:, ::2] << np.uint8(4) | wide[:, 1::2]).view(np.int64)
                d1, d2 = _digests(row, element, weight, n)
                yield pa.RecordBatch.from_arrays(
                    [part.column("doc_id"), pa.array(d1), pa.array(d2), _lists(band.view(np.int64)), _lists(packed)], names=["doc_id", "d1", "d2", "bands", "nibbles"]
                )

    return documents.where("doc_id IS NOT NULL").select("doc_id", "text").mapInArrow(run, _SIGNED)


def _lists(rows: np.ndarray) -> pa.Array:
    n, k = rows.shape
    return pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * k), pa.array(np.ascontiguousarray(rows).ravel()))


def _shingled(documents: DataFrame, how: NearDuplicates) -> DataFrame:
    """``rid, shingles, counts`` as raw little-endian arrays."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in text_slices(batch, max_bytes=1 << 20):
                row, element, weight = shingle_counts([t or "" for t in part.column("text").to_pylist()], how.words)
                cut = np.searchsorted(row, np.arange(part.num_rows + 1))
                small = weight.astype(np.uint32)
                pieces = list(zip(cut[:-1], cut[1:], strict=True))
                yield pa.RecordBatch.from_pydict(
                    {
                        "rid": part.column("rid"),
                        "shingles": pa.array([element[a:b].tobytes() for a, b in pieces], pa.binary()),
                        "counts": pa.array([b"" if (small[a:b] == 1).all() else small[a:b].tobytes() for a, b in pieces], pa.binary()),
                    }
                )

    return documents.mapInArrow(run, "rid bigint, shingles binary, counts binary")


def _weighted(shingles: bytes, counts: bytes) -> tuple[np.ndarray, np.ndarray]:
    s = np.frombuffer(shingles, np.uint64)
    return s, np.frombuffer(counts, np.uint32) if counts else np.ones(len(s), np.uint32)


def verify(pairs: DataFrame, shingled: DataFrame) -> DataFrame:
    """``a, b, similarity``: the exact similarity of every pair."""
    side = lambda c: shingled.select(F.col("rid").alias(c), F.struct("shingles", "counts").alias(f"s{c}"))
    both = pairs.join(side("a"), "a").join(side("b"), "b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = batch.column("a").to_pylist(), batch.column("b").to_pylist()
            sa, sb = batch.column("sa"), batch.column("sb")
            exact = []
            for i in range(batch.num_rows):
                p, q = sa[i].as_py(), sb[i].as_py()
                exact.append(probability_jaccard(*_weighted(p["shingles"], p["counts"]), *_weighted(q["shingles"], q["counts"])))
            yield pa.RecordBatch.from_pydict({"a": a, "b": b, "similarity": exact}, schema=_LINKS)

    return both.select("a", "b", "sa", "sb").mapInArrow(run, "a bigint, b bigint, similarity double")


_LINKS = pa.schema([("a", pa.int64()), ("b", pa.int64()), ("similarity", pa.float64())])


def _different(how: NearDuplicates) -> F.Column:
    """How many of two signatures' registers differ in their four bits."""
    total = F.lit(0)
    for i in range(how.words_of_nibbles):
        x = F.col("x.nibbles")[i].bitwiseXOR(F.col("y.nibbles")[i])
        x = x.bitwiseOR(F.shiftrightunsigned(x, 2))
        x = x.bitwiseOR(F.shiftrightunsigned(x, 1)).bitwiseAND(F.lit(0x1111111111111111))
        total = total + F.bit_count(x)
    return total


def near_duplicate_classes(documents: DataFrame, how: NearDuplicates = NearDuplicates()) -> DataFrame:
    """``doc_id, class_id`` of every document; ``class_id`` is the smallest ``doc_id`` of its class."""
    with small_batches(documents.sparkSession):
        signed = materialise(signatures(documents, how), "signatures")
        held = materialise(signed.groupBy("d1", "d2").agg(F.min("doc_id").alias("rid"), F.first("bands").alias("bands"), F.first("nibbles").alias("nibbles")), "representatives")
        entry = held.select("rid", F.posexplode("bands").alias("band", "bucket"))
        full = entry.groupBy("band", "bucket").agg(F.count("*").alias("members")).where("members > 1")
        # one row for each member of a shared bucket
        shared = materialise(entry.join(full, ["band", "bucket"]), "members")
        # the member that shares most with others is the nearest to a group's middle
        mass = shared.groupBy("rid").agg(F.sum("members").alias("mass"))
        weighed = shared.join(mass, "rid").select("band", "bucket", F.struct("mass", (-F.col("rid")).alias("down")).alias("w"))
        lead = weighed.groupBy("band", "bucket").agg(F.max("w").alias("lead"))
        # the heaviest lead of all its buckets is a member's anchor
        anchor = shared.join(lead, ["band", "bucket"]).groupBy("rid").agg((-F.max("lead")["down"]).alias("anchor"))
        anchor = materialise(anchor, "anchors")
        pairs = anchor.where("rid <> anchor").select(F.col("anchor").alias("a"), F.col("rid").alias("b"))
        texts = documents.where("doc_id IS NOT NULL").select(F.col("doc_id").alias("rid"), "text")
        texts = texts.dropDuplicates(["rid"]) if _repeats(signed) else texts
        shingled = materialise(_shingled(texts.join(mass.select("rid").hint("merge"), "rid", "left_semi"), how), "shingles")
        told = materialise(verify(pairs, shingled), "similarities")
        near = F.col("similarity") >= how.similarity - 1e-12
        links = told.where(near).select("a", "b")
        label = materialise(components(links, one_task_edges=0), "labels")
        named = shared.join(label, "rid", "left").withColumn("cid", F.coalesce("cid", "rid"))
        mixed = named.groupBy("band", "bucket").agg(F.min("cid").alias("low"), F.max("cid").alias("high")).where("low < high").select("band", "bucket")
        away = told.select(F.col("b").alias("rid"), (1 - F.col("similarity")).alias("away"))
        away = anchor.join(away, "rid", "left").fillna(0.0, ["away"])
        rest = named.join(mixed, ["band", "bucket"]).join(away, "rid").join(held.select("rid", "bands", "nibbles"), "rid")
        rest = materialise(rest, "open-members")
        x, y = rest.alias("x"), rest.alias("y")
        same = (F.col("x.band") == F.col("y.band")) & (F.col("x.bucket") == F.col("y.bucket")) & (F.col("x.rid") < F.col("y.rid")) & (F.col("x.cid") != F.col("y.cid"))
        fresh = (F.col("x.anchor") != F.col("y.rid")) & (F.col("y.anchor") != F.col("x.rid"))
        reach = (F.col("x.anchor") != F.col("y.anchor")) | (F.abs(F.col("x.away") - F.col("y.away")) <= 1 - how.similarity + 1e-9)
        earlier = F.exists(F.arrays_zip(F.slice("x.bands", F.lit(1), F.col("x.band")).alias("p"), F.slice("y.bands", F.lit(1), F.col("y.band")).alias("q")), lambda z: z["p"] == z["q"])
        cross = x.join(y, same & fresh & reach & (_different(how) <= how.most_different) & ~earlier).select(F.col("x.rid").alias("a"), F.col("y.rid").alias("b"))
        more = verify(cross, shingled).where(near).select("a", "b")
        label = components(links.unionByName(materialise(more, "links")), one_task_edges=0)
    cls = held.select("rid", "d1", "d2").join(label, "rid", "left").select("d1", "d2", F.coalesce("cid", "rid").alias("class_id"))
    return signed.select("doc_id", "d1", "d2").join(cls, ["d1", "d2"]).select("doc_id", "class_id")


def _repeats(signed: DataFrame) -> bool:
    """Whether a ``doc_id`` stands in more than one row."""
    return not signed.groupBy("doc_id").count().where("count > 1").isEmpty()

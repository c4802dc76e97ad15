"""Hidden Markov language model: Baum-Welch over partitions, scaled forward scores.

Tokens are a text's runs of characters other than ASCII white space, A-Z in lower case, then one end;
they are told apart by a 64-bit hash. Counts of all training tokens are exact and stay distributed.

Every training token has emission probabilities of its own in every state. The ``head`` most frequent ones
are broadcast with the model and re-estimated in every pass; all others, the tail, make up one symbol in
those passes. A last pass gathers the expected counts of every tail token in every state, a distributed
table (token, state) that is added up by shuffle and grows with the vocabulary. With E its counts, c a tail
token's training count and q(t) = (c + 0.1) / (C_tail + 0.1 (V_tail + 1)) over the tail and one further
place for all unseen tokens,

    P(t | state) = B[state, tail] * (E[t, state] + k q(t)) / (E_tail[state] + k),  k = ``backing`` * E_tail[state]

so each state's emissions sum to one. Scores are the exact likelihoods of whole texts under this model, by
a scaled forward recursion; the rows of the table that a text needs are joined back by shuffle, but for the
``lookup`` most frequent tokens, which are broadcast.

Training starts from whole texts of a bounded sample (``start_documents`` texts, by the smallest hashes of
id and text) and then makes ``passes`` passes of Baum-Welch over all training texts: each partition returns
its expected counts, which are summed. In these passes texts are cut into segments of ``segment`` tokens; a
segment that does not begin its text starts from the mean state shares, and start probabilities are learnt
from text beginnings only. Scoring uses whole texts.

Defined cases: null text is empty, a text of one end token; repeated rows are texts of their own, told
apart by a row number in the written table; a null ``doc_id`` is a training row; an empty table gives an
empty result; further columns are ignored; with no training text every token counts as unseen.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowddedup.llm.arrow_text import GOLDEN, small_batches, text_slices, token_hashes
from crowddedup.llm.sampling import frequent, smallest_hashes
from crowddedup.plans.scratch import materialise

#: Contains a blank, so that no word of a text equals it.
END = b" end"
END_HASH = GOLDEN
ADD = 0.1
FOLDS = 10


@dataclass(frozen=True)
class HmmSettings:
    states: int = 8
    head: int = 20_000
    lookup: int = 200_000
    passes: int = 2
    start_documents: int = 1_000
    start_passes: int = 15
    segment: int = 64
    backing: float = 1.0
    seed: int = 1


def tokens(text: str | None) -> list[bytes]:
    words = (text or "").encode().lower().split()
    words.append(END)
    return words


def hashed_tokens(texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the tokens of all texts (int64), and where each text ends."""
    h, row = token_hashes([t or "" for t in texts])
    ends = np.cumsum(np.bincount(row, minlength=len(texts)) + 1)
    out = np.full(len(h) + len(texts), END_HASH, np.uint64)
    out[np.arange(len(h)) + row] = h
    return out.view(np.int64), ends


def held_out(doc_id) -> F.Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == 0, F.lit(False))


class _Sums:
    """Sums by key of a task, handed out whenever ``most`` keys are held."""

    def __init__(self, most: int = 1_000_000):
        self.most, self.keys, self.values, self.held = most, [], [], 0

    def add(self, keys: np.ndarray, values: np.ndarray) -> bool:
        """Add rows of values; true if the sums should be taken."""
        self.keys.append(keys)
        self.values.append(values)
        self.held += len(keys)
        if self.held <= 2 * self.most:
            return False
        self._merge()
        return self.held > self.most

    def _merge(self) -> None:
        keys, at = np.unique(np.concatenate(self.keys), return_inverse=True)
        values = np.concatenate(self.values)
        order = np.argsort(at, kind="stable")
        first = np.searchsorted(at[order], np.arange(len(keys)))
        self.keys, self.values, self.held = [keys], [np.add.reduceat(values[order], first, axis=0)], len(keys)

    def take(self) -> tuple[np.ndarray, np.ndarray] | None:
        if not self.held:
            return None
        self._merge()
        got = self.keys[0], self.values[0]
        self.keys, self.values, self.held = [], [], 0
        return got


_OUT_ROWS = 100_000


def _rows_out(columns: list[np.ndarray], names: list[str]) -> Iterator[pa.RecordBatch]:
    for i in range(0, len(columns[0]), _OUT_ROWS):
        yield pa.RecordBatch.from_arrays([pa.array(c[i : i + _OUT_ROWS]) for c in columns], names=names)


def token_counts(documents: DataFrame) -> DataFrame:
    """``token, n`` (the token's hash) over all rows of ``text``; each task adds up before the shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = _Sums()
        for batch in batches:
            for part in text_slices(batch):
                h, _ = hashed_tokens(part.column("text").to_pylist())
                if sums.add(*np.unique(h, return_counts=True)):
                    yield from _rows_out(list(sums.take()), ["token", "n"])
        if (last := sums.take()) is not None:
            yield from _rows_out(list(last), ["token", "n"])

    return documents.select("text").mapInArrow(run, "token bigint, n bigint").groupBy("token").agg(F.sum("n").alias("n"))


@dataclass(frozen=True)
class Vocabulary:
    """Exact totals, and the most frequent tokens (a bounded number) by falling count."""

    total: int
    distinct: int
    tokens: np.ndarray  # hashes
    counts: np.ndarray
    n_head: int

    @property
    def n_lookup(self) -> int:
        return len(self.tokens)

    @property
    def base_log(self) -> float:
        return float(np.log10(self.total + ADD * (self.distinct + 1)))

    @property
    def tail_total(self) -> int:
        return self.total - int(self.counts[: self.n_head].sum())

    @property
    def tail_places(self) -> float:
        """C_tail + 0.1 (V_tail + 1)."""
        return self.tail_total + ADD * (self.distinct - self.n_head + 1)

    @property
    def scale(self) -> int:
        """Steps per expected count in the packed table, so that no tail token's sum leaves 32 bits."""
        largest = int(self.counts[self.n_head]) if self.n_head < len(self.counts) else 1
        return max(1, min(256, 1 << max(0, 31 - largest.bit_length())))


def build_vocabulary(counts: DataFrame, how: HmmSettings) -> Vocabulary:
    total, distinct = counts.agg(F.coalesce(F.sum("n"), F.lit(0)), F.count("*")).first()
    top = frequent(counts, how.lookup).toPandas().sort_values(["n", "token"], ascending=[False, True])  # lookup rows at most
    return Vocabulary(total, distinct, top["token"].to_numpy(np.int64), top["n"].to_numpy(np.int64), min(how.head, len(top)))


_ENCODED = "row bigint, doc_id bigint, held_out boolean, pick bigint, symbols binary, rare array<bigint>"


def encode(documents: DataFrame, words: Vocabulary) -> DataFrame:
    """Each text as 32-bit places in the vocabulary, ``n_lookup`` for all others, and the others' hashes in order."""
    shared = documents.sparkSession.sparkContext.broadcast(words)
    kept = ["row", "doc_id", "held_out", "pick"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        v = shared.value
        order = np.argsort(v.tokens)
        known = v.tokens[order]
        for batch in batches:
            for part in text_slices(batch):
                h, ends = hashed_tokens(part.column("text").to_pylist())
                symbols = np.full(len(h), v.n_lookup, np.int32)
                if len(known):
                    k = np.searchsorted(known, h)
                    k[k == len(known)] = 0
                    same = known[k] == h
                    symbols[same] = order[k[same]]
                rare = symbols == v.n_lookup
                upto = np.concatenate(([0], ends)).astype(np.int32)
                upto_rare = np.concatenate(([0], np.cumsum(rare)))[upto].astype(np.int32)
                yield pa.RecordBatch.from_arrays(
                    [
                        *(part.column(c) for c in kept),
                        pa.Array.from_buffers(pa.binary(), part.num_rows, [None, pa.py_buffer((4 * upto).astype(np.int32)), pa.py_buffer(symbols)]),
                        pa.ListArray.from_arrays(pa.array(upto_rare), pa.array(h[rare])),
                    ],
                    names=[*kept, "symbols", "rare"],
                )

    return documents.select(*kept, "text").mapInArrow(run, _ENCODED)


@dataclass
class Model:
    start: np.ndarray
    move: np.ndarray
    emit: np.ndarray  # symbols x states
    mid: np.ndarray | None = None  # state shares, for segments that do not begin a text


def _normal(counts: np.ndarray, axis: int, add: float) -> np.ndarray:
    c = counts + add
    return c / c.sum(axis=axis, keepdims=True)


def initial(size: int, how: HmmSettings, totals: np.ndarray) -> Model:
    rng = np.random.default_rng(how.seed)
    s = how.states
    move = np.full((s, s), 0.1 / max(s - 1, 1)) + np.eye(s) * (0.9 if s > 1 else 1.0)
    emit = (totals[:, None] + 0.1) * rng.gamma(2.0, 0.5, (size, s))
    return Model(np.full(s, 1 / s), move / move.sum(1, keepdims=True), emit / emit.sum(0))


def _posteriors(model: Model, segments: np.ndarray, lengths: np.ndarray, first: np.ndarray | None) -> tuple[list[np.ndarray], np.ndarray, np.ndarray]:
    """State shares at each place (of the segments that reach it), last place first; move counts; scales."""
    n, width = segments.shape
    s = len(model.start)
    live = [int(np.searchsorted(-lengths, -t, side="left")) for t in range(width)]  # rows with length > t
    emit = model.emit
    alpha = np.empty((width, n, s), np.float32)
    scale = np.ones((width, n), np.float32)
    begin = model.start if first is None or model.mid is None else np.where(first[:, None], model.start, model.mid)
    for t in range(width):
        k = live[t]
        if not k:
            break
        b = emit[segments[:k, t]]
        a = (begin if begin.ndim == 1 else begin[:k]) * b if t == 0 else (alpha[t - 1, :k] @ model.move) * b
        c = a.sum(1)
        alpha[t, :k] = a / c[:, None]
        scale[t, :k] = c
    move = np.zeros((s, s))
    gammas = []
    beta = np.ones((n, s), np.float32)
    for t in range(width - 1, -1, -1):
        k = live[t]
        after = live[t + 1] if t + 1 < width else 0
        if after:
            right = emit[segments[:after, t + 1]] * beta[:after] / scale[t + 1, :after, None]
            move += alpha[t, :after].T.astype(np.float64) @ right
            beta[:after] = right @ model.move.T
        beta[after:k] = 1
        gammas.append(alpha[t, :k] * beta[:k])
    return gammas, move * model.move, scale


def expected_counts(model: Model, segments: np.ndarray, lengths: np.ndarray, first: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, float]:
    """Expected start, move and emission counts of segments (rows, sorted by falling length).

    ``first`` marks the segments that begin a text; without it all do.
    """
    gammas, move, scale = _posteriors(model, segments, lengths, first)
    width = segments.shape[1]
    gamma = np.concatenate(gammas)
    symbol = np.concatenate([segments[: len(g), width - 1 - i] for i, g in enumerate(gammas)])
    opening = gammas[-1] if first is None else gammas[-1][first[: len(gammas[-1])]]
    seen = np.stack([np.bincount(symbol, gamma[:, j], len(model.emit)) for j in range(len(model.start))], axis=1)
    return opening.sum(0).astype(np.float64), move, seen, float(np.log10(scale).sum())


def _cut(texts: list[np.ndarray], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Segments of all texts as rows by falling length, their lengths, and which begin a text."""
    parts = [(t[i : i + length], i == 0) for t in texts for i in range(0, len(t), length)]
    parts.sort(key=lambda p: -len(p[0]))
    sizes = np.array([len(p) for p, _ in parts])
    out = np.zeros((len(parts), int(sizes[0]) if len(parts) else 0), texts[0].dtype if texts else np.int32)
    for i, (p, _) in enumerate(parts):
        out[i, : len(p)] = p
    return out, sizes, np.array([f for _, f in parts], bool)


def _segments(texts: list[np.ndarray], length: int) -> tuple[np.ndarray, np.ndarray]:
    return _cut(texts, length)[:2]


def _updated(start: np.ndarray, move: np.ndarray, seen: np.ndarray) -> Model:
    """The M step; the additions keep every symbol possible in every state."""
    share = seen.sum(1, keepdims=True) / max(seen.sum(), 1e-9)
    emit = seen + 5.0 * share + 1e-4
    return Model(_normal(start, 0, 1e-3), _normal(move, 1, 1e-3), (emit / emit.sum(0)).astype(np.float32), _normal(seen.sum(0), 0, 1e-3))


_GROUP = 4_000  # segments handled at once
_HELD = 250_000  # tokens held before a group is handled


def _gather(model: Model, texts: list[np.ndarray], how: HmmSettings) -> list[np.ndarray] | None:
    total = None
    rows, sizes, first = _cut(texts, how.segment)
    for i in range(0, len(rows), _GROUP):
        part = slice(i, i + _GROUP)
        got = expected_counts(model, rows[part, : sizes[i]], sizes[part], first[part])[:3]
        total = list(got) if total is None else [a + b for a, b in zip(total, got, strict=True)]
    return total


def _held_texts(batches: Iterator[pa.RecordBatch], rare: bool = False) -> Iterator[tuple[list[np.ndarray], list[np.ndarray]]]:
    """Symbols (and rare tokens' hashes) of some ``_HELD`` tokens at a time."""
    held, more, n = [], [], 0
    for batch in batches:
        lists = batch.column("rare") if rare else None
        for i, b in enumerate(batch.column("symbols")):
            held.append(np.frombuffer(b.as_buffer(), np.int32))
            if rare:
                more.append(lists[i].values.to_numpy(zero_copy_only=False))
            n += len(held[-1])
            if n > _HELD:
                yield held, more
                held, more, n = [], [], 0
    if held:
        yield held, more


def train(encoded: DataFrame, words: Vocabulary, how: HmmSettings) -> Model:
    """Start on a bounded sample, then pass over all training texts, adding up counts by partition."""
    spark = encoded.sparkSession
    n_head, size = words.n_head, words.n_head + 1
    known = encoded.where("NOT held_out").select("pick", "symbols")
    ids = smallest_hashes(known.select("pick").distinct(), "pick", how.start_documents)
    sample = known.join(F.broadcast(ids), "pick", "left_semi").dropDuplicates(["pick"]).orderBy("pick")
    texts = [np.minimum(np.frombuffer(r["symbols"], np.int32), n_head) for r in sample.toLocalIterator()]
    totals = np.append(words.counts[:n_head], words.tail_total).astype(np.float64)
    model = initial(size, how, totals / max(totals.sum(), 1) * 1e6)
    for _ in range(how.start_passes if texts else 0):
        model = _updated(*_gather(model, texts, how))
    for _ in range(how.passes):
        shared = spark.sparkContext.broadcast(model)

        def run(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            sums, m = None, shared.value
            for held, _ in _held_texts(batches):
                sums = _plus(sums, _gather(m, [np.minimum(t, n_head) for t in held], how))
            if sums is not None:
                start, move, seen = sums
                used = np.flatnonzero(seen.sum(1))
                part = np.concatenate([[-2], np.full(len(move), -1), used])
                sub = np.concatenate([[0], np.arange(len(move)), np.zeros(len(used), np.int64)])
                yield pa.RecordBatch.from_arrays([pa.array(part.astype(np.int64)), pa.array(sub.astype(np.int64)), *(pa.array(c) for c in np.concatenate([start[None], move, seen[used]]).T)], names=["part", "sub", *names])

        names = [f"s{j}" for j in range(how.states)]
        parts = known.select("symbols").mapInArrow(run, "part bigint, sub bigint, " + ", ".join(f"{c} double" for c in names))
        rows = parts.groupBy("part", "sub").agg(*[F.sum(c).alias(c) for c in names]).toPandas()  # head + states + 2 rows at most
        if rows.empty:
            break
        value = rows[names].to_numpy()
        part, sub = rows["part"].to_numpy(), rows["sub"].to_numpy()
        move, seen = np.zeros((how.states, how.states)), np.zeros((size, how.states))
        move[sub[part == -1]] = value[part == -1]
        seen[part[part >= 0]] = value[part >= 0]
        model = _updated(value[part == -2][0], move, seen)
    return model


def _plus(a, b):
    return b if a is None else a if b is None else [x + y for x, y in zip(a, b, strict=True)]


def _packs(states: int) -> list[str]:
    """Columns of the table: two states in each, 32 bits a state."""
    return [f"e{i}" for i in range(-(-states // 2))]


def tail_counts(encoded: DataFrame, words: Vocabulary, model: Model, how: HmmSettings) -> DataFrame:
    """``token, n, e0, ..`` of every training token outside the head: its count, and its expected counts by state.

    Expected counts are whole multiples of 1 / ``words.scale``, packed two to a column, so that adding up
    packed numbers adds up all states.
    """
    shared = encoded.sparkSession.sparkContext.broadcast((model, words))
    names = ["token", "n", *_packs(how.states)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m, v = shared.value
        sums = _Sums(600_000)

        def taken() -> Iterator[pa.RecordBatch]:
            if (got := sums.take()) is not None:
                steps = np.rint(got[1][:, 1:] * v.scale).astype(np.int64)
                if how.states % 2:
                    steps = np.column_stack([steps, np.zeros(len(steps), np.int64)])
                yield from _rows_out([got[0], np.rint(got[1][:, 0]).astype(np.int64), *(steps[:, ::2] + (steps[:, 1::2] << 32)).T], names)

        for held, rare in _held_texts(batches, rare=True):
            tokens = []
            for t, r in zip(held, rare, strict=True):
                which = np.zeros(len(t), np.int64)
                mid = (t >= v.n_head) & (t < v.n_lookup)
                which[mid] = v.tokens[t[mid]]
                which[t == v.n_lookup] = r
                tokens.append(which)
            ids, sizes, first = _cut([np.minimum(t, v.n_head) for t in held], how.segment)
            which = _cut(tokens, how.segment)[0]
            for i in range(0, len(ids), _GROUP):
                part = slice(i, i + _GROUP)
                gammas, _, _ = _posteriors(m, ids[part, : sizes[i]], sizes[part], first[part])
                width = int(sizes[i])
                gamma = np.concatenate(gammas)
                symbol = np.concatenate([ids[i : i + len(g), width - 1 - j] for j, g in enumerate(gammas)])
                token = np.concatenate([which[i : i + len(g), width - 1 - j] for j, g in enumerate(gammas)])
                tail = symbol == v.n_head
                if tail.any() and sums.add(token[tail], np.column_stack([np.ones(int(tail.sum()), np.float32), gamma[tail]])):
                    yield from taken()
        yield from taken()

    known = encoded.where("NOT held_out").select("symbols", "rare")
    rows = known.mapInArrow(run, ", ".join(f"{c} bigint" for c in names))
    return rows.groupBy("token").agg(*[F.sum(c).alias(c) for c in names[1:]])


@dataclass
class Fitted:
    """The model with its table of tail tokens."""

    how: HmmSettings
    words: Vocabulary
    model: Model
    tail: DataFrame
    tail_sums: np.ndarray  # E_tail by state

    def given_tail(self, n: np.ndarray, packed: np.ndarray) -> np.ndarray:
        """P(token | state, tail) from counts and packed rows; a count of 0 is the place of all unseen tokens."""
        w = self.words
        e = np.empty((len(n), 2 * packed.shape[1]))
        e[:, ::2], e[:, 1::2] = packed & 0xFFFFFFFF, packed >> 32
        e = e[:, : self.how.states] / w.scale
        k = self.how.backing * np.maximum(self.tail_sums, 1)
        return (e + k * ((n + ADD) / w.tail_places)[:, None]) / (self.tail_sums + k)

    def local(self) -> Fitted:
        """The same without the table, for tasks."""
        return Fitted(self.how, self.words, self.model, None, self.tail_sums)


def fit(documents: DataFrame, how: HmmSettings = HmmSettings()) -> tuple[Fitted, DataFrame]:
    """The fitted model, and all texts as its symbols."""
    rows = documents.select("doc_id", "text").withColumn("row", F.monotonically_increasing_id())
    rows = rows.withColumn("held_out", held_out(F.col("doc_id"))).withColumn("pick", F.xxhash64("doc_id", "text"))
    with small_batches(documents.sparkSession, 1000):
        counts = materialise(token_counts(rows.where("NOT held_out")), "token-counts")
        words = build_vocabulary(counts, how)
        encoded = materialise(encode(rows, words), "encoded")
        model = train(encoded, words, how)
        tail = materialise(tail_counts(encoded, words, model, how), "tail-counts")
    halves = [F.sum(h(c)) for c in _packs(how.states) for h in (lambda c: F.col(c).bitwiseAND(0xFFFFFFFF), lambda c: F.shiftrightunsigned(c, 32))]
    sums = np.array([x or 0 for x in tail.agg(*halves).first()][: how.states], np.float64) / words.scale
    return Fitted(how, words, model, tail, sums), encoded


def forward_logs(model: Model, texts: list[np.ndarray]) -> np.ndarray:
    """log10 of the likelihood of each symbol sequence, by the scaled forward recursion over all of it."""
    lengths = np.array([len(t) for t in texts])
    order = np.argsort(-lengths, kind="stable")
    ends = np.cumsum(lengths[order])
    flat = np.concatenate([texts[i] for i in order]) if len(texts) else np.empty(0, np.int32)
    begin = ends - lengths[order]
    sizes = -lengths[order]
    emit, move = model.emit.astype(np.float64, copy=False), model.move.astype(np.float64)
    logs = np.zeros(len(texts))
    a = None
    for t in range(int(lengths.max()) if len(texts) else 0):
        k = int(np.searchsorted(sizes, -t, side="left"))
        b = emit[flat[begin[:k] + t]]
        a = (model.start if a is None else a[:k] @ move) * b
        c = a.sum(1)
        a /= c[:, None]
        logs[:k] += np.log10(c)
    out = np.empty(len(texts))
    out[order] = logs
    return out


_SCORED = "doc_id bigint, held_out boolean, n_tokens bigint, n_known bigint, train_tokens bigint, base_score double, score double"


def likelihoods(encoded: DataFrame, fitted: Fitted) -> DataFrame:
    """Scores of all texts; the tail rows of rare tokens come by a join, those of the lookup by broadcast."""
    spark, words, how = encoded.sparkSession, fitted.words, fitted.how
    packs = _packs(how.states)
    place = spark.createDataFrame(_place_rows(words), "token bigint, place int")
    top = fitted.tail.join(F.broadcast(place), "token").toPandas()  # lookup rows at most
    n_mid = words.n_lookup - words.n_head
    n, packed = np.zeros(n_mid, np.int64), np.zeros((n_mid, len(packs)), np.int64)
    n[top["place"]], packed[top["place"]] = top["n"], top[packs]
    emit = fitted.model.emit.astype(np.float64)
    emit = np.concatenate([emit[:-1], emit[-1] * fitted.given_tail(n, packed)])
    shared = spark.sparkContext.broadcast((fitted.local(), emit))
    said = encoded.select("row", F.posexplode("rare").alias("at", "token")).join(fitted.tail, "token", "left")
    found = said.groupBy("row").agg(F.sort_array(F.collect_list(F.struct("at", "n", *packs))).alias("found"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        f, emit = shared.value
        w, m = f.words, f.model
        logs = np.append(np.log10(w.counts + ADD), 0.0)
        held, texts, more, size = [], [], [], 0

        def done() -> pa.RecordBatch:
            said = np.array([len(t) for t in texts])
            flat = np.concatenate(texts)
            rare = np.flatnonzero(flat == w.n_lookup)
            n = np.concatenate([x[0] for x in more]) if more else np.empty(0, np.int64)
            packed = np.concatenate([x[1] for x in more]) if more else np.empty((0, len(packs)), np.int64)
            own = Model(m.start, m.move, np.concatenate([emit, m.emit[-1].astype(np.float64) * f.given_tail(n, packed)]))
            symbols = flat.copy()
            symbols[rare] = len(emit) + np.arange(len(rare))
            value = logs[flat]
            value[rare] = np.log10(n + ADD)
            begin = np.cumsum(said) - said
            unknown = np.zeros(len(flat), np.int64)
            unknown[rare] = n == 0
            cols = pa.Table.from_batches(held).combine_chunks()
            return pa.RecordBatch.from_arrays(
                [
                    *(cols.column(c).combine_chunks() for c in ("doc_id", "held_out")),
                    pa.array(said, pa.int64()),
                    pa.array(said - np.add.reduceat(unknown, begin), pa.int64()),
                    pa.array(np.full(len(said), w.total), pa.int64()),
                    pa.array(np.add.reduceat(value, begin) - said * w.base_log),
                    pa.array(forward_logs(own, np.split(symbols, begin[1:]))),
                ],
                names=[c.split()[0] for c in _SCORED.split(", ")],
            )

        for batch in batches:
            for i in range(0, batch.num_rows, 500):
                part = batch.slice(i, 500)
                held.append(part.select(["doc_id", "held_out"]))
                for b in part.column("symbols"):
                    texts.append(np.frombuffer(b.as_buffer(), np.int32))
                    size += len(texts[-1])
                rows = part.column("found").flatten()  # nulls have no rows
                if len(rows):
                    col = lambda c: rows.field(c).fill_null(0).to_numpy(zero_copy_only=False)  # noqa: E731, B023
                    more.append((col("n"), np.stack([col(c) for c in packs], axis=1)))
                if size > 500_000:
                    yield done()
                    held, texts, more, size = [], [], [], 0
        if held:
            yield done()

    rows = encoded.select("row", "doc_id", "held_out", "symbols").join(found, "row", "left")
    return rows.select("doc_id", "held_out", "symbols", "found").mapInArrow(run, _SCORED)


def _place_rows(words: Vocabulary):
    import pandas as pd

    tokens = words.tokens[words.n_head :]
    return pd.DataFrame({"token": tokens, "place": np.arange(len(tokens), dtype=np.int32)})


def score(documents: DataFrame, how: HmmSettings = HmmSettings()) -> DataFrame:
    """``doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score`` of every row."""
    fitted, encoded = fit(documents, how)
    return likelihoods(encoded, fitted)

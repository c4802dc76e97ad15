"""Toxicity by non-negative positive-unlabelled learning.

The classifier learns from confirmed toxic documents and from unlabelled ones. With class prior p,
positive loss l+ and negative loss l-, the risk is

    p * mean_P(l+)  +  max(0, mean_U(l-) - p * mean_P(l-))

The bracket estimates the risk on clean text; when a step drives it below zero the model is fitting
noise, and the step follows its reverse instead. The prior is the share of toxic rows among the labels
that may be learned from. A two-parameter calibration on those same labels turns the margin into a
probability.

Features are binary: the distinct lower-case words of a document and their four- and five-letter beginnings
(marked ``^``), so that a stem is known under endings that the training rows never showed. Only features
that are clearly commoner in toxic than in unlabelled training documents are kept, at most
``max_features``: weak evidence would add up over a long text.

Bounds (documented parameters): at most ``max_positive`` confirmed toxic, ``max_unlabelled`` unlabelled
and ``max_clean`` confirmed clean rows (these for the calibration only) are fitted, chosen by the
smallest hashes of ``doc_id`` over all rows. Every document is scored, over its whole text.

Defined cases: null text scores as empty text; repeated rows are each scored; rows without ``doc_id``
are scored but never learned from; without a confirmed toxic document among the labels the score is the
class prior everywhere; an empty table gives an empty result; of the rows that share a ``doc_id`` one
(the least text) can be fitted; further columns pass through, and one named ``score`` comes back as
``score_in``. ``doc_id``, labels, ``lang`` and ``source`` are no inputs of a score.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowddedup.llm.arrow_text import text_slices
from crowddedup.llm.columns import by_position, with_added
from crowddedup.llm.sampling import smallest_hashes
from crowddedup.plans.scratch import materialise

WORD = re.compile(r"[^\W\d_]+")
FOLDS = 3
HELD_OUT_FOLD = 1


def held_out(doc_id) -> F.Column:
    """True for the third of the ids whose labels are never learned from; false for a null id."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == HELD_OUT_FOLD, F.lit(False))


def features(text: str | None) -> set[str]:
    words = set(WORD.findall((text or "").lower()))
    return words | {f"^{w[:n]}" for w in words for n in (4, 5) if len(w) > n}


@dataclass(frozen=True)
class ToxicityModel:
    weights: dict[str, float]
    bias: float
    slope: float
    shift: float

    def margin(self, text: str | None) -> float:
        """Sum of the weights of the features that the text has; equals a sum over :func:`features`."""
        got, w = self.weights, set(WORD.findall((text or "").lower()))
        found = [x for x in w if x in got]
        starts = {f"^{x[:n]}" for x in w for n in (4, 5) if len(x) > n}
        found += [x for x in starts if x in got]
        return self.bias + sum(got[x] for x in sorted(found))

    def probability(self, margins: np.ndarray) -> np.ndarray:
        return _sigmoid(self.slope * margins + self.shift)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -40, 40)))


def training_rows(documents: DataFrame, labels: DataFrame, max_positive: int, max_unlabelled: int, max_clean: int) -> tuple[DataFrame, float]:
    """(kind, text) of the fitted sample, and the class prior. Only ids are sorted and joined at large."""
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out(F.col("doc_id")))
    known = known.groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    n, toxic = known.agg(F.count("*"), F.sum("toxic")).first()
    prior = float(toxic) / n if n and toxic else 0.0
    ids = documents.select("doc_id").where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id")))
    labelled = ids.join(known, "doc_id")
    picked = (
        smallest_hashes(labelled.where("toxic = 1").select("doc_id").distinct(), "doc_id", max_positive).withColumn("kind", F.lit("P"))
        .unionByName(smallest_hashes(labelled.where("toxic = 0").select("doc_id").distinct(), "doc_id", max_clean).withColumn("kind", F.lit("N")))
        .unionByName(smallest_hashes(ids.distinct(), "doc_id", max_unlabelled).withColumn("kind", F.lit("U")))
    )
    # at most max_positive + max_unlabelled + max_clean ids
    rows = documents.select("doc_id", "text").join(F.broadcast(picked), "doc_id")
    return rows.groupBy("doc_id", "kind").agg(F.min(F.coalesce("text", F.lit(""))).alias("text")).select("kind", "text"), prior


def _feature_counts(rows: DataFrame) -> DataFrame:
    """``feature, p, u``: how many toxic and how many unlabelled rows have each feature; tasks add up first."""

    def counted(seen: dict[str, Counter]) -> pa.RecordBatch:
        names = list(seen["P"].keys() | seen["U"].keys())
        return pa.RecordBatch.from_pydict({"feature": pa.array(names, pa.string()), "p": pa.array([seen["P"][f] for f in names], pa.int64()), "u": pa.array([seen["U"][f] for f in names], pa.int64())})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = {"P": Counter(), "U": Counter()}
        for batch in batches:
            for part in text_slices(batch):
                for kind, text in zip(part.column("kind").to_pylist(), part.column("text").to_pylist(), strict=True):
                    if kind in seen:
                        seen[kind].update(features(text))
                if len(seen["P"]) + len(seen["U"]) > 300_000:
                    yield counted(seen)
                    seen = {"P": Counter(), "U": Counter()}
        yield counted(seen)

    return rows.mapInArrow(run, "feature string, p bigint, u bigint").groupBy("feature").agg(F.sum("p").alias("p"), F.sum("u").alias("u"))


def _select(counts: DataFrame, n_p: int, n_u: int, max_features: int, prior: float) -> list[str]:
    """The features that are most clearly commoner in toxic rows; only these reach the driver."""
    # toxic text is ``prior`` of the unlabelled, so no feature can be more than 1 / prior times commoner
    least, least_lift = max(2, n_p // 1000), max(1.5, 0.5 / prior)
    p, u = F.col("p"), F.col("u")
    a, b = (p + 0.5) / (n_p + 1), (u + 0.5) / (n_u + 1)
    z = (a - b) / F.sqrt((p + u + 1) / (n_p + n_u + 2) * F.lit(1 / (n_p + 1) + 1 / (n_u + 1)))
    clear = counts.where((p > 0) & (p + u >= 2 * least) & (a >= least_lift * b)).select("feature", z.alias("z")).where("z >= 3")
    return [r["feature"] for r in clear.orderBy(F.desc("z"), "feature").limit(max_features).collect()]


def _design(rows: DataFrame, names: list[str]) -> dict[str, np.ndarray]:
    """Rows by kind as 0 and 1 over the chosen features, in a fixed order."""
    shared = rows.sparkSession.sparkContext.broadcast({f: i for i, f in enumerate(names)})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at = shared.value
        for batch in batches:
            for part in text_slices(batch):
                hits = [sorted(at[f] for f in features(t) if f in at) for t in part.column("text").to_pylist()]
                yield pa.RecordBatch.from_pydict({"kind": part.column("kind"), "hits": pa.array(hits, pa.list_(pa.int32()))})

    held: dict[str, list] = {k: [] for k in "PUN"}
    for r in rows.mapInArrow(run, "kind string, hits array<int>").toLocalIterator():
        held[r["kind"]].append(tuple(r["hits"]))
    out = {}
    for kind, of_kind in held.items():
        x = np.zeros((len(of_kind), len(names)), np.float32)
        for i, hits in enumerate(sorted(of_kind)):
            x[i, list(hits)] = 1
        out[kind] = x
    return out


def fit_nnpu(x_p: np.ndarray, x_u: np.ndarray, prior: float, steps: int = 600, rate: float = 0.05, l2: float = 1e-3) -> tuple[np.ndarray, float]:
    """Linear weights and bias by full-batch Adam on the non-negative risk with logistic loss."""
    w, b = np.zeros(x_p.shape[1]), float(np.log(prior / (1 - prior)))
    m, v = np.zeros(len(w) + 1), np.zeros(len(w) + 1)
    for t in range(1, steps + 1):
        p, u = _sigmoid(x_p @ w + b), _sigmoid(x_u @ w + b)
        clean = -np.log1p(-u + 1e-12).mean() + prior * np.log1p(-p + 1e-12).mean()
        g_pos, g_pos_as_neg, g_u = (p - 1) / len(p), p / len(p), u / len(u)
        if clean >= 0:
            d_p, d_u = prior * (g_pos - g_pos_as_neg), g_u
        else:  # undo what made the clean risk negative
            d_p, d_u = prior * (g_pos + g_pos_as_neg), -g_u
        g = np.append(x_p.T @ d_p + x_u.T @ d_u + l2 * w, d_p.sum() + d_u.sum())
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        step = rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
        w, b = w - step[:-1], b - step[-1]
    return w, b


def _calibrate(margin: np.ndarray, toxic: np.ndarray, weight: np.ndarray) -> tuple[float, float]:
    """Slope and shift of a logistic fit of the labels on the margin, by damped Newton steps."""
    mean, spread = float(margin.mean()), float(margin.std()) or 1.0
    z = (margin - mean) / spread
    a = np.array([1.0, 0.0])
    x = np.column_stack([z, np.ones_like(z)])
    for _ in range(50):
        q = _sigmoid(x @ a)
        h = (x * (weight * q * (1 - q))[:, None]).T @ x + 0.01 * np.eye(2)
        a = a - np.clip(np.linalg.solve(h, x.T @ (weight * (q - toxic)) + 0.01 * a), -2, 2)
    slope = max(float(a[0]), 1e-3) / spread
    return slope, float(a[1]) - slope * mean


def train(documents: DataFrame, labels: DataFrame, max_positive: int = 3000, max_unlabelled: int = 6000, max_clean: int = 2000, max_features: int = 200) -> ToxicityModel:
    rows, prior = training_rows(documents, labels, max_positive, max_unlabelled, max_clean)
    if not 0 < prior < 1:
        level = float(np.log(max(prior, 1e-6) / max(1 - prior, 1e-6)))
        return ToxicityModel({}, 0.0, 1.0, level)
    rows = materialise(rows, "training-rows")  # at most the three bounds
    size = Counter({r["kind"]: r["count"] for r in rows.groupBy("kind").count().collect()})
    if not size["P"] or not size["U"]:
        return ToxicityModel({}, 0.0, 1.0, float(np.log(prior / (1 - prior))))
    names = _select(_feature_counts(rows), size["P"], size["U"], max_features, prior)
    x = _design(rows, names)
    w, b = fit_nnpu(x["P"], x["U"], prior)
    margin = np.concatenate([x["P"] @ w + b, x["N"] @ w + b])
    toxic = np.concatenate([np.ones(size["P"]), np.zeros(size["N"])])
    share = np.where(toxic == 1, prior / size["P"], (1 - prior) / max(size["N"], 1)) * len(toxic)
    slope, shift = _calibrate(margin, toxic, share) if size["N"] else (1.0, 0.0)
    return ToxicityModel({f: float(c) for f, c in zip(names, w, strict=True) if c}, b, slope, shift)


def score(documents: DataFrame, model: ToxicityModel) -> DataFrame:
    """The documents with a ``score`` column; one pass, no shuffle. The model is bounded by ``max_features``."""
    inner, at = by_position(documents)
    shared = documents.sparkSession.sparkContext.broadcast(model)
    names, text = inner.columns, at["text"]
    out = inner.withColumn("score", F.lit(0.0)).schema

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            for part in text_slices(batch, text):
                z = np.array([m.margin(t) for t in part.column(text).to_pylist()], float)
                yield pa.RecordBatch.from_arrays([*(part.column(c) for c in names), pa.array(m.probability(z))], names=[*names, "score"])

    return with_added(inner.mapInArrow(run, out), documents.columns, {"score": F.col("score")})


def digest(documents: DataFrame, model: ToxicityModel, threshold: float = 0.7) -> DataFrame:
    scored = score(documents.select("doc_id", "text"), model)
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))

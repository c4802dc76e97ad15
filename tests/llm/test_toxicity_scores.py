"""Toxicity: scores and chosen features by brute force."""

from __future__ import annotations

from collections import Counter

import numpy as np
import pytest
from conftest import SMALL

from crowddedup.llm import toxicity


def test_scores_are_the_sums_over_all_features(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    model = toxicity.train(docs.select("doc_id", "text"), spark.read.parquet(f"{SMALL}/labels.parquet"))
    assert 0 < len(model.weights) <= 200
    for r in toxicity.score(docs, model).select("text", "score").collect():
        margin = model.bias + sum(model.weights.get(f, 0.0) for f in toxicity.features(r.text))
        assert r.score == pytest.approx(1 / (1 + np.exp(-np.clip(model.slope * margin + model.shift, -40, 40))))


def test_features_are_chosen_by_exact_counts(spark):
    rows = [("P", f"awful slur word{i % 4}") for i in range(40)] + [("U", f"calm word{i % 4} " + ("slur" if i % 25 == 0 else "")) for i in range(100)] + [("N", "awful awful")] * 5
    df = spark.createDataFrame(rows, "kind string, text string").repartition(5)
    counts = {r.feature: (r.p, r.u) for r in toxicity._feature_counts(df).collect()}
    want: dict = {"P": Counter(), "U": Counter()}
    for kind, text in rows:
        if kind in want:
            want[kind].update(toxicity.features(text))
    assert counts == {f: (want["P"][f], want["U"][f]) for f in want["P"].keys() | want["U"].keys()}
    names = toxicity._select(toxicity._feature_counts(df), 40, 100, 10, 0.1)
    assert names == ["^awfu", "awful", "slur"]
    x = toxicity._design(df, names)
    assert {k: v.shape for k, v in x.items()} == {"P": (40, 3), "U": (100, 3), "N": (5, 3)}
    assert x["P"].sum() == 120 and x["U"].sum() == 4 and x["N"][:, :2].sum() == 10

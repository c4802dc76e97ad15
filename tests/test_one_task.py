"""State machines of one task that read a written table, against the same methods in rounds."""

from __future__ import annotations

import pytest
from pyspark.sql import functions as F
from test_distributed import as_dict, made

from crowddedup.crowd.answers import ReplayCrowd
from crowddedup.crowd.ledger import Ledger
from crowddedup.operators import baselines, pivot, refine


@pytest.fixture
def graphs(spark):
    """Two components, a record of neither, and answers to all pairs."""
    f, fc = {}, {}
    for start, seed in ((0, 3), (14, 5)):
        some, told, *_ = made(spark, seed)
        f |= {(a + start, b + start): s for (a, b), s in some.items()}
        fc |= {(a + start, b + start): y for (a, b), y in told.items()}
    cand = spark.createDataFrame([(*p, s) for p, s in f.items()], "a bigint, b bigint, f double")
    crowd = ReplayCrowd(spark.createDataFrame([(*p, y, n) for p, (y, n) in fc.items()], "a bigint, b bigint, n_yes int, n_votes int"))
    return spark.range(30).withColumnRenamed("id", "rid"), cand, crowd


def asked_of(ledger: Ledger) -> dict:
    return {(r.a, r.b): (r.f, r.n_yes, r.n_votes, r.batch_no) for r in ledger.asked.collect()}


@pytest.mark.parametrize("form", ["algorithm", "sequential"])
def test_refinement_takes_no_rounds(graphs, monkeypatch, form):
    records, cand, crowd = graphs
    got = []
    for most in (0, 1000):
        clusters, ledger, _ = pivot.pivot_adaptive(records, cand, crowd, 0.2)
        if most:
            monkeypatch.setattr(refine, "free_phase", None)
        if form == "sequential":
            clusters, history = refine.refine_sequential(clusters, cand, ledger, one_task_pairs=most), []
        else:
            clusters, history = refine.refine_batched(clusters, cand, ledger, 2, stop=form, one_task_pairs=most)
        got.append((as_dict(clusters), asked_of(ledger), [{k: pytest.approx(v) for k, v in h.items()} if most else h for h in history], ledger.batches))
    assert got[0] == got[1] and len(got[0][0]) == 30


def test_all_answers_are_refined_in_one_task(graphs, monkeypatch):
    records, cand, crowd = graphs
    slow, _ = baselines.ask_all(records, cand, crowd, one_task_pairs=0)
    want = as_dict(slow)
    monkeypatch.setattr(baselines, "free_phase", None)
    assert as_dict(baselines.ask_all(records, cand, crowd)[0]) == want


def test_deduction_reads_large_components(graphs):
    records, cand, crowd = graphs
    got = [baselines.transitive_by_node(records, cand, crowd, read_pairs=n) for n in (1000, 3)]
    assert as_dict(got[0][0]) == as_dict(got[1][0]) and asked_of(got[0][1]) == asked_of(got[1][1])
    # every component has its own first question
    firsts = [p for p, row in asked_of(got[0][1]).items() if row[3] == 1]
    assert len(firsts) == 2


@pytest.mark.parametrize("limit", [0, 7, 1000])
def test_rescoring_reads_its_pairs(graphs, limit):
    records, cand, crowd = graphs
    got = [baselines.budgeted_rescoring(records, cand, crowd, limit, 3, one_task_pairs=n) for n in (0, 1000)]
    assert as_dict(got[0][0]) == as_dict(got[1][0]) and asked_of(got[0][1]) == asked_of(got[1][1])


def test_no_pairs_at_all(graphs):
    records, cand, crowd = graphs
    none = cand.where(F.lit(False))
    clusters, ledger, _ = pivot.pivot_adaptive(records, none, crowd)
    assert as_dict(refine.refine_batched(clusters, none, ledger)[0]) == {v: v for v in range(30)}
    for got, _ in (baselines.ask_all(records, none, crowd), baselines.transitive_by_node(records, none, crowd)):
        assert as_dict(got) == {v: v for v in range(30)}

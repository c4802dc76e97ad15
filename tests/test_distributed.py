"""The distributed methods against the single-task ones, and pruning against brute force."""

from __future__ import annotations

import itertools
import random

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from crowddedup.crowd.answers import ReplayCrowd
from crowddedup.crowd.ledger import Ledger
from crowddedup.operators import baselines, graph, local, pivot, pruning, refine
from crowddedup.pipeline import dedup_three_phase
from crowddedup.plans.ranking import row_numbers, running_totals


def made(spark, seed: int, n: int = 14, rate: float = 0.35):
    rng = random.Random(seed)
    pairs = [p for p in itertools.combinations(range(n), 2) if rng.random() < rate]
    f = {p: round(0.3 + 0.7 * rng.random(), 3) for p in pairs}
    fc = {p: (rng.randint(0, 3), 3) for p in pairs}
    order = rng.sample(range(n), n)
    records = spark.createDataFrame([(v,) for v in range(n)], "rid bigint")
    cand = spark.createDataFrame([(*p, s) for p, s in f.items()], "a bigint, b bigint, f double")
    told = spark.createDataFrame([(*p, *y) for p, y in fc.items()], "a bigint, b bigint, n_yes int, n_votes int")
    ranks = spark.createDataFrame([(v, i) for i, v in enumerate(order, 1)], "rid bigint, rank bigint")
    return f, fc, order, records, cand, told, ranks


def as_dict(df):
    return {r[0]: r[1] for r in df.collect()}


@pytest.mark.parametrize("seed", [1, 2])
def test_pivot_and_refinement_match_the_local_form(spark, seed):
    f, fc, order, records, cand, told, ranks = made(spark, seed)
    book = local.Book(f, fc)
    want, history = local.pivot(list(range(14)), book, order, 0.4)
    clusters, ledger, got_history = pivot.pivot_adaptive(records, cand, ReplayCrowd(told), 0.4, ranks=ranks)
    assert as_dict(clusters) == want
    assert {(r.a, r.b): r.batch_no for r in ledger.asked.collect()} == book.asked
    assert [(h["k"], h["asked"], h["predicted_waste"]) for h in got_history] == [(h["k"], h["asked"], h["predicted_waste"]) for h in history]
    refined, _ = refine.refine_batched(clusters, cand, ledger)
    again, _ = local.refine_batched(want, book)
    assert as_dict(refined) == again and ledger.asked.count() == len(book.asked) and ledger.batches == book.batches


def test_operations_match_the_local_form(spark):
    f, fc, order, records, cand, told, ranks = made(spark, 5)
    book = local.Book(f, fc)
    some = sorted(f)[::2]
    book.ask(some)
    ledger = Ledger(spark, ReplayCrowd(told))
    ledger.ask(spark.createDataFrame([(*p, f[p]) for p in some], "a bigint, b bigint, f double"))
    cid = {v: v - v % 3 for v in range(14)}
    r = local.Refiner(cid, book)
    want = {o.op_id: (round(o.est, 9), o.cost) for o in r.ops()}
    clusters = spark.createDataFrame(list(cid.items()), "rid bigint, cid bigint")
    ops = refine.all_ops(clusters, refine.pair_view(cand, ledger))
    assert {o.op_id: (round(o.est_benefit, 9), o.cost) for o in ops.collect()} == want
    packed = {o.op_id for o in refine.pack_independent(ops, 6).collect()}
    assert packed == {o.op_id for o in local.pack(r.ops(), 6)}
    done = refine.free_phase(clusters, refine.pair_view(cand, ledger), records.withColumn("block", F.lit(0).cast("bigint")))
    r.free()
    assert as_dict(done) == r.cid


@pytest.mark.parametrize("max_block_rows", [0, 25, 200_000])
def test_free_operations_come_best_first_at_every_size(spark, max_block_rows):
    """Seeds 3 and 5 as two components, on which a whole set of independent operations a round gives other clusters."""
    f, fc = {}, {}
    for start, seed in ((0, 3), (14, 5)):
        some, told, *_ = made(spark, seed)
        f |= {(a + start, b + start): s for (a, b), s in some.items()}
        fc |= {(a + start, b + start): y for (a, b), y in told.items()}
    known = sorted(f)[:-4]
    book = local.Book(f, fc)
    book.ask(known)
    r = local.Refiner({v: v for v in range(28)}, book)
    r.free()
    pairs = spark.createDataFrame([(*p, s, fc[p][0] / 3 if p in known else None) for p, s in f.items()], "a bigint, b bigint, f double, fc double")
    pairs = pairs.withColumn("est", F.coalesce("fc", "f"))
    clusters = spark.createDataFrame([(v, v) for v in range(28)], "rid bigint, cid bigint")
    blocks = graph.components(pairs).withColumnRenamed("cid", "block")
    assert as_dict(refine.free_phase(clusters, pairs, blocks, max_block_rows)) == r.cid


def test_transitive_waves_and_closed_form(spark):
    f, _, order, records, cand, _, ranks = made(spark, 3)
    truth = {v: v % 4 for v in range(14)}
    fc = {p: (3 * (truth[p[0]] == truth[p[1]]), 3) for p in f}
    told = spark.createDataFrame([(*p, *y) for p, y in fc.items()], "a bigint, b bigint, n_yes int, n_votes int")
    book = local.Book(f, fc)
    want = local.transitive_by_score(list(range(14)), book)
    clusters, ledger = baselines.transitive_by_score(records, cand, ReplayCrowd(told))
    assert as_dict(clusters) == want and {(r.a, r.b) for r in ledger.asked.collect()} == book.asked.keys()


@pytest.mark.parametrize("seed", [4, 6])
def test_transitive_waves_with_contradicting_answers(spark, seed):
    f, fc, _, records, cand, told, _ = made(spark, seed)
    book = local.Book(f, fc)
    want = local.transitive_by_score(list(range(14)), book)
    clusters, ledger = baselines.transitive_by_score(records, cand, ReplayCrowd(told))
    assert as_dict(clusters) == want and {(r.a, r.b) for r in ledger.asked.collect()} == book.asked.keys()


def test_empty_and_single_inputs(spark):
    records = spark.createDataFrame([(5,), (6,)], "rid bigint")
    none = spark.createDataFrame([], "a bigint, b bigint, f double")
    told = spark.createDataFrame([], "a bigint, b bigint, n_yes int, n_votes int")
    result = dedup_three_phase(records, ReplayCrowd(told), cand=none, refine=None)
    assert as_dict(result.clusters) == {5: 5, 6: 6} and result.ledger.batches == 0


@pytest.mark.parametrize("tau", [0.0, 0.3, 0.5, 0.8])
def test_candidates_equal_brute_force(spark, tau):
    rng = random.Random(int(tau * 10))
    rows = [(i, [str(t) for t in sorted(rng.sample(range(30), rng.randint(0, 9)))]) for i in range(60)] + [(60, ["1", "2"]), (61, ["1", "2"])]
    records = spark.createDataFrame(rows, "rid bigint, tokens array<string>")
    key = lambda d: {(r.a, r.b, round(r.f, 9)) for r in d.collect()}
    want = key(pruning.candidates_brute(records, tau))
    assert key(pruning.candidates(records, tau, salts=3)) == want == key(pruning.candidates_token_join(records, tau))
    if tau == 0.5:
        for metric in ("dice", "overlap", "set_cosine"):
            assert key(pruning.candidates(records, tau, metric)) == key(pruning.candidates_brute(records, tau, metric))
        stars = key(pruning.candidates(records, tau, collapse_identical=True))
        assert stars <= want and key(pruning.expand_identical(records, pruning.candidates(records, tau, collapse_identical=True))) == want


def test_components_and_greedy_sets(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 101), (101, 102), (7, 7)], "a bigint, b bigint")
    assert as_dict(graph.components(edges)) == {**dict.fromkeys(range(41), 0), 100: 100, 101: 100, 102: 100}
    v = spark.createDataFrame([(i,) for i in range(6)], "v bigint")
    e = spark.createDataFrame([(0, 1), (1, 2), (2, 3), (4, 5)], "lo bigint, hi bigint")
    assert sorted(r.v for r in graph.rank_greedy(v, e).collect()) == [0, 2, 4]


def test_running_totals(spark):
    df = spark.createDataFrame([(i, i % 7) for i in range(500)], "k bigint, x bigint")
    got = {r.k: (r.s, r.n) for r in running_totals(df, [F.col("k")], {"s": F.col("x"), "n": F.lit(1).cast("bigint")}).collect()}
    total = 0
    for k in range(500):
        total += k % 7
        assert got[k] == (total, k + 1)
    assert {r.k: r["rank"] for r in row_numbers(df, [F.col("k").desc()]).collect()} == {k: 500 - k for k in range(500)}


def test_flagship(spark):
    import __spark_entry__

    rows = __spark_entry__.queries()["dedup_three_phase_documents"](spark, SMALL).collect()
    assert len(rows) == len({r.rid for r in rows}) == 200


@pytest.mark.parametrize("k_policy", ["eps", "all", "one"])
@pytest.mark.parametrize("some", [0, 25])
def test_batches_in_one_task_equal_those_in_rounds(spark, k_policy, some):
    """All batches in one task, or (``some``) the last ones, against a round of joins for each."""
    _, _, _, records, cand, told, ranks = made(spark, 8, n=18)
    seen = []
    for edges in (0, some or graph.ONE_TASK_EDGES):
        clusters, ledger, history = pivot.pivot_adaptive(records, cand, ReplayCrowd(told), 0.4, k_policy=k_policy, ranks=ranks, one_task_edges=edges)
        seen.append((as_dict(clusters), sorted(map(tuple, ledger.asked.collect())), ledger.batches, history))
    assert seen[0] == seen[1] and seen[0][2] == len(seen[0][3]) >= 1


def test_small_graphs_take_no_rounds(spark, monkeypatch):
    """Components and pivots of a small graph in one task equal the rounds', and write few tables."""
    rng = random.Random(9)
    pairs = sorted({tuple(sorted(rng.sample(range(-40, 80), 2))) for _ in range(90)})
    e = spark.createDataFrame(pairs, "lo bigint, hi bigint")
    v = spark.createDataFrame([(i,) for i in range(-50, 80)], "v bigint")
    written, write = [], graph.materialise
    monkeypatch.setattr(graph, "materialise", lambda df, label: written.append(label) or write(df, label))
    one = as_dict(graph.components(e, "lo", "hi")), sorted(r.v for r in graph.rank_greedy(v, e).collect())
    assert len(written) <= 5
    assert one == (as_dict(graph.components(e, "lo", "hi", 0)), sorted(r.v for r in graph.rank_greedy(v, e, 0).collect()))
    part = len(pairs) // 3
    assert one == (as_dict(graph.components(e, "lo", "hi", part)), sorted(r.v for r in graph.rank_greedy(v, e, part).collect()))
    assert graph.components(e.limit(0), "lo", "hi").count() == 0 and graph.rank_greedy(v, e.limit(0)).count() == 130

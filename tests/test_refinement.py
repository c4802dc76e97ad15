"""The distributed refinement and baselines against the one-task forms, on unions of random graphs.

A union of many small graphs is one graph to the methods (one budget, one histogram, one order), and every
component is a case of its own to what depends on components only. Ids are sparse and partly negative.
"""

from __future__ import annotations

import itertools
import random

import pytest
from pyspark.sql import functions as F

from crowddedup.crowd.answers import ReplayCrowd
from crowddedup.crowd.ledger import Ledger
from crowddedup.operators import baselines, graph, local, measures, pivot, refine


def union(spark, seed: int, n_graphs: int, size: int = 8):
    """(scores, answers, ids) of many random graphs, and the same as tables."""
    rng = random.Random(seed)
    ids = rng.sample(range(-9_000_000_000, 9_000_000_000, 7), n_graphs * size)
    f, fc = {}, {}
    for g in range(n_graphs):
        mine, rate = sorted(ids[g * size : (g + 1) * size]), rng.choice([0.25, 0.4, 0.7])
        for p in itertools.combinations(mine, 2):
            if rng.random() < rate:
                f[p], fc[p] = round(0.3 + 0.7 * rng.random(), 2), (rng.randint(0, 3), 3)
    records = spark.createDataFrame([(v,) for v in ids], "rid bigint")
    cand = spark.createDataFrame([(*p, s) for p, s in f.items()], "a bigint, b bigint, f double")
    told = spark.createDataFrame([(*p, *y) for p, y in fc.items()], "a bigint, b bigint, n_yes int, n_votes int")
    return f, fc, sorted(ids), records, cand, told


def as_dict(df):
    return {r[0]: r[1] for r in df.collect()}


@pytest.mark.parametrize("seed", [11, 12])
def test_free_phase_of_many_graphs_in_rounds_and_in_tasks(spark, seed):
    f, fc, ids, _, _, _ = union(spark, seed, 60)
    rng = random.Random(seed)
    known = {p for p in f if rng.random() < 0.8}
    book = local.Book(f, fc, dict.fromkeys(known, 1))
    near = local.neighbours(f)
    start = {v: min([v, *(u for u in near[v] if rng.random() < 0.5)]) for v in ids}
    r = local.Refiner(start, book)
    r.free()
    pairs = spark.createDataFrame([(*p, s, fc[p][0] / 3 if p in known else None) for p, s in f.items()], "a bigint, b bigint, f double, fc double")
    pairs = pairs.withColumn("est", F.coalesce("fc", "f"))
    clusters = refine.smallest_names(spark.createDataFrame(list(start.items()), "rid bigint, cid bigint"))
    blocks = graph.components(pairs).withColumnRenamed("cid", "block")
    for limit in (0, 200_000):
        assert as_dict(refine.free_phase(clusters, pairs, blocks, limit)) == r.cid


@pytest.mark.parametrize("stop", ["algorithm", "prose"])
def test_batched_refinement_of_many_graphs(spark, stop):
    f, fc, ids, records, cand, told = union(spark, 21, 55)
    ranks = spark.createDataFrame([(v, i) for i, v in enumerate(ids, 1)], "rid bigint, rank bigint")
    book = local.Book(f, fc)
    cid, _ = local.pivot(ids, book, ids, 0.3)
    clusters, ledger, _ = pivot.pivot_adaptive(records, cand, ReplayCrowd(told), 0.3, ranks=ranks)
    want, history = local.refine_batched(cid, book, 4, 20, stop)
    got, rows = refine.refine_batched(clusters, cand, ledger, 4, 20, stop)
    assert as_dict(got) == want and {(r.a, r.b) for r in ledger.asked.collect()} == book.asked.keys()
    assert len(rows) == len(history) > 1
    for x, y in zip(rows, history, strict=True):
        assert x == pytest.approx(y)


def test_sequential_refinement(spark):
    f, fc, ids, records, cand, told = union(spark, 33, 4, 6)
    ranks = spark.createDataFrame([(v, i) for i, v in enumerate(ids, 1)], "rid bigint, rank bigint")
    book = local.Book(f, fc)
    cid, _ = local.pivot(ids, book, ids, 0.4)
    before = len(book.asked)
    clusters, ledger, _ = pivot.pivot_adaptive(records, cand, ReplayCrowd(told), 0.4, ranks=ranks)
    want = local.refine_sequential(cid, book)
    assert as_dict(refine.refine_sequential(clusters, cand, ledger)) == want
    assert {(r.a, r.b): r.batch_no for r in ledger.asked.collect()} == book.asked and len(book.asked) > before


def test_a_record_split_off_meets_no_other_cluster(spark):
    clusters = spark.createDataFrame([(-5, -9), (-9, -9), (4, 4), (7, 4)], "rid bigint, cid bigint")
    ops = spark.createDataFrame([("s:-5", "split", -5, -9, None)], "op_id string, kind string, rid bigint, c1 bigint, c2 bigint")
    assert as_dict(refine.apply_ops(clusters, ops)) == {-5: -5, -9: -9, 4: 4, 7: 4}


def test_packed_operations_are_independent(spark):
    f, fc, ids, _, cand, told = union(spark, 41, 40)
    ledger = Ledger(spark, ReplayCrowd(told))
    ledger.ask(cand.where(F.pmod(F.xxhash64("a", "b"), F.lit(2)) == 0))
    clusters = spark.createDataFrame([(v, v) for v in ids], "rid bigint, cid bigint")
    ops = refine.all_ops(clusters, refine.pair_view(cand, ledger))
    book = local.Book(f, fc, {(r.a, r.b): 1 for r in ledger.asked.collect()})
    for limit in (5, 1000):
        packed = refine.pack_independent(ops, limit)
        want = local.pack(local.Refiner({v: v for v in ids}, book).ops(), limit)
        assert {o.op_id for o in packed.collect()} == {o.op_id for o in want} and refine.are_independent(packed)
    assert not refine.are_independent(ops)


def test_best_single_moves_in_rounds_and_in_tasks(spark):
    f, _, ids, _, cand, _ = union(spark, 51, 50)
    want = local.best_element_move({v: v for v in ids}, f)
    clusters = spark.createDataFrame([(v, v) for v in ids], "rid bigint, cid bigint")
    for limit in (0, 200_000):
        assert as_dict(baselines.best_element_move(clusters, cand, limit)) == want


def test_parallel_pivot_without_ranks(spark):
    f, _, ids, records, cand, _ = union(spark, 61, 50)
    assert as_dict(baselines.parallel_pivot(records, cand, rate=0.3, seed=2)) == local.machine_parallel_pivot(ids, f, 0.3, 2)


def test_deduction_one_question_at_a_time(spark):
    f, fc, ids, records, cand, told = union(spark, 71, 50)
    book = local.Book(f, fc)
    want = local.transitive_by_node(ids, book)
    got, ledger = baselines.transitive_by_node(records, cand, ReplayCrowd(told))
    assert as_dict(got) == want and {(r.a, r.b) for r in ledger.asked.collect()} == book.asked.keys()
    book = local.Book(f, fc)
    want = local.transitive_by_score(ids, book, "serial")
    got, ledger = baselines.transitive_serial(records, cand, ReplayCrowd(told))
    assert as_dict(got) == want and {(r.a, r.b) for r in ledger.asked.collect()} == book.asked.keys()


def test_generalising_from_samples(spark):
    f, fc, ids, records, cand, told = union(spark, 81, 12)
    book = local.Book(f, fc)
    want = local.sampled_generalisation(ids, book, 3, 40, 1)
    got, ledger = baselines.sampled_generalisation(records, cand, ReplayCrowd(told), 3, 40, 1)
    assert as_dict(got) == want and {(r.a, r.b) for r in ledger.asked.collect()} == book.asked.keys()
    # a cut never falls between equal scores
    assert local.score_cut([(0.5, True), (0.5, False), (0.5, True)]) == 0.5 and local.score_cut([(0.9, False)]) == 1.1


def test_sorted_neighbourhood_of_two_keys(spark):
    rng = random.Random(3)
    rows = [(v, " ".join(rng.choice("abcd") * 2 for _ in range(4)).upper(), [f"t{rng.randrange(9)}" for _ in range(3)]) for v in range(60)]
    records = spark.createDataFrame(rows, "rid bigint, text string, tokens array<string>")
    f = {p: 0.5 for p in itertools.combinations(range(60), 2) if rng.random() < 0.2}
    fc = {p: (rng.randint(0, 3), 3) for p in f}
    cand = spark.createDataFrame([(*p, s) for p, s in f.items()], "a bigint, b bigint, f double")
    told = spark.createDataFrame([(*p, *y) for p, y in fc.items()], "a bigint, b bigint, n_yes int, n_votes int")
    keys = {"front": {v: t.lower() for v, t, _ in rows}, "sorted": {v: " ".join(sorted(t)) for v, _, t in rows}}
    want = local.ask_all(list(range(60)), local.Book(f, fc), "sorted_neighbourhood", sort_keys=keys, window=5)
    got, _ = baselines.ask_all(records, cand, ReplayCrowd(told), "sorted_neighbourhood", near=baselines.near_by_keys(records, 5))
    assert as_dict(got) == want


def test_a_gap_in_the_answers_is_an_error(spark):
    told = spark.createDataFrame([(1, 2, 3, 3)], "a bigint, b bigint, n_yes int, n_votes int")
    pairs = spark.createDataFrame([(1, 2), (1, 3)], "a bigint, b bigint")
    assert ReplayCrowd(told).answer(pairs.where("b = 2")).first().fc == 1.0
    with pytest.raises(Exception, match="no answer for the pair 1, 3"):
        ReplayCrowd(told).answer(pairs).collect()


def test_costs_of_listed_pairs(spark):
    clusters = spark.createDataFrame([(1, 1), (2, 1), (3, 3)], "rid bigint, cid bigint")
    pairs = spark.createDataFrame([(1, 2, 0.75), (2, 3, 0.5)], "a bigint, b bigint, f double")
    assert measures.disagreement(clusters, pairs, scope="listed").first()[0] == pytest.approx(0.75)
    assert measures.disagreement(clusters, pairs.where("a = 2")).first()[0] == pytest.approx(1.5)
    blocks, score = [[1, 2], [3]], {(1, 2): 0.75, (2, 3): 0.5}
    assert measures.approx_ratio(blocks, score, [1, 2, 3]) == pytest.approx(1.0)

"""The single-task methods: worked examples, guarantees on random graphs, limits."""

from __future__ import annotations

import itertools
import random

import pytest

from crowddedup.operators import local, measures
from crowddedup.queries import EXAMPLE_F, EXAMPLE_FC

F6 = {tuple(p): f for p, f in EXAMPLE_F.items()}
FC6 = {tuple(p): (y, 10) for p, y in EXAMPLE_FC.items()}


def graph(seed: int, n: int, rate: float):
    rng = random.Random(seed)
    pairs = [p for p in itertools.combinations(range(n), 2) if rng.random() < rate]
    return list(range(n)), {p: round(0.3 + 0.7 * rng.random(), 3) for p in pairs}, {p: (rng.randint(0, 3), 3) for p in pairs}, rng


RANDOM = [(s, n, r) for s in range(12) for n, r in ((6, 0.6), (12, 0.3), (16, 0.15))]


def parts(cid: dict) -> set:
    out: dict = {}
    for v, c in cid.items():
        out.setdefault(c, set()).add(v)
    return {frozenset(x) for x in out.values()}


def test_example_optimum_is_unique():
    costs = sorted((round(measures.partition_cost(p, F6, list("abcdef")), 6), sorted(map(sorted, p))) for p in measures.partitions(list("abcdef")))
    assert len(costs) == 203 and costs[0] == (2.85, [["a", "b", "c"], ["d", "e", "f"]]) and costs[1][0] > 2.85
    others = {p: F6.get(p, 0.3) for p in itertools.combinations("abcdef", 2)}
    assert measures.best_partition(list("abcdef"), others) == (pytest.approx(4.65), [["a", "b", "c"], ["d", "e", "f"]])


@pytest.mark.parametrize("order, waste, wasted", [("bfacde", [0, 0], 0), ("beacdf", [0, 1], 1), ("bcafde", [0, 2], 2)])
def test_two_pivots_by_distance(order, waste, wasted):
    edges = {tuple(sorted(p)): 0.9 for p in ("ab", "bc", "ac", "cd", "ae", "de", "df", "ef")}
    assert [w for w, _ in local.waste_profile(local.neighbours(edges), list(order))[:2]] == waste
    book = local.Book(edges, dict.fromkeys(edges, (1, 1)))
    near = local.neighbours(edges)
    book.ask({local.key(p, u) for p in order[:2] for u in near[p]})
    one = local.Book(edges, dict.fromkeys(edges, (1, 1)))
    seq, _ = local.pivot(list(order), one, list(order), k_policy="one")
    first = {p for p, b in one.asked.items() if b <= (1 if wasted == 2 else 2)}
    assert len(book.asked.keys() - first) == wasted
    assert frozenset("abc") in parts(seq)


def test_example_run_and_refinement():
    assert local.waste_profile(local.neighbours(F6), list("cebdaf")) == [(0, 3), (2, 3), (1, 1), (2, 2), (0, 0), (0, 0)]
    book = local.Book(F6, FC6)
    cid, history = local.pivot(list("abcdef"), book, list("cebdaf"), 0.4)
    assert history[0]["k"] == 2 and {"".join(p) for p in book.asked} == {"ac", "bc", "cd", "ae", "de", "ef"}
    assert parts(cid) == {frozenset("abcd"), frozenset("ef")}
    r = local.Refiner(cid, book, "exact")
    split = next(o for o in r.ops() if o.op_id == "s:d")
    assert split.est == pytest.approx(1.0) and split.cost == 1
    done = local.refine_sequential(cid, book, "exact")
    assert [p for p in book.asked][6:] == [("a", "d"), ("d", "f")] and parts(done) == {frozenset("abc"), frozenset("def")}


def test_split_and_merge_benefits():
    book = local.Book({(0, 3): 0.5, (1, 3): 0.5, (2, 3): 0.5}, {(0, 3): (6, 10), (1, 3): (5, 10), (2, 3): (3, 10)})
    book.ask(book.scores)
    r = local.Refiner(dict.fromkeys(range(4), 0), book)
    assert next(o.est for o in r.ops() if o.op_id == "s:3") == pytest.approx(0.2)
    cross = {(0, 2): (7, 10), (0, 3): (6, 10), (1, 2): (5, 10), (1, 3): (4, 10)}
    book = local.Book(dict.fromkeys(cross, 0.5), cross)
    book.ask(cross)
    r = local.Refiner({0: 0, 1: 0, 2: 2, 3: 2}, book)
    assert next(o.est for o in r.ops() if o.kind == "merge") == pytest.approx(0.4)


@pytest.mark.parametrize("seed, n, rate", RANDOM)
def test_batched_equals_sequential_and_waste_is_bounded(seed, n, rate):
    records, f, fc, rng = graph(seed, n, rate)
    order = records[:]
    rng.shuffle(order)
    one = local.Book(f, fc)
    want, _ = local.pivot(records, one, order, k_policy="one")
    for eps, scan in itertools.product((0.0, 0.1, 0.4, 0.8), ("max", "first_break")):
        book = local.Book(f, fc)
        got, history = local.pivot(records, book, order, eps, scan)
        assert got == want
        wasted, bound = len(book.asked.keys() - one.asked.keys()), sum(h["predicted_waste"] for h in history)
        assert wasted <= bound <= eps * len(book.asked) + 1e-9
    book = local.Book(f, fc)
    assert local.pivot(records, book, order, k_policy="all")[0] == want
    assert book.asked.keys() == f.keys() and book.batches == (1 if f else 0)


def test_waste_bound_is_tight():
    edges = {(0, 1): 1.0, (0, 2): 1.0, (1, 2): 1.0, (1, 3): 1.0}
    book, one = (local.Book(edges, dict.fromkeys(edges, (1, 1))) for _ in range(2))
    order = [0, 1, 2, 3]
    bound = sum(w for w, _ in local.waste_profile(local.neighbours(edges), order)[:2])
    book.ask([p for p in edges if p[0] in (0, 1)])
    local.pivot(order, one, order, k_policy="one")
    assert len(book.asked.keys() - one.asked.keys()) == bound == 2


@pytest.mark.parametrize("seed", range(6))
def test_expected_cost_within_five_times_the_optimum(seed):
    records, f, fc, _ = graph(seed, 6, 0.6)
    told = {p: y / k for p, (y, k) in fc.items()}
    costs = [local.cost_of(local.pivot(records, local.Book(f, fc), list(o), k_policy="one")[0], told) for o in itertools.permutations(records)]
    assert sum(costs) / len(costs) <= 5 * measures.best_partition(records, told)[0] + 1e-9


@pytest.mark.parametrize("seed, n, rate", RANDOM[:18])
def test_operations_change_the_cost_by_their_benefit(seed, n, rate):
    records, f, fc, rng = graph(seed, n, rate)
    told = {p: y / k for p, (y, k) in fc.items()}
    book = local.Book(f, fc)
    book.ask(f)
    cid, _ = local.pivot(records, book, records, k_policy="all")
    before = local.cost_of(local.smallest_names(cid), told)
    for op in local.Refiner(cid, book).ops():
        r = local.Refiner(cid, book)
        r.apply([op])
        assert local.cost_of(r.cid, told) == pytest.approx(before - op.est)
    r = local.Refiner(cid, book)
    r.free()
    assert local.cost_of(r.cid, told) <= before + 1e-9


@pytest.mark.parametrize("seed, n, rate", RANDOM[:18])
def test_refinement_keeps_partitions_and_asks_only_candidates(seed, n, rate):
    records, f, fc, rng = graph(seed, n, rate)
    told = {p: y / k for p, (y, k) in fc.items()}
    for stop in ("algorithm", "prose"):
        book = local.Book(f, fc)
        cid, _ = local.pivot(records, book, records)
        before = local.cost_of(cid, told)
        got, history = local.refine_batched(cid, book, stop=stop)
        assert sorted(got) == records and book.asked.keys() <= f.keys()
        assert sorted(set(book.asked.values())) == list(range(1, book.batches + 1))
        assert local.cost_of(got, told) <= before + 1e-9
        for h in history:
            assert h["applied"] <= h["ops"]


def test_packing_takes_independent_operations_below_the_limit():
    op = lambda i, c1, c2, est, cost: local.Op(f"m:{i}", "merge", None, c1, c2, est, None, cost)
    ops = [op(0, 1, 2, 3.0, 1), op(1, 2, 3, 2.5, 1), op(2, 3, 4, 2.0, 1), op(3, 5, 6, 1.0, 2), op(4, 7, 8, 0.1, 5), op(5, 9, 10, -1.0, 1)]
    assert [o.op_id for o in local.pack(ops, 3)] == ["m:0", "m:2", "m:3"]
    assert [o.op_id for o in local.pack(ops, 1)] == ["m:0"]


def test_ties_empties_and_unasked_answers():
    book = local.Book({(0, 1): 0.9}, {(0, 1): (1, 2)})
    assert parts(local.pivot([0, 1], book, [0, 1])[0]) == {frozenset({0}), frozenset({1})}
    empty = local.Book({}, {})
    assert local.pivot([3, 4], empty, [3, 4])[0] == {3: 3, 4: 4} and empty.batches == 0
    with pytest.raises(LookupError):
        local.Book({(0, 1): 0.9}, {(0, 1): (1, 2)}).fc((0, 1))


def amplification():
    inner = [p for g in (range(4), range(4, 8)) for p in itertools.combinations(g, 2)]
    cross = [(i, j) for i in range(4) for j in range(4, 8)]
    f = {p: 0.8 for p in inner} | {p: 0.4 for p in cross} | {(3, 4): 0.95}
    fc = {p: (100, 100) for p in inner} | {p: (0, 100) for p in cross} | {(3, 4): (67, 100)}
    return f, fc


@pytest.mark.parametrize("seed", range(5))
def test_one_wrong_answer_is_not_amplified(seed):
    f, fc = amplification()
    truth = {v: v // 4 for v in range(8)}
    chained = local.transitive_by_score(list(range(8)), local.Book(f, fc), "serial")
    assert len(set(chained.values())) == 1
    order = random.Random(seed).sample(range(8), 8)
    book = local.Book(f, fc)
    cid, _ = local.pivot(list(range(8)), book, order)
    exact = local.refine_sequential(cid, local.Book(f, fc, dict(book.asked), book.batches), "exact")
    assert parts(exact) == {frozenset(range(4)), frozenset(range(4, 8))}
    guess, _ = local.refine_batched(cid, book)
    assert local.f1_of(guess, truth)["f1"] >= local.f1_of(chained, truth)["f1"]


@pytest.mark.parametrize("seed, n, rate", RANDOM[:18])
def test_transitive_waves_equal_the_serial_form(seed, n, rate):
    records, f, _, rng = graph(seed, n, rate)
    truth = {v: rng.randrange(4) for v in records}
    fc = {p: (3 * (truth[p[0]] == truth[p[1]]), 3) for p in f}
    serial, waves = local.Book(f, fc), local.Book(f, fc)
    a, b = local.transitive_by_score(records, serial, "serial"), local.transitive_by_score(records, waves)
    assert parts(a) == parts(b) and waves.batches <= max(1, serial.batches)
    assert parts(local.transitive_by_node(records, local.Book(f, fc))) == parts(a)


def test_perfect_crowd_gives_the_truth():
    rng = random.Random(4)
    truth = {v: v // 3 for v in range(30)}
    f = {p: (0.9 if truth[p[0]] == truth[p[1]] else 0.35) for p in itertools.combinations(range(30), 2) if truth[p[0]] == truth[p[1]] or rng.random() < 0.1}
    fc = {p: (3 * (truth[p[0]] == truth[p[1]]), 3) for p in f}
    for run in (
        lambda b: local.pivot(list(truth), b, list(truth))[0],
        lambda b: local.refine_batched(local.pivot(list(truth), b, list(truth))[0], b)[0],
        lambda b: local.transitive_by_score(list(truth), b),
        lambda b: local.transitive_by_node(list(truth), b),
        lambda b: local.ask_all(list(truth), b, "closure"),
        lambda b: local.ask_all(list(truth), b, "full_refine"),
    ):
        assert local.f1_of(run(local.Book(f, fc)), truth)["f1"] == 1
    for cid in (local.machine_only(list(truth), f), local.best_element_move({v: v for v in truth}, f), local.pivot_best_of(list(truth), f, [list(truth)])):
        assert local.f1_of(cid, truth)["f1"] == 1
    assert set(local.machine_parallel_pivot(list(truth), f, 0.3)) == set(truth)
    assert set(local.sampled_generalisation(list(truth), local.Book(f, fc))) == set(truth)
    book = local.Book(f, fc)
    local.budgeted_rescoring(list(truth), book, 20, 7)
    assert len(book.asked) == 20 and book.batches == 3


def test_histogram_buckets():
    rows = [(i / 40, (0, i), float(i >= 20)) for i in range(1, 41)]
    h = local.Histogram(rows, 20)
    assert len(h.bounds) == 20 and h.estimate(0.01) == 0 and h.estimate(2.0) == 1 and h.estimate(0.5) == pytest.approx(0.5)
    assert local.Histogram([], 20).estimate(0.37) == 0.37
    assert len(local.Histogram([(0.5, (0, i), 1.0) for i in range(9)], 4).bounds) == 1

"""Array forms of the state machines, against the plain ones on random graphs."""

from __future__ import annotations

import random

import numpy as np
import pytest

from crowddedup.operators import local


def graph(seed: int, n: int = 40, share: float = 0.3, scores: int = 12) -> tuple[list, list, dict, dict]:
    r = random.Random(seed)
    ids = sorted(r.sample(range(-500, 5000), n))
    pairs = [(x, y) for i, x in enumerate(ids) for y in ids[i + 1 :] if r.random() < share]
    same = {v: r.randrange(6) for v in ids}
    answers = {p: (sum(r.random() < (0.8 if same[p[0]] == same[p[1]] else 0.15) for _ in range(3)), 3) for p in pairs}
    return ids, pairs, {p: 0.3 + r.randrange(scores) / 17 for p in pairs}, answers


def columns(pairs, *more):
    return [np.array([p[i] for p in pairs]) for i in (0, 1)] + [np.array([m[p] for p in pairs]) for m in more]


@pytest.mark.parametrize("seed", range(8))
@pytest.mark.parametrize(("scan", "k_policy"), [("max", "eps"), ("first_break", "eps"), ("max", "all")])
def test_pivot_batches_in_arrays(seed, scan, k_policy):
    ids, pairs, scores, answers = graph(seed)
    book = local.Book(scores, answers)
    cid, history = local.pivot([], book, ids, 0.1 + 0.1 * (seed % 3), scan, k_policy)
    lo, hi = columns(pairs)
    yes = np.array([2 * answers[p][0] > 3 for p in pairs])
    mine, asked, batches = local.pivot_arrays(lo, hi, yes, 0.1 + 0.1 * (seed % 3), scan, k_policy)
    # a record whose pairs were all asked of others is its own
    assert mine == {v: cid.get(v, v) for p in pairs for v in p}
    assert batches == history and {p: n for p, n in zip(pairs, asked.tolist(), strict=True) if n} == book.asked


@pytest.mark.parametrize("seed", range(12))
@pytest.mark.parametrize("share", [0.1, 0.5, 0.95])
def test_free_operations_in_arrays(seed, share):
    ids, pairs, scores, answers = graph(seed, 30, share)
    r = random.Random(seed)
    known = {p: 1 for p in pairs if r.random() < (1.0 if seed % 2 else 0.7)}
    cid = {v: r.randrange(1 + seed % 5 * 3) for v in ids}
    refiner = local.Refiner(cid, local.Book(scores, answers, known))
    refiner.free()
    a, b = columns(pairs)
    fc = np.array([answers[p][0] / 3 if p in known else np.nan for p in pairs])
    assert local.FreeBlock(cid, a, b, fc).free() == refiner.cid


@pytest.mark.parametrize("seed", range(12))
def test_deduction_by_record_in_arrays(seed):
    ids, pairs, scores, answers = graph(seed, share=0.1 + 0.05 * seed)
    ids = sorted({v for p in pairs for v in p})
    book = local.Book(scores, answers)
    cid = local.smallest_names(local.transitive_by_node(ids, book))
    a, b, f = columns(pairs, scores)
    mine, asked = local.transitive_by_node_arrays(a, b, f, np.array([2 * answers[p][0] > 3 for p in pairs]))
    assert mine == cid and {p: n for p, n in zip(pairs, asked.tolist(), strict=True) if n} == book.asked


@pytest.mark.parametrize("seed", range(12))
@pytest.mark.parametrize("scores", [3, 40])
def test_rescoring_batches_in_arrays(seed, scores):
    ids, pairs, f, answers = graph(seed, scores=scores)
    pairs = random.Random(seed).sample(pairs, len(pairs))
    limit = [0, 7, 61, 10_000][seed % 4]
    book = local.Book(f, answers)
    local.budgeted_rescoring(ids, book, limit, batch=9)
    a, b, s = columns(pairs, f)
    asked = local.rescoring_batches(a, b, s, np.array([answers[p][0] / 3 for p in pairs]), limit, batch=9)
    assert {p: n for p, n in zip(pairs, asked.tolist(), strict=True) if n} == book.asked


@pytest.mark.parametrize("seed", range(12))
@pytest.mark.parametrize("mode", ["algorithm", "prose", "sequential"])
def test_refinement_in_arrays(seed, mode):
    ids, pairs, scores, answers = graph(seed, 30, 0.05 + 0.07 * seed, scores=[4, 40][seed % 2])
    book = local.Book(scores, answers)
    cid, _ = local.pivot(ids, book, ids, 0.2)
    a, b, f = columns(pairs, scores)
    order = np.array(ids)
    fc, asked = (np.array(v) for v in ([answers[p][0] / 3 for p in pairs], [book.asked.get(p, 0) for p in pairs]))
    low = local.smallest_names(cid)
    block = local.RefineBlock(order, np.array([low[v] for v in ids]), np.searchsorted(order, a), np.searchsorted(order, b), f, fc, asked)
    if mode == "sequential":
        want, history, mine = local.refine_sequential(cid, book), [], block.sequential() or []
    else:
        (want, history), mine = local.refine_batched(cid, book, 1 + seed % 3, stop=mode), block.batched(1 + seed % 3, mode)
    assert dict(zip(ids, order[block.cid].tolist(), strict=True)) == want
    assert {p: n for p, n in zip(pairs, block.asked.tolist(), strict=True) if n} == book.asked
    assert [{k: pytest.approx(v) for k, v in h.items()} for h in history] == mine


def test_large_clusters_keep_their_sums():
    """Clusters whose sums are kept are carried through answers, merges and splits as if they were added up anew."""
    ids, pairs, scores, answers = graph(3, 60, 0.95)
    book = local.Book(scores, answers)
    cid = {v: ids[0] if i < 30 else v for i, v in enumerate(ids)}
    a, b, f = columns(pairs, scores)
    order = np.array(ids)
    block = local.RefineBlock(order, np.array([cid[v] for v in ids]), np.searchsorted(order, a), np.searchsorted(order, b), f, np.array([answers[p][0] / 3 for p in pairs]), np.zeros(len(pairs), np.int64))
    block.sequential()
    assert dict(zip(ids, order[block.cid].tolist(), strict=True)) == local.refine_sequential(cid, book)
    assert {p: n for p, n in zip(pairs, block.asked.tolist(), strict=True) if n} == book.asked

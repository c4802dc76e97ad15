"""The language model as a whole: its scores by brute force, its probabilities, and other layouts of one table."""

from __future__ import annotations

import random
import zlib
from collections import Counter

import numpy as np
import pytest

from crowddedup.llm import hmm
from crowddedup.llm.hmm import HmmSettings


def corpus(spark, n=150):
    rng = random.Random(4)
    word = lambda k: f"w{min(int(rng.expovariate(0.15)), 60)}" if k else f"Rare{rng.randrange(300)}"
    rows = [(i, " ".join(word(rng.random() < 0.8) for _ in range(rng.randint(1, 90)))) for i in range(n)]
    rows += [(n, None), (n + 1, ""), (7, rows[7][1]), (None, "w1 w2 only here"), (n + 2, "Ünï \x0b cöde\tw1  w2")]
    return rows, spark.createDataFrame(rows, "doc_id bigint, text string")


HOW = HmmSettings(states=3, head=12, lookup=40, passes=1, start_documents=40, start_passes=4, segment=16)


def token_hash(token: bytes) -> int:
    if token == hmm.END:
        return int(np.int64(np.uint64(hmm.END_HASH).view(np.int64)))
    return int(hmm.hashed_tokens([token.decode()])[0][0])


def test_scores_by_brute_force(spark):
    rows, df = corpus(spark)
    fitted, encoded = hmm.fit(df, HOW)
    got = hmm.likelihoods(encoded, fitted).collect()
    w, m = fitted.words, fitted.model
    train = Counter(t for d, x in rows if d is None or zlib.crc32(str(d).encode()) % 10 for t in hmm.tokens(x))
    assert w.total == sum(train.values()) and w.distinct == len(train)
    head = {int(h): i for i, h in enumerate(w.tokens[: w.n_head])}
    packs = hmm._packs(HOW.states)
    table = {r.token: (r.n, np.array([[r[c] for c in packs]])) for r in fitted.tail.collect()}
    # the table holds every training token outside the head, with its count
    assert {h: n for h, (n, _) in table.items()} == {token_hash(t): n for t, n in train.items() if token_hash(t) not in head}

    def emission(token: bytes) -> np.ndarray:
        h = token_hash(token)
        if h in head:
            return m.emit[head[h]].astype(float)
        n, packed = table.get(h, (0, np.zeros((1, len(packs)), np.int64)))
        return m.emit[-1].astype(float) * fitted.given_tail(np.array([n]), packed)[0]

    # in every state the emissions of all training tokens and of the place for unseen ones sum to one
    unseen = m.emit[-1].astype(float) * fitted.given_tail(np.zeros(1, np.int64), np.zeros((1, len(packs)), np.int64))[0]
    assert sum(emission(t) for t in train) + unseen == pytest.approx(np.ones(HOW.states), abs=1e-5)
    want = {}
    for d, text in rows:
        a, log = m.start, 0.0
        for k, t in enumerate(hmm.tokens(text)):
            a = (a if k == 0 else a @ m.move) * emission(t)
            log += np.log10(a.sum())
            a = a / a.sum()
        base = sum(np.log10((train[t] + 0.1) / (w.total + 0.1 * (w.distinct + 1))) for t in hmm.tokens(text))
        want[d] = (len(hmm.tokens(text)), sum(t in train for t in hmm.tokens(text)), base, log)
    assert len(got) == len(rows)
    for r in got:
        assert (r.n_tokens, r.n_known, r.base_score, r.score) == pytest.approx(want[r.doc_id])


def test_expected_counts_of_the_tail_add_up(spark):
    _, df = corpus(spark)
    fitted, _ = hmm.fit(df, HOW)
    w = fitted.words
    assert fitted.tail_sums.sum() == pytest.approx(w.tail_total, rel=0.01)
    # a state that says more of the tail says more of its tokens
    assert len(set(np.round(fitted.tail_sums, 3))) == HOW.states


def test_scores_do_not_depend_on_the_layout(spark):
    _, df = corpus(spark)
    score = lambda d: {r.doc_id: (r.base_score, r.score) for r in hmm.score(d, HOW).collect()}
    one, other = score(df.coalesce(1)), score(df.repartition(7))
    assert one.keys() == other.keys() and all(one[d] == pytest.approx(other[d], rel=1e-3) for d in one)


def test_starts_are_learnt_from_text_beginnings():
    rng = np.random.default_rng(5)
    # texts begin with symbol 0 and go on with others; their middle segments never begin with 0
    texts = [np.concatenate([[0], rng.integers(1, 5, 39)]).astype(np.int32) for _ in range(30)]
    rows, sizes, first = hmm._cut(texts, 8)
    assert first.sum() == 30 and len(first) == 150
    model = hmm.initial(5, HmmSettings(states=2), np.ones(5))
    start, _, seen, _ = hmm.expected_counts(model, rows, sizes, first)
    assert start.sum() == pytest.approx(30, rel=1e-4) and seen.sum() == pytest.approx(1200, rel=1e-4)


def test_sums_by_key_of_a_task():
    sums, want = hmm._Sums(most=50), Counter()
    rng, got = np.random.default_rng(1), Counter()
    for _ in range(40):
        k = rng.integers(0, 200, 17)
        want.update(k.tolist())
        if sums.add(*np.unique(k, return_counts=True)):
            keys, n = sums.take()
            got.update(dict(zip(keys.tolist(), n.tolist())))
    for keys, n in filter(None, [sums.take()]):
        got.update(dict(zip(keys.tolist(), n.tolist())))
    assert got == want and sums.take() is None

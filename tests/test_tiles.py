from __future__ import annotations

import random
from pathlib import Path

import numpy as np
import pytest
from conftest import CORRECT

from crowddedup import workloads
from crowddedup.operators import pruning, tiles


def made(spark, n: int, seed: int):
    """Near copies of all sizes, some rare and some very common tokens."""
    rng = random.Random(seed)
    rows = []
    for i in range(n):
        words = {f"w{int(rng.paretovariate(0.7)) % 5000}" for _ in range(rng.randint(0, 60))}
        for j in range(rng.choice((1, 1, 3))):
            rows.append((10 * i + j, sorted(w for w in words if j == 0 or rng.random() < 0.8)))
    return spark.createDataFrame(rows, "rid bigint, tokens array<string>")


def found(df):
    rows = [(r.a, r.b, r.f) for r in df.collect()]
    assert len(rows) == len(set(rows))
    return set(rows)


@pytest.mark.parametrize("tau", [0.0, 0.25, 0.6])
def test_many_blocks_equal_brute_force(spark, tau, monkeypatch):
    monkeypatch.setattr(tiles, "GROUP_BYTES", 1024)
    records = made(spark, 150, 3).repartition(3).persist()
    want = found(pruning.candidates_brute(records, tau))
    assert want and found(tiles.similar_pairs(records, tau, 2, block_bytes=12_000)) == want == found(tiles.similar_pairs(records, tau, 5))


def test_small_steps_and_verifications(spark, monkeypatch):
    records = made(spark, 60, 4).collect()
    h = {w: i * 2654435761 for i, w in enumerate(sorted({w for r in records for w in r.tokens}))}
    full = [r for r in records if r.tokens]
    n = np.array([len(r.tokens) for r in full])
    block = tiles.Block(np.array([r.rid for r in full]), n, np.concatenate(([0], np.cumsum(n))), np.array([h[w] for r in full for w in sorted(r.tokens, key=h.get)]))
    block = block.take(np.lexsort((block.rid, block.n)))
    pairs = lambda: {t for b in tiles.similar(block, block, 0.3) for t in zip(*(c.to_pylist() for c in b.columns), strict=True)}
    want = pairs()
    monkeypatch.setattr(tiles, "STEP", 50)
    monkeypatch.setattr(tiles, "PENDING", 3)
    assert want and pairs() == want


def test_numbers_of_hashes_that_differ_in_few_bits():
    toks = np.array([5 << 40, (5 << 40) + 1, 7, 5 << 40, 6, 7, -1, -2])
    ids = tiles._same(toks)
    assert all((ids[i] == ids[j]) == (toks[i] == toks[j]) for i in range(8) for j in range(8))


def test_another_seed_when_two_tokens_share_a_hash(spark, monkeypatch):
    real = tiles._vocabulary
    monkeypatch.setattr(tiles, "_vocabulary", lambda records, seed: real(records, seed) if seed else real(records, seed).selectExpr("h", "df", "lo", "hi + 1 AS hi"))
    assert tiles.write_sketch(made(spark, 20, 5))[1] == 1


def test_documents_are_not_copied_to_scratch(spark):
    root = Path(spark.conf.get("spark.checkpoint.dir").removeprefix("file://"))
    size = lambda folder: sum(p.stat().st_size for p in folder.rglob("*.parquet"))
    before = size(root) if root.exists() else 0
    workloads.sparse(spark, CORRECT)
    given = Path(CORRECT, "documents.parquet")
    assert size(root) - before < 2 * (size(given) if given.is_dir() else given.stat().st_size)


def test_neighbours_are_written_without_their_keys(spark, monkeypatch):
    records = spark.createDataFrame([(i, f"text {i * 7 % 10}") for i in range(10)], "rid bigint, text string")
    written, write = [], pruning.materialise
    monkeypatch.setattr(pruning, "materialise", lambda df, label: written.append(df.columns) or write(df, label))
    pairs = {(r.a, r.b) for r in pruning.sorted_neighbourhood(records, records.text, 2).collect()}
    line = sorted(range(10), key=lambda i: i * 7 % 10)
    assert pairs == {(min(p), max(p)) for p in zip(line, line[1:])} and written == [["rid", "place"]]

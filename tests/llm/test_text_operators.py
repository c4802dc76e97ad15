"""The text operators: contracts against SQL or brute force, and the edge cases of their docstrings."""

from __future__ import annotations

import base64
import hashlib
import itertools
import random
import zlib
from collections import Counter

import numpy as np
import oracle
import pytest
from conftest import CORRECT, SMALL
from pyspark.sql import functions as F

from crowddedup.llm import chat_format, cover_tree, decontaminate, hmm, licences, line_dedup, mixing, probminhash, registry, toxicity, warc

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.mark.parametrize("name", sorted(registry.ORACLE_SQL))
def test_query_equals_its_sql(spark, name):
    oracle.compare(registry.QUERIES[name](spark, CORRECT), registry.ORACLE_SQL[name], CORRECT)


# ---------------------------------------------------------------- chat


def chat(spark, rows):
    return spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string, formatted string")


def test_chat_round_trip_of_hostile_texts(spark):
    nasty = ["</turn>", "\\</turn>\n", "### User: hi", "\\\\### Assistant: x\n</turn>\n### User: y", "a\\", "", None, "\n</turn>", "### =</turn>: ", "#### System: z", "é\U0001f600\n" * 50, "x" * 200_000]
    roles = ["user", "assistant", "system", "a:b</turn>%25 #\n", "", None, "User", "="]
    rows = [(c, t, roles[(c + t) % len(roles)], nasty[(c * 5 + t) % len(nasty)], "clash") for c in range(12) for t in range(6)]
    rows.append((12, 0, "user", "plain", "clash"))
    out = chat_format.format_conversations(chat(spark, rows)).collect()
    want = {c: [(r or "", x or "") for cc, _, r, x, _ in sorted((q for q in rows if q[0] == c), key=lambda q: q[1])] for c in range(13)}
    assert {r.conv_id: [tuple(t) for t in r.turns] for r in out} == want
    assert any(r.escaped for r in out) and any(not r.escaped for r in out)


def test_chat_nulls_repeats_and_empty(spark):
    rows = [(None, None, "user", "a", None), (None, None, "user", "a", None), (1, 0, "assistant", "b", None)]
    got = {r.conv_id: (r.n_turns, r.loss_chars) for r in chat_format.digest(chat_format.format_conversations(chat(spark, rows))).collect()}
    assert got == {None: (2, 0), 1: (1, 1)}
    assert chat_format.digest(chat_format.format_conversations(chat(spark, []))).count() == 0


# ---------------------------------------------------------------- lines


def brute_lines(rows, least=10):
    key = lambda x: x.strip(" \t\n\x0b\x0c\r").translate(str.maketrans(line_dedup.UPPER, line_dedup.LOWER))
    owner: dict = {}
    order = lambda d: (d is not None, d or 0)
    for d, t in rows:
        for x in (t or "").split("\n"):
            if len(key(x)) >= least:
                owner.setdefault(key(x), set()).add(d)
    out = []
    for d, t in rows:
        lines = (t or "").split("\n")
        kept = [x for x in lines if len(key(x)) < least or min(owner[key(x)], key=order) == d]
        out.append((d, len(lines), len(lines) - len(kept), "\n".join(kept)))
    return sorted(out, key=repr)


def test_lines_against_brute_force(spark):
    rng = random.Random(2)
    pool = ["Some repeated line here", "  some REPEATED line HERE\t", "ÉCLAIR repeated line", "éclair repeated line", "short", "", "another long line to repeat", "x" * 5000]
    rows = [(i, "\n".join(rng.choice(pool) for _ in range(rng.randint(1, 6)))) for i in range(40)] + [(50, None), (51, ""), (None, pool[0]), (7, pool[6])]
    df = spark.createDataFrame([(d, t, "kept") for d, t in rows], "doc_id bigint, text string, _lost string").drop("_lost")
    for batches, fan_in in ((1, 2), (5, 2), (4, 3)):
        got = line_dedup.dedup_lines(df, n_batches=batches, fan_in=fan_in)
        assert sorted(((r.doc_id, r.n_lines, r.n_dropped, r.kept_text) for r in got.collect()), key=repr) == brute_lines(rows)
    assert line_dedup.dedup_lines(df.where("false")).count() == 0


# ---------------------------------------------------------------- archives


def test_archives_round_trip(spark):
    long = "é<p>" * 700_000
    rows = [(1, "http://a b\r\nX: y", "same"), (2, None, "same"), (3, "u", long), (4, "u", None), (5, "u", ""), (6, "u", long), (None, "u", "same"), (2, None, "same"), (9, "v", "WARC/1.1\r\n\r\n")]
    pages = spark.createDataFrame([(*r, 0) for r in rows], "page_id bigint, url string, html string, record_type int")
    manifest = warc.write_archives(warc.assign_types(pages))
    chunks = warc.read_archives(manifest, chunk=1 << 16)
    whole: dict = {}
    for r in chunks.orderBy("archive", "record_no", "chunk_no").collect():
        assert len(r.data) <= 1 << 16
        whole.setdefault((r.archive, r.record_no, r.record_id, r.record_type), []).append(bytes(r.data))
    texts = {k[2]: b"".join(v).decode() for k, v in whole.items() if k[3] == "response"}
    assert texts == {"urn:page:1": "same", "urn:page:3": long, "urn:page:4": "", "urn:page:9": "WARC/1.1\r\n\r\n"}
    got = sorted((tuple(r) for r in warc.digest(chunks).collect()), key=repr)
    sha = lambda t: base64.b32encode(hashlib.sha1(t.encode()).digest()).decode()
    first = {"same": 1, long: 3, "": 4, "WARC/1.1\r\n\r\n": 9}
    seen, want = set(), []
    for p, _, t in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0)):
        t = t or ""
        own = t not in seen
        seen.add(t)
        want.append((p, len(t.encode()), sha(t), "response" if own else "revisit", None if own else first[t]))
    assert got == sorted(want, key=repr)
    assert len({r.archive for r in chunks.select("archive").collect()}) == manifest.where("records > 0").count()
    assert warc.round_trip(spark, pages.where("false")).count() == 0
    assert warc.round_trip(spark, pages, min_revisit_bytes=100).where("record_type = 'revisit'").count() == 1


# ---------------------------------------------------------------- toxicity


def test_toxicity_on_held_out_labels(spark):
    rows = {r.doc_id: r for r in registry.QUERIES["op4_toxicity"](spark, CORRECT).collect()}
    docs = {r.doc_id for r in spark.read.parquet(f"{CORRECT}/documents.parquet").select("doc_id").collect()}
    assert rows.keys() == docs and all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.7) for r in rows.values())
    assert all(r.held_out == (zlib.crc32(str(d).encode()) % 3 == 1) for d, r in rows.items())
    held = [(rows[r.doc_id].score, r.toxic) for r in spark.read.parquet(f"{CORRECT}/labels.parquet").collect() if rows[r.doc_id].held_out]
    pos, neg = [s for s, t in held if t], [s for s, t in held if not t]
    auc = np.mean([(p > n) + 0.5 * (p == n) for p in pos for n in neg])
    assert auc > 0.85 and np.mean([n < 0.7 for n in neg]) > 0.97


def test_toxicity_learns_no_held_out_label_and_handles_edges(spark):
    docs = spark.createDataFrame([(i, f"w{i % 5} " + ("awful slur " if i % 4 == 0 else "calm words "), "en", "s", 1) for i in range(400)] + [(None, None, None, None, None), (900, "", "x", "y", 0)], DOCS)
    labels = spark.createDataFrame([(i, int(i % 4 == 0), 1) for i in range(0, 400, 2)], "doc_id bigint, toxic int, text int")
    model = toxicity.train(docs, labels)
    flipped = labels.withColumn("toxic", F.when(toxicity.held_out(F.col("doc_id")), 1 - F.col("toxic")).otherwise(F.col("toxic")))
    assert toxicity.train(docs, flipped) == model and {"awful", "slur"} <= model.weights.keys()
    got = {r.doc_id: r.predicted for r in toxicity.digest(docs, model).collect()}
    assert all(got[i] == (i % 4 == 0) for i in range(400)) and got[900] == got[None] == 0
    none = toxicity.train(docs, labels.where("false"))
    assert toxicity.digest(docs.where("false"), none).count() == 0 and toxicity.digest(docs, none).count() == 402


def test_non_negative_risk_recovers_a_separating_word():
    rng = np.random.default_rng(0)
    x = lambda n, p: (rng.random((n, 6)) < p).astype(float)
    toxic = lambda n: np.column_stack([np.ones(n), x(n, 0.3)])
    clean = lambda n: np.column_stack([np.zeros(n), x(n, 0.3)])
    w, b = toxicity.fit_nnpu(toxic(80), np.vstack([toxic(30), clean(270)]), 0.1)
    assert w[0] > 2 * np.abs(w[1:]).max() and b < 0


# ---------------------------------------------------------------- benchmark items


def brute_distance(item, text):
    row = np.zeros(len(text) + 1, int)
    for i, c in enumerate(item, 1):
        new = [i]
        for j, t in enumerate(text, 1):
            new.append(min(row[j - 1] + (c != t), row[j] + 1, new[-1] + 1))
        row = np.array(new)
    return int(row.min())


def test_decontamination_against_full_alignment(spark):
    rng = random.Random(5)
    word = lambda: "".join(rng.choice("abcde") for _ in range(rng.randint(1, 7)))
    items = [(i, " ".join(word() for _ in range(rng.randint(3, 14)))) for i in range(8)] + [(8, None), (9, " !! "), (None, "null id item words"), (0, "again an item of id zero")]
    texts = []
    for k in range(60):
        body = " ".join(word() for _ in range(rng.randint(0, 30)))
        if k % 2:
            it = list(rng.choice(items[:8])[1])
            for _ in range(rng.randint(0, max(1, len(it) // 7))):
                it[rng.randrange(len(it))] = rng.choice(["", "z", "ab"])
            cut = rng.randint(0, len(body))
            body = body[:cut] + " " + "".join(it).upper() + ". " + body[cut:]
        texts.append((k, body))
    texts += [(60, None), (61, ""), (62, "Ünïcode İ " * 3)]
    docs = spark.createDataFrame([(k, t, 1) for k, t in texts], "doc_id bigint, text string, item_id int")
    bench = spark.createDataFrame(items, "item_id bigint, text string")
    form = lambda t: decontaminate.normalised(t or "")[0]
    for block in (2_000_000, 60):
        got = {r.doc_id: {m.item_id for m in r.matches} for r in decontaminate.find_matches(docs, bench, 0.12, block_chars=block).collect()}
        for k, t in texts:
            want = {i for i, x in items if len(form(x)) and brute_distance(form(x), form(t)) <= int(0.12 * len(form(x)))}
            assert got[k] == want, (k, got[k], want)


def test_decontamination_spans(spark):
    bench = spark.createDataFrame([(1, "The quick brown fox, jumps over the lazy dog again and again")], "item_id bigint, text string")
    docs = spark.createDataFrame([(1, "Intro!  the QUICK brown fox jumps -- over the lazy hog again and again. Outro"), (2, "clean")], "doc_id bigint, text string")
    hit = {r.doc_id: r.matches for r in decontaminate.find_matches(docs, bench).collect()}
    text = docs.first().text
    assert not hit[2] and text[hit[1][0].start : hit[1][0].stop].lower().startswith("the quick") and text[: hit[1][0].stop].endswith("again")
    assert decontaminate.find_matches(docs.where("false"), bench).count() == 0


def test_planted_items_are_found(spark):
    rows = {r.doc_id: set(r.item_ids) for r in registry.QUERIES["op5_decontaminate"](spark, CORRECT).collect()}
    items = {r.item_id: r.text for r in spark.read.parquet(f"{CORRECT}/benchmark.parquet").collect()}
    for r in spark.read.parquet(f"{CORRECT}/documents.parquet").collect():
        assert {i for i, t in items.items() if t in (r.text or "")} <= rows[r.doc_id]
    assert np.mean([bool(v) for v in rows.values()]) < 0.1


# ---------------------------------------------------------------- licences


def test_licences(spark):
    marks = {"apache-2.0": "Licensed under the Apache License", "gpl-3.0": "GNU General Public License, version 3", "mit": "Released under the MIT", "cc-by-nc-4.0": "CC BY-NC 4.0", "reserved": "All rights reserved"}
    got = {r.doc_id: set(r.families) for r in registry.QUERIES["op6_licences"](spark, CORRECT).collect()}
    for r in spark.read.parquet(f"{CORRECT}/documents.parquet").collect():
        assert got[r.doc_id] == {f for f, m in marks.items() if m in (r.text or "")}
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    model = licences.train(docs)
    rows = [(1, None), (2, ""), (3, "prose\nLicensed under the Frobnicator Licence, version 9.\nmore"), (4, "// (c) 2020 X. Released under the MIT License\nLicensed under CC BY 4.0."), (4, "All rights reserved.")]
    out = licences.digest(licences.scan(spark.createDataFrame(rows, "doc_id bigint, text string"), model)).collect()
    assert sorted((r.doc_id, tuple(r.families)) for r in out) == [(1, ()), (2, ()), (3, ()), (4, ("cc-by-4.0", "mit")), (4, ("reserved",))]
    assert next(r.n_unknown for r in out if r.doc_id == 3) == 1
    assert licences.scan(docs.where("false"), model).count() == 0


# ---------------------------------------------------------------- search


def test_search_with_ties_and_bad_vectors(spark):
    rng = random.Random(8)
    vec = lambda: [round(rng.uniform(-2, 2), 1) for _ in range(5)]
    rows = [(i, vec()) for i in range(0, 300)] + [(300, None), (301, [1.0, None, 0.0, 0.0, 0.0]), (302, [float("nan")] * 5), (303, [float("inf")] * 5), (304, vec()[:3]), (0, vec()), (305, [])]
    rows += [(i, rows[0][1]) for i in range(400, 420)]
    df = spark.createDataFrame([(i, v, 1) for i, v in rows], "vec_id bigint, embedding array<double>, score int")
    good = [(i, [int(np.floor(1024 * x)) for x in v]) for i, v in rows if v is not None and all(x is not None and np.isfinite(x) for x in v)]
    query = F.col("id") % 50 == 0
    got: dict = {}
    for r in cover_tree.top_k(df, query, block_rows=64, group_rows=5).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.score, r.vec_id))
    for q in {i for i, _ in good if i % 50 == 0}:
        every = sorted((-sum(a * b for a, b in zip(v, w, strict=False)), i) for qi, v in good if qi == q for i, w in good if i != q)[:10]
        assert sorted(got[q]) == [(k, -s, i) for k, (s, i) in enumerate(every, 1)]
    assert cover_tree.top_k(df.where("false"), query).count() == 0
    assert cover_tree.top_k(df.where("vec_id IN (100, 7)"), query).count() == 1


def test_search_beyond_exact_doubles(spark):
    rows = [(0, [1e6, 1.0]), (1, [1e6, 2.0]), (2, [1e6, 3.0]), (3, [-1e6, 0.0])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    got = [(r.vec_id, r.score) for r in cover_tree.top_k(df, F.col("id") == 0).orderBy("rank").collect()]
    whole = {i: [int(np.floor(1024 * x)) for x in v] for i, v in rows}
    assert got == [(i, sum(a * b for a, b in zip(whole[0], whole[i], strict=True))) for i in (2, 1, 3)]


def test_search_with_one_large_component_among_many_queries(spark):
    rng = random.Random(3)
    rows = [(i, [round(rng.uniform(-2, 2), 1) for _ in range(3)]) for i in range(240)]
    for i in range(40, 60):
        rows[i] = (i, [1.5, -0.5, 1.0])
    rows[20], rows[22], rows[10] = (20, [0.0] * 3), (22, [0.0] * 3), (10, [1e10, 0.3, -0.7])
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    whole = {i: [int(np.floor(1024 * x)) for x in v] for i, v in rows}
    got: dict = {}
    for r in cover_tree.top_k(df, F.col("id") % 2 == 0, block_rows=64).collect():
        got.setdefault(r.query_id, []).append((r["rank"], r.score, r.vec_id))
    for q in range(0, 240, 2):
        every = sorted((-sum(a * b for a, b in zip(whole[q], v, strict=True)), i) for i, v in whole.items() if i != q)[:10]
        assert sorted(got.get(q, [])) == [(k, -s, i) for k, (s, i) in enumerate(every, 1)]


def test_search_whose_squares_overflow():
    points = np.zeros((100, 2))
    points[:, 0] = np.arange(100)
    points[7] = 1e200
    group = cover_tree.Group(np.arange(100), points, 3)
    group.search(np.arange(100, 200), points, cover_tree._one_leaf(points), cover_tree._in_integers(points, points))
    whole = [[int(x) for x in p] for p in points.tolist()]
    for q, kept in zip(whole, group.best, strict=True):
        every = sorted(((sum(a * b for a, b in zip(q, w, strict=True)), -100 - i) for i, w in enumerate(whole)), reverse=True)[:3]
        assert sorted(kept, reverse=True) == every


# ---------------------------------------------------------------- near duplicates


def plain_shingles(text, k=5):
    w = "".join(c.lower() if c.isalnum() or ord(c) > 127 else " " for c in text or "").split()
    return Counter(tuple(w[i : i + k]) for i in range(len(w) - k + 1)) if len(w) > k else Counter([tuple(w)] if w else [])


def plain_similarity(x, y):
    if not x or not y:
        return float(len(x) == len(y))
    keys = x.keys() | y.keys()
    return sum(1 / sum(max(x[e] / x[d], y[e] / y[d]) for e in keys) for d in x.keys() & y.keys())


def brute_classes(rows):
    sets = {d: plain_shingles(t) for d, t in rows}
    label = {d: d for d in sets}
    for a, b in itertools.combinations(sorted(sets), 2):
        if label[a] != label[b] and plain_similarity(sets[a], sets[b]) >= 0.8:
            low, high = sorted((label[a], label[b]))
            label = {d: low if c == high else c for d, c in label.items()}
    return label


def test_near_duplicates_against_brute_force(spark):
    rng = random.Random(3)
    word = lambda: rng.choice(["alpha", "beta", "gamma", "delta", "É", "x1", "omega", "pi"]) + str(rng.randrange(40))
    rows, n = [], 0
    for _ in range(12):
        base = [word() for _ in range(rng.randint(30, 80))]
        for _ in range(6):
            copy = base[:]
            for _ in range(rng.choice([0, 0, 1, 1, 2])):
                copy[rng.randrange(len(copy))] = word()
            rows.append((n, " ".join(copy).upper() if n % 3 else ", ".join(copy)))
            n += 1
    rows += [(n, None), (n + 1, ""), (n + 2, "one two"), (n + 3, "One  two!"), (n + 4, "one two three four five six " * 4000), (n + 5, "Z")]
    df = spark.createDataFrame([(d, t, 0) for d, t in rows] + [(0, rows[0][1], 0), (None, "x", 0)], "doc_id bigint, text string, class_id int")
    got = probminhash.near_duplicate_classes(df)
    pairs = {(r.doc_id, r.class_id) for r in got.collect()}
    assert pairs == set(brute_classes(rows).items())
    assert probminhash.near_duplicate_classes(df.where("false")).count() == 0


def test_registers_estimate_the_probability_jaccard():
    rng = np.random.default_rng(1)
    x, y = {int(k): int(c) for k, c in zip(rng.integers(0, 60, 40), rng.integers(1, 5, 40))}, {int(k): int(c) for k, c in zip(rng.integers(0, 60, 40), rng.integers(1, 5, 40))}
    row = np.array([0] * len(x) + [1] * len(y))
    h = probminhash.mix64(np.array([*x, *y], np.uint64) + np.uint64(77))
    w = np.array([*x.values(), *y.values()], float)
    v = probminhash.prob_minhash(row, h, w, 2, 4000)
    exact = plain_similarity(Counter(x), Counter(y))
    order = lambda m: (np.sort(h[m]), w[m][np.argsort(h[m])])
    assert probminhash.probability_jaccard(*order(row == 0), *order(row == 1)) == pytest.approx(exact)
    assert (v[0] == v[1]).mean() == pytest.approx(exact, abs=0.03)


def test_group_of_near_copies_with_doubtful_members(spark):
    rng = random.Random(9)
    base = [f"w{rng.randrange(10**6)}" for _ in range(120)]
    rows = []
    for i in range(150):
        copy = base[:]
        for _ in range(rng.randint(0, 12)):
            copy[rng.randrange(len(copy))] = f"v{rng.randrange(10**6)}"
        rows.append((i, " ".join(copy)))
    got = {r.doc_id: r.class_id for r in probminhash.near_duplicate_classes(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    want = brute_classes(rows)
    assert sum(got[d] != want[d] for d in want) <= 1


# ---------------------------------------------------------------- mixing


def test_mixing_targets_and_edges(spark):
    rows = [(i, "a b c " * (i % 7), "en", ["s1", "s2", "s3", "big", None][min(i % 9, 4)], 0) for i in range(900)] + [(2000, None, "x", "empty", 0), (5, "dup dup", "x", "s1", 0), (5, "dup dup", "x", "s1", 0), (None, "n n", "x", "s1", 0)]
    df = spark.createDataFrame(rows, DOCS)
    out = mixing.mix(df).collect()
    assert len(out) == len(rows)
    size = lambda t: len((t or "").split())
    assert sum(r["size"] for r in out) == sum(size(r[1]) for r in rows)
    by: dict = {}
    for r in out:
        s = by.setdefault(r.source, [r.source_size, r.target, 0])
        s[2] += r.copies * r["size"]
        assert r.copies <= 2
    total = sum(s[0] for s in by.values())
    assert sum(s[1] for s in by.values()) == pytest.approx(1.5 * total) and all(s[1] <= 2 * s[0] + 1e-9 for s in by.values())
    assert all(abs(s[2] - s[1]) <= 0.15 * s[1] + 20 for s in by.values())
    assert mixing.emit(mixing.mix(df)).count() == sum(r.copies for r in out)
    assert mixing.mix(df.where("false")).count() == 0


# ---------------------------------------------------------------- language model


def test_language_model_counts_and_gain(spark):
    rows = registry.QUERIES["op10_hmm"](spark, CORRECT).collect()
    docs = {r.doc_id: hmm.tokens(r.text) for r in spark.read.parquet(f"{CORRECT}/documents.parquet").collect()}
    c = Counter(t for d, ts in docs.items() if zlib.crc32(str(d).encode()) % 10 for t in ts)
    n, v = sum(c.values()), len(c)
    for r in rows:
        ts = docs[r.doc_id]
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(ts), sum(t in c for t in ts), n)
        assert r.base_score == pytest.approx(sum(np.log10((c[t] + 0.1) / (n + 0.1 * (v + 1))) for t in ts))
    held = [r for r in rows if r.held_out]
    assert len(rows) == len(docs) and sum(r.score for r in held) > sum(r.base_score for r in held)
    assert np.mean([r.score > r.base_score for r in held]) > 0.9


def small_model(rng, size, states):
    d = lambda *s: rng.dirichlet(np.ones(s[-1]), s[:-1])
    return hmm.Model(d(states), d(states, states), d(states, size).T.copy())


def test_forward_equals_summing_over_paths():
    rng = np.random.default_rng(2)
    m = small_model(rng, 5, 3)
    texts = [rng.integers(0, 5, k).astype(np.int32) for k in (1, 4, 6)]
    got = hmm.forward_logs(m, texts)
    for t, g in zip(texts, got, strict=True):
        total = sum(
            m.start[p[0]] * m.emit[t[0], p[0]] * np.prod([m.move[p[i - 1], p[i]] * m.emit[t[i], p[i]] for i in range(1, len(t))])
            for p in itertools.product(range(3), repeat=len(t))
        )
        assert g == pytest.approx(np.log10(total))


def test_baum_welch_never_lowers_the_likelihood():
    rng = np.random.default_rng(3)
    texts = [rng.integers(0, 6, 40).astype(np.int32) for _ in range(20)]
    m, last = small_model(rng, 6, 3), -np.inf
    for _ in range(8):
        rows, sizes = hmm._segments(texts, 64)
        start, move, seen, log = hmm.expected_counts(m, rows, sizes)
        assert seen.sum() == pytest.approx(800, rel=1e-3) and log >= last - 1e-3
        assert log == pytest.approx(hmm.forward_logs(m, texts).sum(), rel=1e-3)
        last, m = log, hmm.Model(start / start.sum(), move / move.sum(1, keepdims=True), seen / seen.sum(0))


def test_language_model_edges(spark):
    rows = [(i, f"the cat sat {i % 3} {'la ' * (i % 4)}") for i in range(60)] + [(100, None), (101, ""), (5, "the cat"), (None, "the dog"), (102, "une fois " * 3000)]
    df = spark.createDataFrame([(d, t, 1.0) for d, t in rows], "doc_id bigint, text string, score double")
    how = hmm.HmmSettings(states=2, head=4, lookup=6, passes=1, start_passes=2)
    out = hmm.score(df, how).collect()
    assert len(out) == len(rows) and all(np.isfinite(r.score) and np.isfinite(r.base_score) for r in out)
    assert hmm.score(df.where("false"), how).count() == 0

"""Tables whose further columns have the names that the operators use themselves, and tables from a shuffle."""

from __future__ import annotations

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

import corpus_pipeline
from crowddedup.llm import columns, decontaminate, licences, line_dedup, mixing, probminhash, toxicity, warc

CLASHES = ["kept_text", "n_lines", "n_dropped", "_lost", "lost", "lines", "kept", "doc", "text_hash", "_doc", "h1", "size", "copies", "copy", "rate", "target", "taken", "source_size", "_source"]
CLASHES += ["matches", "score", "SCORE_x", "licences", "rid", "class_id", "in0", "in1", "number", "a.b", "x`y", "col"]


@pytest.fixture(scope="module")
def docs(spark):
    """The small documents with a string column of every name in use; each holds its own name and the row's id."""
    rows = spark.read.parquet(f"{SMALL}/documents.parquet")
    for c in CLASHES:
        rows = rows.withColumn(c, F.concat(F.lit(f"{c}|"), F.col("doc_id")))
    return rows


def carried(out, docs, added):
    """The table's own columns come back, each under its name or, where an added column has it, with ``_in``."""
    names = columns.outer_names(docs.columns, added)
    assert out.columns[: len(names)] == names and out.columns[len(names) :] == added
    assert len({c.lower() for c in out.columns}) == len(out.columns)
    plain = [F.col(columns.quoted(n)).alias(f"c{i}") for i, n in enumerate(names) if docs.columns[i] in CLASHES]
    want = [f"{c}|" for c in docs.columns if c in CLASHES]
    for r in out.select("doc_id", *plain).limit(50).collect():
        assert [x for x in r[1:]] == [f"{w}{r.doc_id}" for w in want]


def test_operators_carry_columns_of_any_name(spark, docs):
    labels = spark.read.parquet(f"{SMALL}/labels.parquet")
    carried(line_dedup.dedup_lines(docs), docs, ["kept_text", "n_lines", "n_dropped"])
    mixed = mixing.mix(docs)
    carried(mixed, docs, ["size", "source_size", "target", "rate", "copies"])
    assert mixing.emit(mixed).columns[-1] == "copy" and mixing.emit(mixed).where("copy > copies").count() == 0
    carried(decontaminate.find_matches(docs, spark.read.parquet(f"{SMALL}/benchmark.parquet")), docs, ["matches"])
    carried(toxicity.score(docs, toxicity.train(docs, labels)), docs, ["score"])
    carried(licences.scan(docs, licences.train(docs, prose_documents=40, prose_passages=200, variants=5)), docs, ["licences"])
    assert probminhash.near_duplicate_classes(docs).count() == docs.count()


def test_clashing_columns_change_no_result(spark, docs):
    plain = spark.read.parquet(f"{SMALL}/documents.parquet")
    rows = lambda d: sorted(map(tuple, d.collect()), key=repr)
    assert rows(line_dedup.digest(line_dedup.dedup_lines(docs))) == rows(line_dedup.digest(line_dedup.dedup_lines(plain)))
    assert rows(mixing.digest(mixing.mix(docs))) == rows(mixing.digest(mixing.mix(plain)))


def test_stages_keep_columns_of_any_name(spark, docs, tmp_path):
    kept = docs
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, kept, SMALL).write.parquet(str(tmp_path / str(k)))
        out = spark.read.parquet(str(tmp_path / str(k)))
        if name != "mixing":
            assert out.columns == docs.columns
            assert out.where("size <> concat('size|', doc_id) OR score <> concat('score|', doc_id)").count() == 0
            kept = out
    added = ["copy", "size", "source_size", "target", "copies", "taken"]
    assert out.columns == [*columns.outer_names(docs.columns, added), *added]
    assert out.where("size_in <> concat('size|', doc_id) OR size < 0 OR copy > copies").count() == 0 and out.count() > 0


def test_lines_leave_no_run_behind(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    line_dedup.dedup_lines(docs).count()
    assert not [t.name for t in spark.catalog.listTables() if t.name.startswith("line_run_")]


def test_lines_of_texts_that_share_an_id(spark):
    line, other = "a line of more than ten", "another line that repeats"
    rows = [(1, line), (2, f"x\n{line}"), (2, f"{line}\ny\n{line}"), (2, f"x\n{line}"), (None, other), (None, f"{other}\nz"), (3, other)]
    got = line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    kept = sorted(((r.doc_id, r.kept_text, r.n_dropped) for r in got), key=repr)
    assert kept == sorted([(1, line, 0), (2, "x", 1), (2, "y", 2), (2, "x", 1), (None, other, 0), (None, f"{other}\nz", 0), (3, "", 1)], key=repr)


def test_archives_of_a_shuffled_table(spark):
    rows = [(i, f"u{i}", f"body {i % 7}") for i in range(300)]
    pages = spark.createDataFrame(rows, "page_id bigint, url string, html string").repartition(7)
    got = {r.page_id: r.refers_to for r in warc.round_trip(spark, pages).collect()}
    assert got == {i: None if i < 7 else i % 7 for i in range(300)}


def test_items_of_a_few_letters_are_not_looked_for(spark):
    docs = spark.createDataFrame([(1, "banana split and a longer benchmark item here")], "doc_id bigint, text string")
    bench = spark.createDataFrame([(1, "a"), (2, "a longer benchmark item")], "item_id bigint, text string")
    hits = lambda **k: [m.item_id for m in decontaminate.find_matches(docs, bench, **k).first().matches]
    assert set(hits(min_chars=decontaminate.ITEM_CHARS)) == {2} and set(hits()) == {1, 2}


def test_rows_of_one_id_stay_within_the_bounds_of_the_sample(spark):
    docs = spark.createDataFrame([(i % 3, f"text {i}") for i in range(90)], "doc_id bigint, text string")
    labels = spark.createDataFrame([(0, 1), (2, 0)], "doc_id bigint, toxic int")
    rows, _ = toxicity.training_rows(docs, labels, 5, 5, 5)
    assert rows.count() <= 5

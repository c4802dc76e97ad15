"""The pipeline's stages on a small scale: columns, effects, and equality with the operators."""

from __future__ import annotations

from collections import Counter

from conftest import CORRECT, SMALL
from pyspark.sql import functions as F

import corpus_pipeline
from crowddedup.llm import mixing, probminhash, toxicity


def test_stages_keep_columns_and_take_effect(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    columns, seen = docs.dtypes, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SMALL)
        out.write.parquet(str(tmp_path / name))
        out = spark.read.parquet(str(tmp_path / name))
        seen[name] = (docs, out)
        if name != "mixing":
            assert out.dtypes == columns
        docs = out
    before, after = seen["toxicity"]
    model = toxicity.train(before.select("doc_id", "text"), spark.read.parquet(f"{SMALL}/labels.parquet"))
    gone = before.join(after, "doc_id", "left_anti").select("doc_id")
    assert {r.doc_id for r in gone.collect()} == {r.doc_id for r in toxicity.digest(before, model).where("predicted = 1").collect()}
    before, after = seen["line_dedup"]
    assert before.count() == after.count() and after.where(F.length("text") != F.col("n_chars")).count() == before.where(F.length("text") != F.col("n_chars")).count()
    before, after = seen["near_duplicates"]
    assert after.count() == probminhash.near_duplicate_classes(before).select("class_id").distinct().count()
    before, after = seen["mixing"]
    assert after.count() == mixing.mix(before).agg(F.sum("copies")).first()[0] and after.where("taken > 2 * size").count() == 0


def test_last_stage_emits_the_copies_that_the_targets_ask_for(spark):
    """Three sources of 4,000 words: weights 5, 2, 1 and the cap give rates of 2, 5/3 and 5/6."""
    docs = spark.range(1200).select(F.col("id").alias("doc_id"), F.lit("w " * 10).alias("text"), F.element_at(F.array(*map(F.lit, "abc")), (F.col("id") % 3 + 1).cast("int")).alias("source"))
    out = corpus_pipeline.mix_sources(spark, docs, SMALL).collect()
    words, copies = Counter(), Counter((r.source, r.doc_id) for r in out)
    for r in out:
        words[r.source] += r.size
        assert 1 <= r.copy <= r.copies == copies[r.source, r.doc_id] and r.taken == r.copies * r.size
    assert len({(r.doc_id, r.copy) for r in out}) == len(out)
    target = {r.source: r.target for r in out}
    assert target == {"a": 8000, "b": 6666.666667, "c": 3333.333333} and words["a"] == 8000
    assert all(abs(words[s] - target[s]) < 400 for s in "bc")
    assert 0 < sum(s == "c" for s, _ in copies) < 400


def test_run_returns_the_last_stage(spark):
    rows = corpus_pipeline.run(spark, CORRECT)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "line_dedup", "near_duplicates", "decontamination", "mixing"]
    assert {"doc_id", "text", "size", "target", "copies", "taken"} <= set(rows.columns) and rows.count() > 500


def test_stages_on_empty_tables(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").where("false")
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, SMALL)
        assert out.count() == 0
        docs = out if name != "mixing" else docs

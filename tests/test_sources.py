"""Sources and sinks."""

from __future__ import annotations

import json

import pytest

from conftest import SMALL

from crowddedup import schemas, workloads
from crowddedup.crowd.answers import ReplayCrowd
from crowddedup.sources import records
from crowddedup.sources.answers import CrowdAnswers


def test_answer_files(spark, tmp_path):
    (tmp_path / "one.jsonl").write_text("\n".join(json.dumps({"a": i + 1, "b": i, "votes": [True] * i + [False]}) for i in range(50)))
    (tmp_path / "two.jsonl").write_text(json.dumps({"a": 100, "b": 101, "votes": []}) + "\n\n")
    spark.dataSource.register(CrowdAnswers)
    rows = {(r.a, r.b): (r.n_yes, r.n_votes) for r in spark.read.format("crowd_answers").load(str(tmp_path)).collect()}
    assert len(rows) == 51 and rows[3, 4] == (3, 4) and rows[100, 101] == (0, 0)


def test_typed_tables_round_trip(spark, tmp_path):
    df = spark.createDataFrame([(1, 2, 0.5, 1, 3, 1 / 3, 1), (1, 3, 0.7, 3, 3, 1.0, 2)], schemas.ASKED)
    records.write_typed(df, str(tmp_path / "asked"), "asked", "batch_no")
    assert records.read_typed(spark, str(tmp_path / "asked"), "asked").count() == 2
    crowd = ReplayCrowd.read(spark, str(tmp_path / "asked"))
    told = crowd.answer(spark.createDataFrame([(1, 2)], "a bigint, b bigint")).collect()
    assert {(r.a, r.fc) for r in told} == {(1, 1 / 3)}
    with pytest.raises(Exception, match="no answer for the pair 5, 6"):
        crowd.answer(spark.createDataFrame([(1, 2), (5, 6)], "a bigint, b bigint")).collect()
    records.write_candidates_bucketed(df.select("a", "b", "f"), "cand_bucketed", 4)
    assert spark.table("cand_bucketed").count() == 2
    spark.sql("DROP TABLE cand_bucketed")


def test_other_formats(spark, tmp_path):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").limit(20)
    source = records.RecordSource("doc_id", ("text",))
    want = {r.rid for r in source.records(docs).collect()}
    for kind in ("orc", "json"):
        docs.write.format(kind).mode("overwrite").save(str(tmp_path / kind))
        assert {r.rid for r in records.read_records(spark, str(tmp_path / kind), source, kind).collect()} == want
    docs.createOrReplaceTempView("some_docs")
    assert records.read_records(spark, "some_docs", source, "table").count() == len(want)
    assert workloads.page_records(spark, SMALL).where("text LIKE '%<%'").count() == 0

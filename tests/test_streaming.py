"""Vote streams: windows equal their batch form, pairs close by votes or time."""

from __future__ import annotations

import shutil

import pytest
from conftest import SMALL
from pyspark.sql import functions as F

from crowddedup.streaming import votes


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    path = tmp_path_factory.mktemp("events")
    spark.read.parquet(f"{SMALL}/events.parquet").repartitionByRange(5, "ts").write.mode("overwrite").parquet(str(path / "in"))
    yield str(path / "in")
    shutil.rmtree(path, ignore_errors=True)


def drained(df, name: str, mode: str = "append"):
    q = df.writeStream.outputMode(mode).format("memory").queryName(name).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return df.sparkSession.table(name)


@pytest.mark.parametrize("make", [votes.tumbling, votes.sliding])
def test_windows_equal_their_batch_form(spark, folder, make):
    table = spark.read.parquet(folder)
    stream = votes.read_vote_stream(spark, folder, table.schema, 31, 100)
    got = {tuple(r) for r in drained(make(stream), f"w_{make.__name__}", "complete").collect()}
    assert got == {tuple(r) for r in make(votes.as_votes(table, 31)).collect()}


def test_pairs_close_at_three_votes(spark, folder):
    table = spark.read.parquet(folder)
    stream = votes.read_vote_stream(spark, folder, table.schema, 31, 100)
    rows = drained(votes.close_pairs(stream), "closed").collect()
    assert rows and {r.reason for r in rows} <= {"votes", "timeout"}
    by_votes = [r for r in rows if r.reason == "votes"]
    assert all(r.n_votes == 3 and 0 <= r.n_yes <= 3 for r in by_votes) and len({r.pair for r in by_votes}) == len(by_votes)


def test_once_per_worker_and_sink(spark, folder, tmp_path):
    table = spark.read.parquet(folder)
    batch = votes.once_per_worker(votes.as_votes(table, 31))
    assert batch.count() == votes.as_votes(table, 31).select("worker", "pair").distinct().count()
    stream = votes.once_per_worker(votes.read_vote_stream(spark, folder, table.schema, 31, 100))
    sink = votes.upsert_answers(spark, str(tmp_path / "out"))
    q = stream.writeStream.foreachBatch(sink).option("checkpointLocation", str(tmp_path / "cp")).trigger(availableNow=True).start()
    q.awaitTermination(120)
    assert spark.read.parquet(str(tmp_path / "out")).count() > 0


def test_late_votes(spark):
    rows = [(i, i % 3, f"2024-01-01 {h:02d}:00:00") for i, h in enumerate([1, 5, 2, 6, 4])]
    v = spark.createDataFrame(rows, "event_id bigint, worker bigint, t string").select("event_id", "worker", F.lit(1).cast("bigint").alias("pair"), F.lit(True).alias("vote"), F.col("t").cast("timestamp").alias("answered_at"))
    for block in (2, 1000):
        assert [r.event_id for r in votes.late_votes(v, 3600, block).orderBy("event_id").collect()] == [2, 4]

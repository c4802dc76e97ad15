"""Votes that arrive over time: windows over them, and closing pairs when enough votes are in."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from crowddedup.crowd.answers import unit

VOTE = "event_id bigint, worker bigint, pair bigint, vote boolean, answered_at timestamp"
LATENESS = "1 hour"


def as_votes(events: DataFrame, n_pairs: int, err: float = 0.2, seed: int = 7) -> DataFrame:
    """Events as votes: the user is the worker, the event picks the pair; works on streams and tables."""
    yes = unit(seed, F.col("event_id") % n_pairs, F.col("user_id")) >= err
    return events.select("event_id", F.col("user_id").alias("worker"), (F.col("event_id") % n_pairs).alias("pair"), yes.alias("vote"), F.col("ts").cast("timestamp").alias("answered_at"))


def read_vote_stream(spark: SparkSession, folder: str, schema, n_pairs: int, files_per_trigger: int = 1) -> DataFrame:
    events = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return as_votes(events, n_pairs)


def _counted(votes: DataFrame, window: Column, *by: str) -> DataFrame:
    rows = votes.groupBy(window.alias("w"), *by).agg(F.count("*").alias("n_votes"), F.count_if("vote").alias("n_yes"))
    return rows.select(F.col("w.start").alias("from_ts"), F.col("w.end").alias("to_ts"), *by, "n_votes", "n_yes")


def _watermarked(votes: DataFrame) -> DataFrame:
    return votes.withWatermark("answered_at", LATENESS) if votes.isStreaming else votes


def tumbling(votes: DataFrame, length: str = "1 day") -> DataFrame:
    return _counted(_watermarked(votes), F.window("answered_at", length))


def sliding(votes: DataFrame, length: str = "2 days", slide: str = "1 day") -> DataFrame:
    return _counted(_watermarked(votes), F.window("answered_at", length, slide))


def worker_sessions(votes: DataFrame, gap: str = "12 hours") -> DataFrame:
    return _counted(_watermarked(votes), F.session_window("answered_at", gap), "worker")


def once_per_worker(votes: DataFrame) -> DataFrame:
    """The first vote of a worker on a pair, within the lateness on a stream."""
    if votes.isStreaming:
        return _watermarked(votes).dropDuplicatesWithinWatermark(["worker", "pair"])
    first = votes.groupBy("worker", "pair").agg(F.min(F.struct("answered_at", "event_id", "vote")).alias("v"))
    return first.select("v.event_id", "worker", "pair", "v.vote", "v.answered_at")


CLOSED = "pair bigint, n_yes bigint, n_votes bigint, reason string"


def close_pairs(votes: DataFrame, wanted: int = 3, wait_ms: int = 2 * 24 * 3600 * 1000) -> DataFrame:
    """A pair closes at its ``wanted``-th vote or, on a stream, ``wait_ms`` of event time after its first.

    Votes for a closed pair are ignored. State is two counts and a flag a pair.
    """

    def step(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        yes, n, closed = state.get if state.exists else (0, 0, False)
        if state.hasTimedOut:
            state.remove()
            if not closed:
                yield pd.DataFrame({"pair": [key[0]], "n_yes": [yes], "n_votes": [n], "reason": ["timeout"]})
            return
        first = None
        for frame in frames:
            for vote, at in frame.sort_values(["answered_at", "event_id"])[["vote", "answered_at"]].itertuples(index=False):
                first = at if first is None else min(first, at)
                if closed:
                    continue
                yes, n = yes + bool(vote), n + 1
                if n == wanted:
                    closed = True
                    yield pd.DataFrame({"pair": [key[0]], "n_yes": [yes], "n_votes": [n], "reason": ["votes"]})
        fresh = not state.exists
        state.update((yes, n, closed))
        if fresh and first is not None:
            state.setTimeoutTimestamp(max(int(first.timestamp() * 1000) + wait_ms, state.getCurrentWatermarkMs() + 1))

    marked = votes.withWatermark("answered_at", LATENESS)
    return marked.groupBy("pair").applyInPandasWithState(step, CLOSED, "yes bigint, n bigint, closed boolean", "append", GroupStateTimeout.EventTimeTimeout)


def late_votes(votes: DataFrame, lateness_s: int = 3600, block_rows: int = 1_000_000) -> DataFrame:
    """Batch form: votes that arrive, in event order, more than the lateness behind the newest so far."""
    # arrival order is event_id: a running maximum within blocks of it, and over the blocks' maxima
    block = (F.col("event_id") / block_rows).cast("bigint")
    rows = votes.withColumn("block", block)
    before = Window.orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    tops = rows.groupBy("block").agg(F.max("answered_at").alias("top")).select("block", F.max("top").over(before).alias("earlier"))
    local = Window.partitionBy("block").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    rows = rows.join(tops, "block").withColumn("newest", F.greatest("earlier", F.max("answered_at").over(local)))
    return rows.where(F.unix_timestamp("newest") - F.unix_timestamp("answered_at") > lateness_s).select("event_id", "worker", "pair", "answered_at")


def upsert_answers(spark: SparkSession, path: str):
    """A foreachBatch sink that appends closed pairs to an answer file once per batch id."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch_no", F.lit(batch_id)).write.mode("overwrite").parquet(f"{path}/batch_no={batch_id}")

    return write

"""The ledger: every pair is asked at most once, and every answer a method uses goes through it."""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.crowd.answers import told, with_confidence
from crowddedup.plans.scratch import batches_of, fresh_path, looked_up
from crowddedup.schemas import ASKED, conform


#: Asked pairs that every task may hold whole, so that a larger table of pairs stays in place.
MOST_LOOKED_UP = 500_000


class Ledger:
    """Asked pairs with their answers, one Parquet folder a batch below the shared storage."""

    def __init__(self, spark: SparkSession, crowd):
        self.spark, self.crowd = spark, crowd
        self.root = fresh_path(spark, "ledger")
        self.batches = 0
        self.paths: list[str] = []

    @property
    def asked(self) -> DataFrame:
        if not self.batches:
            return self.spark.createDataFrame([], ASKED)
        return self.spark.read.schema(ASKED).parquet(*self.paths)

    def ask(self, pairs: DataFrame, new: bool = False) -> int:
        """Ask the pairs (a, b, f) that are not yet asked, as one batch; how many there were.

        A batch is counted only if it asks something. ``new`` says that each pair is there once and none was asked.
        """
        pairs = pairs.select("a", "b", "f")
        if not new:
            pairs = pairs.distinct()
            if self.batches:
                pairs = pairs.join(self.asked.select("a", "b"), ["a", "b"], "left_anti")
        answered = told(self.crowd, pairs).withColumn("batch_no", F.lit(self.batches + 1))
        path = f"{self.root}/batch_no={self.batches + 1}"
        conform(answered, ASKED).write.mode("overwrite").parquet(path)
        n = self.spark.read.schema(ASKED).parquet(path).count()
        if n:
            self.batches += 1
            self.paths.append(path)
        return n

    @property
    def last_batch(self) -> DataFrame:
        """What the last batch asked."""
        return self.spark.read.schema(ASKED).parquet(self.paths[-1])

    def take(self, asked: DataFrame) -> None:
        """Enter answers that several tasks asked for on their own, with the batches they counted."""
        path = f"{self.root}/taken-{len(self.paths)}"
        conform(asked, ASKED).write.mode("overwrite").parquet(path)
        last = self.spark.read.schema(ASKED).parquet(path).agg(F.max("batch_no")).first()[0]
        if last:
            self.batches = max(self.batches, last)
            self.paths.append(path)

    def answered(self, pairs: DataFrame) -> DataFrame:
        """The pairs with n_yes, n_votes and fc, null where never asked."""
        told = looked_up(self.asked.select("a", "b", "n_yes", "n_votes", "fc"), MOST_LOOKED_UP)
        return pairs.join(told, ["a", "b"], "left")


#: What a state machine of one task gives: clusters (x, y), batches (n, told) and asked pairs (x, y, f, p of q votes, batch n).
DONE = "kind string, x bigint, y bigint, f double, p int, q int, n bigint, told string"
_TYPES = {"kind": pa.string(), "x": pa.int64(), "y": pa.int64(), "f": pa.float64(), "p": pa.int32(), "q": pa.int32(), "n": pa.int64(), "told": pa.string()}


def done_rows(kind: str, **columns) -> pa.RecordBatch:
    held = {c: v if isinstance(v, np.ndarray | pa.Array) else list(v) for c, v in columns.items()}
    size = len(next(iter(held.values())))
    return pa.RecordBatch.from_arrays([pa.array([kind] * size, t) if c == "kind" else pa.array(held[c], t) if c in held else pa.nulls(size, t) for c, t in _TYPES.items()], list(_TYPES))


def asked_rows(folder: str, batch_no: np.ndarray) -> Iterator[pa.RecordBatch]:
    """The written pairs (a, b, f, n_yes, n_votes) that have a batch, in the order of ``arrays_of``."""
    at = 0
    for batch in batches_of(folder, ["a", "b", "f", "n_yes", "n_votes"]):
        n = batch_no[at : at + len(batch)]
        at += len(batch)
        if (n > 0).any():
            some = batch.filter(pa.array(n > 0))
            yield done_rows("asked", n=n[n > 0], **{c: some.column(name) for c, name in zip("xyfpq", ["a", "b", "f", "n_yes", "n_votes"], strict=True)})


def asked_of(done: DataFrame) -> DataFrame:
    rows = done.where("kind = 'asked'")
    return with_confidence(rows.select(F.col("x").alias("a"), F.col("y").alias("b"), "f", F.col("p").alias("n_yes"), F.col("q").alias("n_votes"), F.col("n").alias("batch_no")))


def history_of(done: DataFrame) -> list[dict]:
    return [json.loads(r.told) for r in sorted(done.where("kind = 'batch'").collect(), key=lambda r: r.n)]

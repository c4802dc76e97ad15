"""Where answers come from. A crowd turns pairs (a, b) into (a, b, n_yes, n_votes, fc)."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def unit(*key) -> Column:
    """A number from 0 to below 1 from the MD5 of the parts joined by "|"."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *[k.cast("string") if isinstance(k, Column) else F.lit(str(k)) for k in key])), 1, 8), 16, 10).cast("bigint") / F.lit(2.0**32)


#: Fixed values: (share of hard pairs, error on hard pairs, error on easy pairs) by workload and workers.
PRESETS = {
    ("dense", 3): (0.35, 0.5, 0.085),
    ("dense", 5): (0.31, 0.5, 0.08),
    ("sparse", 3): (0.01, 0.5, 0.003),
    ("sparse", 5): (0.002, 0.5, 0.001),
    ("medium", 3): (0.15, 0.5, 0.018),
    ("medium", 5): (0.08, 0.5, 0.011),
}


@dataclass(frozen=True)
class SimulatedCrowd:
    """Deterministic workers: some pairs are hard for everybody, and each vote errs on its own."""

    truth: DataFrame  # rid, entity_id
    n_workers: int = 3
    hard_share: float = 0.1
    err_hard: float = 0.5
    err_easy: float = 0.05
    seed: int = 7

    def _same(self, pairs: DataFrame) -> DataFrame:
        side = lambda c: self.truth.select(F.col("rid").alias(c), F.col("entity_id").alias(f"e{c}"))
        return pairs.join(side("a"), "a", "left").join(side("b"), "b", "left").withColumn("same", F.coalesce(F.col("ea") == F.col("eb"), F.lit(False)))

    def _vote(self, worker) -> Column:
        hard = unit(self.seed, F.col("a"), F.col("b")) < self.hard_share
        wrong = unit(self.seed, F.col("a"), F.col("b"), worker) < F.when(hard, self.err_hard).otherwise(self.err_easy)
        return F.col("same") != wrong

    def votes(self, pairs: DataFrame) -> DataFrame:
        """One row per worker: ``a, b, worker, vote``."""
        rows = self._same(pairs.select("a", "b")).withColumn("worker", F.explode(F.sequence(F.lit(0), F.lit(self.n_workers - 1))))
        return rows.select("a", "b", "worker", self._vote(F.col("worker")).alias("vote"))

    def answer(self, pairs: DataFrame) -> DataFrame:
        """Confidences without a row per vote."""
        return self.tell(pairs.select("a", "b"))

    def tell(self, pairs: DataFrame) -> DataFrame:
        """The pairs with all their columns and the answers, without a join of pairs."""
        yes = sum((self._vote(w).cast("int") for w in range(self.n_workers)), F.lit(0))
        rows = self._same(pairs).select(*pairs.columns, yes.cast("int").alias("n_yes"), F.lit(self.n_workers).alias("n_votes"))
        return with_confidence(rows)


@dataclass(frozen=True)
class ReplayCrowd:
    """A fixed answer file, so that all methods read the same answers. Asking a pair that it lacks is an error."""

    answers: DataFrame  # a, b, n_yes, n_votes

    @classmethod
    def read(cls, spark: SparkSession, path: str) -> ReplayCrowd:
        return cls(spark.read.parquet(path))

    def answer(self, pairs: DataFrame) -> DataFrame:
        told = self.answers.select("a", "b", "n_yes", "n_votes")
        rows = pairs.select("a", "b").join(told, ["a", "b"], "left")
        gap = F.raise_error(F.concat(F.lit("no answer for the pair "), "a", F.lit(", "), "b")).cast("int")
        return with_confidence(rows.select("a", "b", *[F.coalesce(c, gap).alias(c) for c in ("n_yes", "n_votes")]))


def told(crowd, pairs: DataFrame) -> DataFrame:
    """The pairs with all their columns and the crowd's answers."""
    return crowd.tell(pairs) if hasattr(crowd, "tell") else pairs.join(crowd.answer(pairs), ["a", "b"])


def with_confidence(counts: DataFrame) -> DataFrame:
    return counts.withColumn("fc", F.col("n_yes") / F.col("n_votes"))


def aggregate(votes: DataFrame) -> DataFrame:
    """Votes to confidences."""
    counts = votes.groupBy("a", "b").agg(F.count_if("vote").cast("int").alias("n_yes"), F.count("*").cast("int").alias("n_votes"))
    return with_confidence(counts)


def positive() -> Column:
    """More than half of the votes say yes; a tie is negative."""
    return 2 * F.col("n_yes") > F.col("n_votes")

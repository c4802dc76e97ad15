"""Adapting tables to records, and the engine's sinks."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.functions.tokens import strip_html, word_set
from crowddedup.schemas import ALL, conform


@dataclass(frozen=True)
class RecordSource:
    """How a table becomes records: its id, and either text columns or a token expression."""

    id_col: str
    text_cols: tuple[str, ...] = ()
    tokens: Column | None = None
    html: bool = False
    attrs: tuple[str, ...] = field(default=())

    def records(self, table: DataFrame) -> DataFrame:
        text = F.concat_ws(" ", *[F.col(c).cast("string") for c in self.text_cols]) if self.text_cols else F.lit("")
        text = strip_html(text) if self.html else text
        tokens = word_set(text) if self.tokens is None else self.tokens
        out = table.select(F.col(self.id_col).cast("bigint").alias("rid"), text.alias("text"), tokens.alias("tokens"), *self.attrs)
        return out.where("rid IS NOT NULL").withColumn("n_tok", F.size("tokens"))


def read_table(spark: SparkSession, path: str, kind: str = "parquet", **options) -> DataFrame:
    """Parquet, ORC, CSV, JSON, text, JDBC or a catalog table."""
    if kind == "table":
        return spark.table(path)
    reader = spark.read.options(**options)
    return reader.format("jdbc").option("dbtable", path).load() if kind == "jdbc" else reader.format(kind).load(path)


def read_records(spark: SparkSession, path: str, source: RecordSource, kind: str = "parquet", **options) -> DataFrame:
    return source.records(read_table(spark, path, kind, **options))


def read_typed(spark: SparkSession, path: str, name: str) -> DataFrame:
    """One of the engine's own tables (candidates, answers, clusters, ...), by its fixed schema."""
    return spark.read.schema(ALL[name]).parquet(path)


def write_typed(df: DataFrame, path: str, name: str, partition_by: str | None = None) -> None:
    writer = conform(df, ALL[name]).write.mode("overwrite")
    (writer.partitionBy(partition_by) if partition_by else writer).parquet(path)


def write_candidates_bucketed(cand: DataFrame, table: str, buckets: int = 64) -> None:
    """Candidates bucketed by ``a``, so that the repeated joins on it need no shuffle."""
    conform(cand, ALL["candidates"]).write.mode("overwrite").bucketBy(buckets, "a").sortBy("a").saveAsTable(table)

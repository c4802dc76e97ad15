"""The experiment workloads: records, truth, candidates and crowds over the given tables."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.crowd.answers import PRESETS, SimulatedCrowd
from crowddedup.functions.tokens import field_tokens, qgrams
from crowddedup.operators.graph import components
from crowddedup.operators.pruning import candidates, copies_of, without_copies
from crowddedup.plans.scratch import looked_up, materialise
from crowddedup.sources.records import RecordSource, read_table

TAU = 0.3
CROWD_SEED = 7
SAME_TEXT = 0.55


@dataclass
class Workload:
    name: str
    records: DataFrame
    truth: DataFrame
    candidates: DataFrame
    preset: str
    copies: DataFrame | None = None  # rid, head: records left out, as ``head`` has the same tokens

    def crowd(self, n_workers: int = 3) -> SimulatedCrowd:
        return SimulatedCrowd(self.truth, n_workers, *PRESETS[self.preset, n_workers], seed=CROWD_SEED)

    def with_copies(self, clusters: DataFrame) -> DataFrame:
        """The clusters with every copy in the cluster of its class."""
        of_class = clusters.select(F.col("rid").alias("head"), "cid")
        return clusters.select("rid", "cid").unionByName(self.copies.join(of_class, "head").select("rid", "cid"))


def part_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = read_table(spark, f"{sf_dir}/part.parquet")
    tokens = field_tokens([F.col("p_name")], [F.col("p_brand"), F.col("p_type")])
    source = RecordSource("p_partkey", ("p_name", "p_brand", "p_type"), tokens, attrs=("p_name", "p_brand", "p_type"))
    return source.records(part)


def catalogue_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All parts by name and brand, each with its first part's key and type.

    Tokens are the three-letter grams of the name and the brand's number, the brand and the type, so that
    scores are finely graded; names of one word in common and brands pull different things together.
    """
    part = read_table(spark, f"{sf_dir}/part.parquet")
    entries = part.groupBy("p_name", "p_brand").agg(F.min("p_partkey").alias("p_partkey"), F.min_by("p_type", "p_partkey").alias("p_type"))
    grams = qgrams(F.concat_ws(" ", "p_name", F.regexp_replace("p_brand", "^Brand#", "")), 3)
    tokens = F.array_distinct(F.concat(grams, F.array(F.lower("p_brand"), F.lower("p_type"))))
    source = RecordSource("p_partkey", ("p_name", "p_brand", "p_type"), tokens, attrs=("p_name", "p_brand", "p_type"))
    return source.records(entries)


def document_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    return RecordSource("doc_id", ("text",)).records(read_table(spark, f"{sf_dir}/documents.parquet"))


def page_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages by their text without markup."""
    return RecordSource("page_id", ("html",), html=True).records(read_table(spark, f"{sf_dir}/pages.parquet"))


def conversation_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turns of conversations, numbered conversation * 1000 + turn."""
    turns = read_table(spark, f"{sf_dir}/conversations.parquet").withColumn("id", F.col("conv_id") * 1000 + F.col("turn"))
    return RecordSource("id", ("text",)).records(turns)


def dense(spark: SparkSession, sf_dir: str) -> Workload:
    """The catalogue of all parts; entries of one name are one entity."""
    records = materialise(catalogue_records(spark, sf_dir), "records")
    first = records.groupBy("p_name").agg(F.min("rid").alias("entity_id"))
    truth = records.join(first, "p_name").select("rid", "entity_id")
    return Workload("dense", records, materialise(truth, "truth"), materialise(candidates(records, TAU), "candidates"), "dense")


def dense_large(spark: SparkSession, sf_dir: str) -> Workload:
    """All parts; an entity is a name, brand and type."""
    records = materialise(part_records(spark, sf_dir), "records")
    names = ["p_name", "p_brand", "p_type"]
    first = records.groupBy(*names).agg(F.min("rid").alias("entity_id"))
    truth = records.join(first, names).select("rid", "entity_id")
    return Workload("dense_large", records, materialise(truth, "truth"), materialise(candidates(records, TAU), "candidates"), "dense")


def _documents(spark: SparkSession, sf_dir: str, name: str) -> Workload:
    records = document_records(spark, sf_dir)  # read anew by what needs texts: a copy would be as large as the input
    cand = materialise(candidates(records, TAU), "candidates")
    label = components(cand.where(F.col("f") > SAME_TEXT))
    truth = records.select("rid").join(label, "rid", "left").select("rid", F.coalesce("cid", "rid").alias("entity_id"))
    return Workload(name, records, materialise(truth, "truth"), cand, name)


def sparse(spark: SparkSession, sf_dir: str) -> Workload:
    """All documents; a group of near copies is an entity; a careful crowd."""
    return _documents(spark, sf_dir, "sparse")


def medium(spark: SparkSession, sf_dir: str) -> Workload:
    """The sparse workload with a noisier crowd."""
    return _documents(spark, sf_dir, "medium")


def _document_classes(spark: SparkSession, sf_dir: str, name: str) -> Workload:
    """A workload of the documents with one record for each set of tokens, so that copies are not paired."""
    every = document_records(spark, sf_dir)
    copies = copies_of(every)
    records = without_copies(every, copies)
    cand = materialise(candidates(records, TAU), "candidates")
    label = components(cand.where(F.col("f") > SAME_TEXT))
    truth = records.select("rid").join(looked_up(label), "rid", "left").select("rid", F.coalesce("cid", "rid").alias("entity_id"))
    return Workload(name, records, looked_up(materialise(truth, "truth")), cand, name, copies)


def sparse_classes(spark: SparkSession, sf_dir: str) -> Workload:
    """The sparse workload by classes of equal tokens."""
    return _document_classes(spark, sf_dir, "sparse")


def medium_classes(spark: SparkSession, sf_dir: str) -> Workload:
    """The medium workload by classes of equal tokens."""
    return _document_classes(spark, sf_dir, "medium")


def medium_of(sparse: Workload) -> Workload:
    """The medium workload on the records, candidates and truth of the sparse one."""
    return replace(sparse, name="medium", preset="medium")


BY_NAME = {"dense": dense, "sparse": sparse, "medium": medium, "dense_large": dense_large, "sparse_classes": sparse_classes, "medium_classes": medium_classes}

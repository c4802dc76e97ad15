"""The corpus pipeline: five stages over ``documents``, each written as Parquet and read again.

Every stage takes (spark, docs, sf_dir); all but the last return the columns of ``documents``, whatever
they are called. The last one adds ``copy, size, source_size, target, copies, taken``; a column that has
such a name already gets ``_in`` at its end.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.llm import decontaminate, line_dedup, mixing, probminhash, toxicity
from crowddedup.llm.columns import as_before, outer_names, quoted
from crowddedup.plans.scratch import materialise

TOXIC_FROM = 0.7


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the classifier, trained on the labels at hand, scores below ``TOXIC_FROM``."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "toxic")
    model = toxicity.train(docs.select("doc_id", "text"), labels)
    return as_before(toxicity.score(docs, model).where(F.col("score") < TOXIC_FROM), docs.columns)


def drop_repeated_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without the lines that a smaller document holds; ``n_chars`` follows the text."""
    kept = line_dedup.dedup_lines(docs)
    columns = []
    for inner, name in zip(kept.columns, docs.columns, strict=False):
        c = F.col(quoted(inner))
        if name == "text":
            c = F.when(c.isNotNull(), F.col("kept_text"))
        elif name == "n_chars":
            c = F.when(F.col("n_dropped") > 0, F.length("kept_text").cast("bigint")).otherwise(c)
        columns.append(c.alias(name))
    return kept.select(*columns)


def keep_one_of_each_class(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The smallest document of every near-duplicate class; rows without ``doc_id`` stay."""
    classes = probminhash.near_duplicate_classes(docs.select("doc_id", "text"))
    copies = classes.where("doc_id <> class_id").select("doc_id").distinct()
    return as_before(docs.join(copies, "doc_id", "left_anti").select(*[F.col(quoted(c)) for c in docs.columns]), docs.columns)


def drop_contaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item within the edit budget."""
    benchmark = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    matched = decontaminate.find_matches(docs, benchmark, min_chars=decontaminate.ITEM_CHARS)
    return as_before(matched.where(F.size("matches") == 0), docs.columns)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The mixed corpus, one row per copy: the copy's number, the document's size, its source's size and target, and the copies and words taken of it."""
    mixed = mixing.emit(mixing.mix(docs))
    added = ["copy", "size", "source_size", "target", "copies", "taken"]
    told = {"target": F.round("target", 6), "taken": F.col("copies") * F.col("size")}
    kept = [F.col(quoted(c)).alias(n) for c, n in zip(mixed.columns, outer_names(docs.columns, added), strict=False)]
    return mixed.select(*kept, *[(told[c] if c in told else F.col(c)).alias(c) for c in added])


STAGES = [
    ("toxicity", drop_toxic),
    ("line_dedup", drop_repeated_lines),
    ("near_duplicates", keep_one_of_each_class),
    ("decontamination", drop_contaminated),
    ("mixing", mix_sources),
]

#: A classifier, a similarity join and an alignment: SQL cannot express them, the tests use brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = materialise(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)

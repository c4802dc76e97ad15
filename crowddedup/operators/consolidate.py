"""Using a clustering: golden records, remapped keys, re-aggregated facts, duplicate rates."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

RULES = {
    "longest": lambda c: F.max_by(c, F.struct(F.length(c.cast("string")), c.cast("string"))),
    "smallest": F.min,
    "largest": F.max,
}


def majority(records: DataFrame, clusters: DataFrame, column: str) -> DataFrame:
    """``cid`` and the column's most frequent value, ties to the smallest."""
    counts = records.join(clusters, "rid").where(F.col(column).isNotNull()).groupBy("cid", column).agg(F.count("*").alias("n"))
    best = counts.groupBy("cid").agg(F.min(F.struct((-F.col("n")).alias("n"), F.col(column).alias("v"))).alias("best"))
    return best.select("cid", F.col("best.v").alias(column))


def golden(records: DataFrame, clusters: DataFrame, rules: dict[str, str]) -> DataFrame:
    """One record per cluster; ``rules`` maps a column to "majority", "longest", "smallest" or "largest"."""
    named = records.join(clusters, "rid")
    plain = {c: r for c, r in rules.items() if r != "majority"}
    out = named.groupBy("cid").agg(F.count("*").alias("n_records"), *[RULES[r](F.col(c)).alias(c) for c, r in plain.items()])
    for c in (c for c, r in rules.items() if r == "majority"):
        out = out.join(majority(records, clusters, c), "cid", "left")
    return out.select("cid", "n_records", *rules)


def remap(fact: DataFrame, clusters: DataFrame, key: str) -> DataFrame:
    """The fact table with its key replaced by the cluster's."""
    names = clusters.select(F.col("rid").alias(key), F.col("cid").alias("_cid"))
    return fact.join(names, key, "left").withColumn(key, F.coalesce("_cid", key)).drop("_cid")


def duplicate_rate(rows: DataFrame, by: list[str], how: str = "groupBy") -> DataFrame:
    """Share of records that are not their cluster's smallest, by groups, rollup or cube."""
    grouped = getattr(rows, how)(*by)
    return grouped.agg(F.count("*").alias("n"), F.count_if(F.col("rid") != F.col("cid")).alias("n_dup"), F.round(F.count_if(F.col("rid") != F.col("cid")) / F.count("*"), 6).alias("dup_rate"))


@F.pandas_udf(T.LongType())
def medoid(rid: pd.Series, tokens: pd.Series) -> int:
    """The record most like the others of its group by Jaccard, ties to the smallest id."""
    sets = [set(t) for t in tokens]
    total = [sum(len(a & b) / max(1, len(a | b)) for b in sets) for a in sets]
    return int(min(zip([-round(t, 9) for t in total], rid, strict=True))[1])


def is_duplicate() -> Column:
    return F.col("rid") != F.col("cid")

"""Similarity measures between token sets, strings and vectors, as column expressions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T


def _or_zero(value: Column, bound: Column) -> Column:
    return F.when(bound > 0, value / bound).otherwise(F.lit(0.0))


def shared(x: Column, y: Column) -> Column:
    return F.size(F.array_intersect(x, y))


def jaccard(x: Column, y: Column) -> Column:
    """Shared over all distinct tokens; 0 for two empty sets."""
    both = shared(x, y)
    return _or_zero(both, F.size(x) + F.size(y) - both)


def overlap(x: Column, y: Column) -> Column:
    return _or_zero(shared(x, y), F.least(F.size(x), F.size(y)))


def dice(x: Column, y: Column) -> Column:
    return _or_zero(2 * shared(x, y), F.size(x) + F.size(y))


def set_cosine(x: Column, y: Column) -> Column:
    return _or_zero(shared(x, y), F.sqrt(F.size(x).cast("double") * F.size(y)))


def edit_sim(s: Column, t: Column) -> Column:
    """1 - edits / longer length; 1 for two empty strings."""
    longer = F.greatest(F.length(s), F.length(t))
    return F.when(longer > 0, 1 - F.levenshtein(s, t) / longer).otherwise(F.lit(1.0))


def soundex_eq(s: Column, t: Column) -> Column:
    return F.soundex(s) == F.soundex(t)


def dot(x: Column, y: Column) -> Column:
    return F.aggregate(F.zip_with(x, y, lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda s, v: s + v)


def cosine(x: Column, y: Column) -> Column:
    return _or_zero(dot(x, y), F.sqrt(dot(x, x) * dot(y, y)))


#: Query vectors that share one block of a search.
SEARCH_BLOCK = 4096


def cosine_top_k(rows: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """``query_id, vec_id, f, place``: the k rows (``vec_id, embedding``) most similar to each query row but itself.

    Queries are dealt into blocks and every row meets every block by an equi-join, so no side is broadcast
    unless the planner knows it to be small; the best k are kept before and behind the last shuffle.
    """
    blocks = max(1, -(-queries.count() // SEARCH_BLOCK))
    q = queries.select(F.col("vec_id").alias("query_id"), F.col("embedding").alias("q"), F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("block"))
    c = rows.select("vec_id", "embedding", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))).alias("block"))
    met = c.join(q, "block").where("vec_id <> query_id")
    scored = met.select("query_id", "vec_id", F.round(cosine(F.col("q"), F.col("embedding")), 6).alias("f"))
    order = Window.partitionBy("query_id").orderBy(F.desc("f"), "vec_id")
    return scored.withColumn("place", F.row_number().over(order)).where(F.col("place") <= k)


def tfidf_cosine(pairs: DataFrame, records: DataFrame) -> DataFrame:
    """``a, b, f`` with f the cosine of the records' token sets weighted by ln(1 + n / df)."""
    n = records.count()
    rows = records.select("rid", F.explode("tokens").alias("token"))
    weight = rows.groupBy("token").agg(F.log(1 + F.lit(float(n)) / F.count("*")).alias("w"))
    weighted = rows.join(weight, "token")
    norms = weighted.groupBy("rid").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    side = lambda c: weighted.select(F.col("rid").alias(c), "token", F.col("w").alias(f"w{c}"))
    left = pairs.select("a", "b").join(side("a"), "a")
    inner = left.join(side("b"), ["b", "token"]).groupBy("a", "b").agg(F.sum(F.col("wa") * F.col("wb")).alias("s"))
    norm = lambda c: norms.select(F.col("rid").alias(c), F.col("norm").alias(f"n{c}"))
    return inner.join(norm("a"), "a").join(norm("b"), "b").select("a", "b", (F.col("s") / (F.col("na") * F.col("nb"))).alias("f"))


def jaro_winkler_value(s: str, t: str, scale: float = 0.1) -> float:
    if s == t:
        return 1.0
    if not s or not t:
        return 0.0
    reach = max(len(s), len(t)) // 2 - 1
    taken, left = [False] * len(t), []
    for i, ch in enumerate(s):
        for j in range(max(0, i - reach), min(len(t), i + reach + 1)):
            if not taken[j] and t[j] == ch:
                taken[j] = True
                left.append(ch)
                break
    m = len(left)
    if not m:
        return 0.0
    right = [c for c, k in zip(t, taken, strict=True) if k]
    moved = sum(x != y for x, y in zip(left, right, strict=True)) // 2
    jaro = (m / len(s) + m / len(t) + (m - moved) / m) / 3
    prefix = 0
    for x, y in zip(s[:4], t[:4], strict=False):
        if x != y:
            break
        prefix += 1
    return jaro + prefix * scale * (1 - jaro) if jaro > 0.7 else jaro


@F.pandas_udf(T.DoubleType())
def jaro_winkler(parts: Iterator[tuple[pd.Series, pd.Series]]) -> Iterator[pd.Series]:
    """Jaro-Winkler similarity, in Arrow batches."""
    for s, t in parts:
        yield pd.Series([None if a is None or b is None else jaro_winkler_value(a, b) for a, b in zip(s, t, strict=True)], dtype="float64")

"""Cost and accuracy measures. All work on cluster sizes and candidate edges, never on all pairs."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _pairs_of(n):
    return n * (n - 1) / 2


def with_cids(pairs: DataFrame, clusters: DataFrame) -> DataFrame:
    """The pairs with both ends' clusters, ``ca`` and ``cb``."""
    side = lambda c: clusters.select(F.col("rid").alias(c), F.col("cid").alias(f"c{c}"))
    return pairs.join(side("a"), "a").join(side("b"), "b")


def disagreement(clusters: DataFrame, pairs: DataFrame, score: str = "f", scope: str = "all") -> DataFrame:
    """One row ``cost``: 1 - s for pairs together, s for pairs apart; pairs not listed have s = 0.

    Equal to sum of s + pairs within clusters - 2 * sum of s within clusters. ``scope`` "listed" counts the
    listed pairs only: the asked ones, say, or all pairs with their machine scores, pruned or not.
    """
    if scope == "listed":
        apart = F.when(F.col("ca") == F.col("cb"), 1 - F.col(score)).otherwise(F.col(score))
        return with_cids(pairs, clusters).agg(F.coalesce(F.sum(apart), F.lit(0.0)).alias("cost"))
    inside = clusters.groupBy("cid").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum(_pairs_of(F.col("n"))), F.lit(0.0)).alias("within"))
    named = with_cids(pairs, clusters)
    edge = named.agg(F.coalesce(F.sum(score), F.lit(0.0)).alias("s"), F.coalesce(F.sum(F.when(F.col("ca") == F.col("cb"), F.col(score))), F.lit(0.0)).alias("t"))
    return inside.crossJoin(edge).select((F.col("s") + F.col("within") - 2 * F.col("t")).alias("cost"))


def pairwise_f1(clusters: DataFrame, truth: DataFrame) -> DataFrame:
    """One row ``tp, predicted, actual, prec, recall, f1`` from the contingency counts."""
    both = clusters.join(truth, "rid").groupBy("cid", "entity_id").agg(F.count("*").alias("n"))
    count = lambda d, name: d.agg(F.coalesce(F.sum(_pairs_of(F.col("n"))), F.lit(0.0)).cast("bigint").alias(name))
    rows = count(both, "tp")
    rows = rows.crossJoin(count(both.groupBy("cid").agg(F.sum("n").alias("n")), "predicted")).crossJoin(count(both.groupBy("entity_id").agg(F.sum("n").alias("n")), "actual"))
    prec = F.when(F.col("predicted") > 0, F.col("tp") / F.col("predicted")).otherwise(F.lit(1.0))
    recall = F.when(F.col("actual") > 0, F.col("tp") / F.col("actual")).otherwise(F.lit(1.0))
    f1 = F.when(prec + recall > 0, 2 * prec * recall / (prec + recall)).otherwise(F.lit(0.0))
    return rows.select("tp", "predicted", "actual", prec.alias("prec"), recall.alias("recall"), f1.alias("f1"))


def pairs_asked(asked: DataFrame) -> DataFrame:
    return asked.select("a", "b").distinct().agg(F.count("*").alias("pairs_asked"))


def crowd_iterations(asked: DataFrame) -> DataFrame:
    return asked.agg(F.count_distinct("batch_no").alias("iterations"))


def crowd_error(votes: DataFrame, truth: DataFrame) -> DataFrame:
    """One row ``vote_error, majority_error``: shares of wrong votes and of wrong majorities."""
    side = lambda c: truth.select(F.col("rid").alias(c), F.col("entity_id").alias(f"e{c}"))
    told = votes.join(side("a"), "a").join(side("b"), "b").withColumn("same", F.col("ea") == F.col("eb"))
    per = told.groupBy("a", "b", "same").agg(F.count_if("vote").alias("yes"), F.count("*").alias("n"))
    wrong = F.sum(F.when(F.col("same"), F.col("n") - F.col("yes")).otherwise(F.col("yes"))) / F.sum("n")
    lost = F.count_if((2 * F.col("yes") > F.col("n")) != F.col("same")) / F.count("*")
    return per.agg(wrong.alias("vote_error"), lost.alias("majority_error"))


def wasted_pairs(asked: DataFrame, sequential_asked: DataFrame) -> DataFrame:
    """One row ``asked, wasted, wasted_share`` against the sequential form under the same permutation."""
    lost = asked.select("a", "b").join(sequential_asked.select("a", "b"), ["a", "b"], "left_anti").agg(F.count("*").alias("wasted"))
    rows = asked.agg(F.count("*").alias("asked")).crossJoin(lost)
    return rows.withColumn("wasted_share", F.when(F.col("asked") > 0, F.col("wasted") / F.col("asked")).otherwise(F.lit(0.0)))


def cluster_sizes(clusters: DataFrame) -> DataFrame:
    sizes = clusters.groupBy("cid").agg(F.count("*").alias("size"))
    return sizes.groupBy("size").agg(F.count("*").alias("n_clusters"))


def candidate_recall(cand: DataFrame, truth: DataFrame) -> DataFrame:
    """One row ``recall``: true pairs among the candidates over all true pairs."""
    side = lambda c: truth.select(F.col("rid").alias(c), F.col("entity_id").alias(f"e{c}"))
    kept = cand.join(side("a"), "a").join(side("b"), "b").agg(F.count_if(F.col("ea") == F.col("eb")).alias("kept"))
    every = truth.groupBy("entity_id").agg(F.count("*").alias("n")).agg(F.sum(_pairs_of(F.col("n"))).alias("all"))
    return kept.crossJoin(every).select((F.col("kept") / F.col("all")).alias("recall"))


def overall_ratio(ops: DataFrame) -> DataFrame:
    """One row ``psi``: total estimated benefit over total cost of a set of operations."""
    return ops.agg((F.sum("est_benefit") / F.sum("cost")).alias("psi"))


def partitions(items: list):
    """All set partitions of a short list."""
    if not items:
        yield []
        return
    first, *rest = items
    for smaller in partitions(rest):
        for i, block in enumerate(smaller):
            yield [*smaller[:i], [first, *block], *smaller[i + 1 :]]
        yield [[first], *smaller]


def partition_cost(blocks, score: dict, items: list) -> float:
    """Disagreement over all pairs of ``items``; pairs without a score have 0."""
    where = {x: i for i, block in enumerate(blocks) for x in block}
    total = 0.0
    for x, y in combinations(sorted(items), 2):
        s = score.get((x, y), 0.0)
        total += 1 - s if where[x] == where[y] else s
    return total


def best_partition(items: list, score: dict) -> tuple[float, list]:
    """The least disagreement over all partitions, of equal ones the first in order, for at most 8 items."""
    if len(items) > 8:
        raise ValueError("exhaustive search is for at most 8 records")
    return min(((partition_cost(p, score, items), sorted(sorted(b) for b in p)) for p in partitions(sorted(items))), key=lambda x: (round(x[0], 9), x[1]))


def approx_ratio(blocks, score: dict, items: list) -> float:
    """A partition's disagreement over the least one, for at most 8 items; 1 if both are 0."""
    best, _ = best_partition(items, score)
    own = partition_cost(blocks, score, items)
    return own / best if best > 0 else (1.0 if own <= 1e-12 else float("inf"))

"""Refinement: splits and merges by estimated benefit per question, in batches.

Benefits follow from candidate edges and cluster sizes alone. Pairs that are no candidates have
confidence 0 and cost nothing, so a split of v from C gains |C| - 1 - 2 * (sum of fc at v within C), a
merge gains 2 * (sum of fc across) - |C1| |C2|, and two clusters without a common edge never gain.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowddedup.crowd.answers import told
from crowddedup.crowd.ledger import DONE, MOST_LOOKED_UP, Ledger, asked_of, asked_rows, done_rows, history_of
from crowddedup.operators import histogram, local, measures
from crowddedup.operators.graph import ARRAY_EDGES, components, on_files
from crowddedup.operators.measures import with_cids
from crowddedup.plans.ranking import running_totals
from crowddedup.plans.scratch import arrays_of, discard, looked_up, materialise, release

EPS = local.EPS


def pair_view(cand: DataFrame, ledger: Ledger, estimator: str = "histogram", m: int = 20) -> DataFrame:
    """``a, b, f, fc, est``: fc where asked, est = fc or its estimate."""
    pairs = ledger.answered(cand).select("a", "b", "f", "fc")
    if estimator == "histogram" and ledger.batches:
        pairs = histogram.estimate(pairs, histogram.build(ledger.asked, m), "guess")
    else:
        pairs = pairs.withColumn("guess", F.col("f"))
    return pairs.select("a", "b", "f", "fc", F.coalesce("fc", "guess").alias("est"))


def _sized(clusters: DataFrame) -> DataFrame:
    return clusters.groupBy("cid").agg(F.count("*").alias("n"))


def _finish(ops: DataFrame) -> DataFrame:
    exact = F.when(F.col("cost") == 0, F.col("est_benefit"))
    ratio = F.when(F.col("cost") > 0, F.round(F.col("est_benefit") / F.col("cost"), 9))
    return ops.select("op_id", "kind", "rid", "c1", "c2", "est_benefit", exact.alias("exact_benefit"), "cost", ratio.alias("ratio"))


def split_ops(clusters: DataFrame, pairs: DataFrame) -> DataFrame:
    """One row for every record of a cluster of two or more."""
    inner = with_cids(pairs, clusters).where("ca = cb")
    ends = inner.select(F.explode(F.array("a", "b")).alias("rid"), "est", "fc")
    sums = ends.groupBy("rid").agg(F.sum("est").alias("s"), F.count_if(F.col("fc").isNull()).alias("cost"))
    rows = clusters.join(_sized(clusters).where("n > 1"), "cid").join(sums, "rid", "left")
    gain = F.col("n") - 1 - 2 * F.coalesce("s", F.lit(0.0))
    return _finish(rows.select(F.concat(F.lit("s:"), "rid").alias("op_id"), F.lit("split").alias("kind"), "rid", F.col("cid").alias("c1"), F.lit(None).cast("bigint").alias("c2"), gain.alias("est_benefit"), F.coalesce("cost", F.lit(0)).cast("bigint").alias("cost")))


def merge_ops(clusters: DataFrame, pairs: DataFrame) -> DataFrame:
    """One row for every two clusters with a candidate between them."""
    cross = with_cids(pairs, clusters).where("ca <> cb")
    sums = cross.groupBy(F.least("ca", "cb").alias("c1"), F.greatest("ca", "cb").alias("c2")).agg(F.sum("est").alias("s"), F.count_if(F.col("fc").isNull()).cast("bigint").alias("cost"))
    size = lambda c: _sized(clusters).select(F.col("cid").alias(c), F.col("n").alias(f"n{c}"))
    rows = sums.join(size("c1"), "c1").join(size("c2"), "c2")
    gain = 2 * F.col("s") - F.col("nc1") * F.col("nc2")
    return _finish(rows.select(F.concat(F.lit("m:"), "c1", F.lit(":"), "c2").alias("op_id"), F.lit("merge").alias("kind"), F.lit(None).cast("bigint").alias("rid"), "c1", "c2", gain.alias("est_benefit"), "cost"))


def all_ops(clusters: DataFrame, pairs: DataFrame) -> DataFrame:
    return split_ops(clusters, pairs).unionByName(merge_ops(clusters, pairs))


def smallest_names(clusters: DataFrame) -> DataFrame:
    low = clusters.groupBy("cid").agg(F.min("rid").alias("low"))
    return clusters.join(low, "cid").select("rid", F.col("low").alias("cid"))


def apply_ops(clusters: DataFrame, ops: DataFrame) -> DataFrame:
    """Independent operations at once; clusters are named by their smallest record again."""
    alone = ops.where("kind = 'split'").select("rid", F.lit(True).alias("alone"))
    moved = ops.where("kind = 'merge'").select(F.col("c2").alias("cid"), F.col("c1").alias("to"))
    rows = clusters.join(alone, "rid", "left").join(moved, "cid", "left")
    # ids may be any number, so a record split off gets a name of another kind until clusters are named again
    name = F.when(F.col("alone"), F.concat(F.lit("alone:"), "rid")).otherwise(F.concat(F.lit("cluster:"), F.coalesce("to", "cid")))
    return smallest_names(rows.select("rid", name.alias("cid")))


def free_phase(clusters: DataFrame, pairs: DataFrame, blocks: DataFrame, max_block_rows: int = 8_000_000, dealt_rows: int = 200_000) -> DataFrame:
    """Operations that ask nothing, best first, until none gains.

    No operation crosses a component of the candidate graph, so the order within a component decides:
    every component (``blocks``: rid, block) is one task's state machine. With components above
    ``dealt_rows`` edges, records are dealt anew to the smaller blocks of ``_free_blocks``; blocks
    above ``max_block_rows`` take rounds, each applying the best operation of every such block. The order is the
    same at any size.
    """
    dealt_rows = min(dealt_rows, max_block_rows)
    out, large = _settled(clusters, pairs, blocks, dealt_rows)
    if large.isEmpty():
        return out
    clusters = looked_up(materialise(smallest_names(clusters), "clusters"))
    blocks = looked_up(materialise(_free_blocks(clusters, pairs), "blocks"))
    ends = [blocks.select(F.col("rid").alias(c), F.col("block").alias(f"block_{c}")) for c in "ab"]
    inside = pairs.join(ends[0], "a").join(ends[1], "b").where("block_a = block_b").select(*pairs.columns)
    inside = materialise(inside, "pairs")
    out, large = _settled(clusters, inside, blocks, max_block_rows)
    if large.isEmpty():
        return out
    out, large = materialise(out, "clusters"), materialise(blocks.join(large, "block", "left_semi").select("rid", "block"), "blocks")
    of_large = inside.join(large.select(F.col("rid").alias("a")), "a", "left_semi")
    done = _free_rounds(out.join(large, "rid", "left_semi"), of_large, large)
    return out.join(large, "rid", "left_anti").unionByName(done)


def _free_blocks(clusters: DataFrame, pairs: DataFrame) -> DataFrame:
    """``rid, block``: the records that free operations can bring together.

    A free merge gains only across a known pair with a yes, and a split stays in its cluster, so no
    operation crosses a component of these pairs and the present clusters, named by a record of theirs.
    """
    together = clusters.where("rid <> cid").select(F.col("rid").alias("a"), F.col("cid").alias("b"))
    label = components(pairs.where("fc > 0").select("a", "b").unionByName(together)).withColumnRenamed("cid", "block")
    return clusters.select("rid").join(label, "rid", "left").select("rid", F.coalesce("block", "rid").alias("block"))


def _settled(clusters: DataFrame, pairs: DataFrame, blocks: DataFrame, max_block_rows: int) -> tuple[DataFrame, DataFrame]:
    """The clusters after the free operations of all blocks up to ``max_block_rows`` edges, and the blocks above."""
    edge_block = blocks.select(F.col("rid").alias("a"), "block")
    edges = pairs.select("a", "b", "f", "fc").join(edge_block, "a")
    size = edges.groupBy("block").agg(F.count("*").alias("n"), F.count("fc").alias("known"))
    small = size.where(F.col("n") <= max_block_rows).select("block")
    large = size.where(F.col("n") > max_block_rows)
    members = clusters.join(blocks, "rid")
    node = members.select("block", F.col("rid").alias("x"), F.col("cid").alias("y"), F.lit(None).cast("double").alias("fc"), F.lit(True).alias("node"))
    edge = edges.select("block", F.col("a").alias("x"), F.col("b").alias("y"), "fc", F.lit(False).alias("node"))
    rows = node.unionByName(edge).join(looked_up(small), "block", "left_semi")

    def settle(pdf: pd.DataFrame) -> pd.DataFrame:
        n, e = pdf[pdf["node"]], pdf[~pdf["node"]]
        block = local.FreeBlock(dict(zip(n["x"].tolist(), n["y"].tolist(), strict=True)), e["x"].to_numpy(), e["y"].to_numpy(), e["fc"].to_numpy(dtype=float))
        cid = block.free()
        return pd.DataFrame({"rid": list(cid.keys()), "cid": list(cid.values())})

    done = rows.groupBy("block").applyInPandas(settle, "rid bigint, cid bigint")
    return clusters.join(done.withColumnRenamed("cid", "new"), "rid", "left").select("rid", F.coalesce("new", "cid").alias("cid")), large


def _free_rounds(clusters: DataFrame, pairs: DataFrame, blocks: DataFrame) -> DataFrame:
    """The best operation of every block, estimated anew after each, until none gains."""
    of_cluster = blocks.select(F.col("rid").alias("c1"), "block")
    while True:
        ops = all_ops(clusters, pairs).where((F.col("cost") == 0) & (F.col("est_benefit") > EPS))
        first = F.struct((-F.round("est_benefit", 9)).alias("down"), "op_id", "kind", "rid", "c1", "c2")
        best = ops.join(of_cluster, "c1").groupBy("block").agg(F.min(first).alias("o"))
        chosen = materialise(best.select("o.*"), "operations")
        if chosen.isEmpty():
            return clusters
        clusters = materialise(apply_ops(clusters, chosen), "clusters")


def independent(ops: DataFrame) -> DataFrame:
    """The operations a scan by falling ratio takes when each must be on clusters of its own.

    An operation that is the first on all its clusters is taken, those on its clusters go, and so on: an
    aggregate over clusters and two joins a round, without a row for two operations that meet.
    """
    place = F.struct((-F.col("ratio")).alias("down"), "op_id")
    every = materialise(ops, "operations")
    on = every.select("op_id", place.alias("place"), F.explode(F.array_compact(F.array("c1", "c2"))).alias("c"))
    on, taken = materialise(on, "open-operations"), None
    while not on.isEmpty():
        first = on.groupBy("c").agg(F.min("place").alias("first"))
        told = on.join(first, "c").groupBy("op_id").agg(F.every(F.col("place") == F.col("first")).alias("wins"))
        won = materialise(told.where("wins").select("op_id"), "taken")
        taken = won if taken is None else taken.unionByName(won)
        used = on.join(won, "op_id", "left_semi").select("c").distinct()
        lost = on.join(used, "c", "left_semi").select("op_id").distinct()
        on = materialise(on.join(lost, "op_id", "left_anti"), "open-operations")
    return every if taken is None else every.join(taken, "op_id", "left_semi")


def pack_independent(ops: DataFrame, limit: float) -> DataFrame:
    """Independent gaining operations by falling ratio while the cost before each is below the limit."""
    paid = ops.where((F.col("cost") > 0) & (F.col("est_benefit") > EPS))
    taken = independent(paid)
    summed = running_totals(taken, [F.desc("ratio"), F.col("op_id")], {"upto": F.col("cost")})
    return summed.where(F.col("upto") - F.col("cost") < limit).drop("upto")


def are_independent(ops: DataFrame) -> bool:
    """Whether no cluster is touched by two of the operations."""
    on = ops.select(F.explode(F.array_compact(F.array("c1", "c2"))).alias("c"))
    return on.groupBy("c").count().where("count > 1").isEmpty()


def budget(n: int, n_clusters: int, n_unknown: int, x: float = 8) -> float:
    """Questions a batch may ask: the smaller of n^2 / (2 |C|) and the open pairs, over x."""
    return local.budget(n, n_clusters, n_unknown, x)


def pairs_of(ops: DataFrame, clusters: DataFrame, pairs: DataFrame) -> DataFrame:
    """The candidate pairs of each operation: ``op_id, a, b, f``."""
    named = with_cids(pairs.select("a", "b", "f"), clusters)
    inner = named.where("ca = cb").select("a", "b", "f", F.explode(F.array("a", "b")).alias("rid"))
    split = inner.join(ops.where("kind = 'split'").select("op_id", "rid"), "rid").select("op_id", "a", "b", "f")
    cross = named.where("ca <> cb").select("a", "b", "f", F.least("ca", "cb").alias("c1"), F.greatest("ca", "cb").alias("c2"))
    merge = cross.join(ops.where("kind = 'merge'").select("op_id", "c1", "c2"), ["c1", "c2"]).select("op_id", "a", "b", "f")
    return split.unionByName(merge)


def _answered_ops(chosen: DataFrame, clusters: DataFrame, pairs: DataFrame, ledger: Ledger) -> DataFrame:
    """The chosen operations anew, with exact benefits: all their pairs are answered now.

    Only the clusters they are on are looked at, and the pairs between those.
    """
    on = chosen.select(F.explode(F.array_compact(F.array("c1", "c2"))).alias("cid")).distinct()
    few = looked_up(materialise(clusters.join(on, "cid", "left_semi").select("rid", "cid"), "clusters"))
    side = lambda c: few.select(F.col("rid").alias(c))
    inside = pairs.select("a", "b", "f").join(side("a"), "a", "left_semi").join(side("b"), "b", "left_semi")
    return all_ops(few, pair_view(inside, ledger, "machine")).join(chosen.select("op_id"), "op_id", "left_semi")


def in_arrays(clusters: DataFrame, folder: str, run) -> DataFrame:
    """``run`` on a ``local.RefineBlock`` of the clusters and a folder's pairs (a, b, f, n_yes, n_votes, batch_no), in one task.

    Clusters are named by their smallest record; ``run`` gives the history. Only pairs that it asks are told of.
    """
    clusters = materialise(clusters.select("rid", "cid"), "clusters")
    of = clusters.scratch_path

    def work() -> Iterator[pa.RecordBatch]:
        a, b = arrays_of(folder, {"a": np.int64, "b": np.int64})
        ends = np.union1d(np.unique(a), np.unique(b))
        rid, cid = arrays_of(of, {"rid": np.int64, "cid": np.int64})
        _, back, size = np.unique(cid, return_inverse=True, return_counts=True)
        held = (size[back] > 1) | np.isin(rid, ends)
        alone = int((~held).sum())
        rid, cid = rid[held], cid[held]
        if not len(rid):
            return
        order = np.argsort(rid)
        rid, cid = rid[order], cid[order]
        x = np.searchsorted(rid, a).astype(np.int32)
        del a
        y = np.searchsorted(rid, b).astype(np.int32)
        del b
        f, n_yes, n_votes, before = arrays_of(folder, {"f": np.float64, "n_yes": np.int32, "n_votes": np.int32, "batch_no": np.int32})
        answers = n_yes / n_votes
        del n_yes, n_votes
        block = local.RefineBlock(rid, cid, x, y, f, answers, before.copy(), alone)
        del x, y, f, answers
        history = run(block)
        now = rid[block.cid]
        asked = np.where(before == 0, block.asked, 0)
        del block
        yield done_rows("cluster", x=rid, y=now)
        yield done_rows("batch", n=range(len(history)), told=map(json.dumps, history))
        yield from asked_rows(folder, asked)

    return materialise(on_files(clusters.sparkSession, work, DONE), "refined")


def _moved(clusters: DataFrame, done: DataFrame) -> DataFrame:
    new = done.where("kind = 'cluster'").select(F.col("x").alias("rid"), F.col("y").alias("new"))
    return clusters.join(looked_up(new), "rid", "left").select("rid", F.coalesce("new", "cid").alias("cid"))


def _refined_in_arrays(clusters: DataFrame, cand: DataFrame, ledger: Ledger, run) -> tuple[DataFrame, list[dict]]:
    """A refinement in one task; as in every state machine, the crowd's answers travel with the pairs and are read once asked."""
    spark = cand.sparkSession
    rows = told(ledger.crowd, cand.select("a", "b", "f")).select("a", "b", "f", "n_yes", "n_votes")
    rows = rows.join(looked_up(ledger.asked.select("a", "b", "batch_no"), MOST_LOOKED_UP), ["a", "b"], "left")
    rows = materialise(rows.withColumn("batch_no", F.coalesce("batch_no", F.lit(0))), "answers")
    done = in_arrays(clusters, rows.scratch_path, run)
    ledger.take(asked_of(done))
    discard(rows)
    release(spark)
    return materialise(_moved(clusters, done), "clusters"), history_of(done)


def free_in_arrays(clusters: DataFrame, ledger: Ledger) -> DataFrame:
    """``free_phase`` on the pairs of a ledger's last batch, all answered, in one task."""

    def run(block: local.RefineBlock) -> list[dict]:
        block.free_all()
        return []

    return _moved(clusters, in_arrays(clusters, ledger.paths[-1], run))


def refine_batched(clusters: DataFrame, cand: DataFrame, ledger: Ledger, x: float = 8, m: int = 20, stop: str = "algorithm", estimator: str = "histogram", one_task_pairs: int = ARRAY_EDGES) -> tuple[DataFrame, list[dict]]:
    """Batches of independent operations under a question budget, on the same ledger as generation.

    ``stop``: "algorithm" ends with the first batch in which nothing gains, "prose" when nothing is
    left to ask that promises a gain. Up to ``one_task_pairs`` candidates, one task goes through the batches.
    """
    clusters = looked_up(materialise(smallest_names(clusters), "clusters"))
    if cand.count() <= one_task_pairs:

        def run(block: local.RefineBlock) -> list[dict]:
            block.m, block.estimator = m, estimator
            return block.batched(x, stop)

        return _refined_in_arrays(clusters, cand, ledger, run)
    blocks = looked_up(materialise(components(cand).select("rid", F.col("cid").alias("block")), "blocks"))
    n, history = clusters.count(), []
    total = cand.count()
    while True:
        release(cand.sparkSession)
        pairs = materialise(pair_view(cand, ledger, estimator, m), "pairs")
        clusters = looked_up(materialise(free_phase(clusters, pairs, blocks), "clusters"))
        unknown = total - (ledger.asked.count() if ledger.batches else 0)
        n_clusters = clusters.select("cid").distinct().count()
        limit = budget(n, n_clusters, unknown, x)
        ops = all_ops(clusters, pairs)
        chosen = materialise(pack_independent(ops, limit), "operations")
        if chosen.isEmpty():
            return clusters, history
        asked = ledger.ask(pairs_of(chosen, clusters, pairs))
        again = materialise(_answered_ops(chosen, clusters, pairs, ledger), "operations")
        discard(pairs)
        good = again.where(F.col("exact_benefit") > EPS)
        exact, applied = again.agg(F.sum("exact_benefit"), F.count_if(F.col("exact_benefit") > EPS)).first()
        n_ops, benefit, cost = chosen.agg(F.count("*"), F.sum("est_benefit"), F.sum("cost")).first()
        row = {"ops": n_ops, "applied": applied, "asked": asked, "benefit": benefit, "exact_benefit": exact, "cost": cost, "psi": measures.overall_ratio(chosen).first()[0]}
        history.append(row | {"most": local.most_questions(n, n_clusters), "unknown": unknown, "limit": limit})
        if applied:
            clusters = looked_up(materialise(apply_ops(clusters, good), "clusters"))
        elif stop == "algorithm":
            return clusters, history


def refine_sequential(clusters: DataFrame, cand: DataFrame, ledger: Ledger, estimator: str = "histogram", m: int = 20, one_task_pairs: int = ARRAY_EDGES) -> DataFrame:
    """One operation a batch: the best ratio, asked, applied if it gains; ends at the first ratio not above 0.

    Up to ``one_task_pairs`` candidates, one task goes through the operations.
    """
    clusters = looked_up(materialise(smallest_names(clusters), "clusters"))
    if cand.count() <= one_task_pairs:

        def run(block: local.RefineBlock) -> list[dict]:
            block.m, block.estimator = m, estimator
            block.sequential()
            return []

        return _refined_in_arrays(clusters, cand, ledger, run)[0]
    blocks = looked_up(materialise(components(cand).select("rid", F.col("cid").alias("block")), "blocks"))
    while True:
        release(cand.sparkSession)
        pairs = materialise(pair_view(cand, ledger, estimator, m), "pairs")
        clusters = looked_up(materialise(free_phase(clusters, pairs, blocks), "clusters"))
        best = materialise(best_op(all_ops(clusters, pairs)), "operations")
        row = best.first()
        if row is None or row["est_benefit"] <= EPS:
            return clusters
        ledger.ask(pairs_of(best, clusters, pairs))
        again = _answered_ops(best, clusters, pairs, ledger)
        good = materialise(again.where(F.col("exact_benefit") > EPS), "operations")
        discard(pairs)
        clusters = looked_up(materialise(apply_ops(clusters, good), "clusters"))


def best_op(ops: DataFrame) -> DataFrame:
    """The operation a sequential refinement would ask next."""
    return ops.where("cost > 0").orderBy(F.desc("ratio"), "op_id").limit(1)

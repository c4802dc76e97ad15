"""Graph building blocks on DataFrames: connected components and rank-greedy selection."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.plans.scratch import looked_up, materialise
from crowddedup.plans.shipping import ship_package

#: Up to this number of edges one task goes through them, instead of rounds of joins that each write tables.
ONE_TASK_EDGES = 500_000
#: The same for state machines over arrays that read a written table's files into place: some 60 bytes an edge.
ARRAY_EDGES = 16_000_000


def both_directions(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """``src, dst`` in both directions."""
    return edges.select(F.col(a).alias("src"), F.col(b).alias("dst")).unionByName(edges.select(F.col(b).alias("src"), F.col(a).alias("dst")))


def in_one_task(rows: DataFrame, work, schema: str) -> DataFrame:
    """``work`` on all rows of a small table as one pandas frame."""
    return rows.groupBy(F.lit(0).alias("all")).applyInPandas(work, schema)


def on_files(spark: SparkSession, work, schema: str, each: list | None = None) -> DataFrame:
    """The record batches that ``work()`` gives, in one task, or ``work(x)`` in a task for each x; it reads what it needs from the shared folder."""
    ship_package(spark)
    calls = [(x,) for x in each] if each else [()]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in batch.column(0).to_pylist():
                yield from work(*calls[i])

    return spark.range(0, len(calls), 1, len(calls)).mapInArrow(run, schema)


def _smallest_reachable(pdf: pd.DataFrame) -> pd.DataFrame:
    """Every endpoint with the smallest one of its component: smaller labels pass over edges, pointers are followed."""
    ids, ends = np.unique(pdf[["a", "b"]].to_numpy(np.int64), return_inverse=True)
    x, y = ends.reshape(-1, 2).T
    label = np.arange(len(ids))
    while True:
        lx, ly = label[x], label[y]
        apart = lx != ly
        if not apart.any():
            return pd.DataFrame({"rid": ids, "cid": ids[label]})
        x, y = x[apart], y[apart]
        np.minimum.at(label, np.maximum(lx[apart], ly[apart]), np.minimum(lx[apart], ly[apart]))
        while (label[label] != label).any():
            label = label[label]


def components(edges: DataFrame, a: str = "a", b: str = "b", one_task_edges: int = ONE_TASK_EDGES) -> DataFrame:
    """``rid, cid`` for every endpoint of an edge; ``cid`` is the smallest id of its component.

    Repeated contraction: every vertex points to its smallest neighbour, pointers are followed twice,
    and edges are rewritten between the targets. The edge table shrinks every round, a star is done in
    one, a path of n vertices in O(log n). Nothing is collected; each round is written once. What is left
    goes to one task as soon as it has no more than ``one_task_edges`` edges.
    """
    left = materialise(edges.select(F.col(a).alias("a"), F.col(b).alias("b")).where("a <> b").distinct(), "edges")
    labels = None
    while True:
        if one_task_edges and left.count() <= one_task_edges:
            near = materialise(in_one_task(left, _smallest_reachable, "rid bigint, cid bigint"), "labels")
            if labels is None:
                return near
            step = near.select(F.col("rid").alias("cid"), F.col("cid").alias("next"))
            return materialise(labels.join(step, "cid", "left").select("rid", F.coalesce("next", "cid").alias("cid")), "labels")
        near = both_directions(left).groupBy("src").agg(F.least(F.min("dst"), F.col("src")).alias("to"))
        near = materialise(near, "pointers")
        hop = near.select(F.col("src").alias("to"), F.col("to").alias("next"))
        near = materialise(near.join(hop, "to").select("src", F.col("next").alias("to")), "pointers")
        if labels is None:
            labels = near.select(F.col("src").alias("rid"), F.col("to").alias("cid"))
        else:
            step = near.select(F.col("src").alias("cid"), F.col("to").alias("next"))
            labels = materialise(labels.join(step, "cid", "left").select("rid", F.coalesce("next", "cid").alias("cid")), "labels")
        near = looked_up(near)
        end = lambda c: near.select(F.col("src").alias(c), F.col("to").alias(f"t{c}"))
        left = left.join(end("a"), "a").join(end("b"), "b").where("ta <> tb")
        left = materialise(left.select(F.least("ta", "tb").alias("a"), F.greatest("ta", "tb").alias("b")).distinct(), "edges")
        if left.isEmpty():
            return labels


def _passed_over(pdf: pd.DataFrame) -> pd.DataFrame:
    """The vertices that the scan skips."""
    edges = pdf.sort_values("lo")
    lo, hi = edges["lo"].to_numpy(np.int64), edges["hi"].to_numpy(np.int64)
    lost: set = set()
    at = np.flatnonzero(np.diff(lo, prepend=lo[0] - 1))
    for begin, end in zip(at.tolist(), [*at[1:].tolist(), len(lo)], strict=True):
        if int(lo[begin]) not in lost:
            lost.update(hi[begin:end].tolist())
    return pd.DataFrame({"v": sorted(lost)}, dtype="int64")


def rank_greedy(vertices: DataFrame, edges: DataFrame, one_task_edges: int = ONE_TASK_EDGES) -> DataFrame:
    """The vertices taken by a scan in id order that skips every neighbour of a taken one.

    ``vertices`` has ``v``; ``edges`` has ``lo < hi`` and may hold other vertices. Every round takes
    all vertices without an open smaller neighbour and drops their neighbours, so a random order needs
    a logarithmic number of rounds. One task scans what is open once it has ``one_task_edges`` edges at most.
    """
    open_v = materialise(vertices.select("v").distinct(), "open")
    held = looked_up(open_v)
    pick = lambda c: held.select(F.col("v").alias(c))
    open_e = materialise(edges.select("lo", "hi").join(pick("lo"), "lo", "left_semi").join(pick("hi"), "hi", "left_semi"), "open-edges")
    taken = None
    while True:
        if one_task_edges and open_e.count() <= one_task_edges:
            first = materialise(open_v.join(in_one_task(open_e, _passed_over, "v bigint"), "v", "left_anti"), "taken")
            return first if taken is None else taken.unionByName(first)
        first = materialise(open_v.join(open_e.select(F.col("hi").alias("v")).distinct(), "v", "left_anti"), "taken")
        taken = first if taken is None else taken.unionByName(first)
        if open_e.isEmpty():
            return taken
        lost = materialise(open_e.join(looked_up(first).withColumnRenamed("v", "lo"), "lo", "left_semi").select(F.col("hi").alias("v")).distinct(), "lost")
        gone = looked_up(materialise(first.unionByName(lost), "gone"))
        open_v = materialise(open_v.join(gone, "v", "left_anti"), "open")
        open_e = materialise(open_e.join(gone.withColumnRenamed("v", "lo"), "lo", "left_anti").join(gone.withColumnRenamed("v", "hi"), "hi", "left_anti"), "open-edges")
        if open_v.isEmpty():
            return taken

"""Cluster generation: pivot clustering in batches whose useless questions are bounded.

Inside, a record is its place in the random permutation: a pair is ``lo < hi`` by place, "earlier"
is an integer comparison, and the k first records are a range. Pairs go to the crowd under their own
ids. Every batch is a crowd round trip, so the loop over batches is inherent; what happens inside a
batch is joins and aggregates over the live edges, which shrink every time.
"""

from __future__ import annotations

import json
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from crowddedup.crowd.answers import positive, told
from crowddedup.crowd.ledger import DONE, Ledger, asked_of, asked_rows, done_rows, history_of
from crowddedup.operators import local
from crowddedup.operators.graph import ARRAY_EDGES, ONE_TASK_EDGES, both_directions, on_files, rank_greedy
from crowddedup.plans.ranking import row_numbers, running_totals
from crowddedup.plans.scratch import arrays_of, discard, looked_up, materialise, release

#: Up to this number of live records one window task is used for running sums.
ONE_TASK_ROWS = 100_000


def order_key(seed: int) -> list[Column]:
    """The permutation: ascending MD5 of seed and id, then id. Computed anywhere, restartable."""
    return [F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("rid").cast("string"))), F.col("rid")]


def permutation(records: DataFrame, seed: int) -> DataFrame:
    """``rid, rank`` with rank from 1, without a single-task sort."""
    keyed = records.select("rid", order_key(seed)[0].alias("rank_key"))
    return row_numbers(keyed, [F.col("rank_key"), F.col("rid")], "rank").select("rid", "rank")


def ranked_edges(cand: DataFrame, ranks: DataFrame) -> DataFrame:
    """``lo, hi, a, b, f``: candidates with both ends' places."""
    side = lambda c: ranks.select(F.col("rid").alias(c), F.col("rank").alias(f"r{c}"))
    both = cand.join(side("a"), "a").join(side("b"), "b")
    return both.select(F.least("ra", "rb").alias("lo"), F.greatest("ra", "rb").alias("hi"), "a", "b", "f")


def waste_profile(edges: DataFrame) -> DataFrame:
    """``rank, w, new_edges`` of every live record, for all prefixes at once.

    With m(v) the earliest neighbour of v: a record with an earlier neighbour wastes at most its later
    neighbours; any other wastes at most the neighbours that have a still earlier one. New edges are
    those to later neighbours.
    """
    sym = both_directions(edges, "lo", "hi")
    low = looked_up(materialise(sym.groupBy("src").agg(F.min("dst").alias("m")), "first-neighbours"))
    seen = sym.join(low.select(F.col("src").alias("dst"), "m"), "dst")
    per = seen.groupBy("src").agg(F.min("dst").alias("first"), F.count_if(F.col("dst") > F.col("src")).alias("later"), F.count_if(F.col("m") < F.col("src")).alias("shared"))
    w = F.when(F.col("first") < F.col("src"), F.col("later")).otherwise(F.col("shared"))
    return per.select(F.col("src").alias("rank"), w.alias("w"), F.col("later").alias("new_edges"))


def prefix_totals(profile: DataFrame, one_task_rows: int = ONE_TASK_ROWS) -> DataFrame:
    """The profile with ``k, cum_w, cum_edges`` over all prefixes."""
    sums = {"k": F.lit(1).cast("bigint"), "cum_w": F.col("w"), "cum_edges": F.col("new_edges")}
    if profile.count() > one_task_rows:
        return running_totals(profile, [F.col("rank")], sums)
    upto = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    return profile.select("*", *[F.sum(c).over(upto).alias(n) for n, c in sums.items()])


def choose_k(totals: DataFrame, eps: float, scan: str = "max") -> tuple[int, int]:
    """(k, last rank) of the largest batch whose waste bound stays within eps of its edges.

    "max" takes the largest k that qualifies, "first_break" the last one before the first that does not.
    """
    fits = F.col("cum_w") <= F.lit(eps) * F.col("cum_edges") + 1e-9
    if scan == "first_break":
        stop = totals.where(~fits).agg(F.min("rank")).first()[0]
        totals = totals if stop is None else totals.where(F.col("rank") < stop)
    row = totals.where(fits).agg(F.max("k"), F.max("rank")).first()
    return row[0], row[1]


def greedy_pivots(pos_edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """``rid, cid`` (places) that the sequential form reaches on given positive edges (lo, hi).

    A record is a pivot iff no earlier neighbour is one; others join their earliest pivot neighbour.
    """
    pivots = looked_up(materialise(rank_greedy(vertices, pos_edges), "pivots"))
    near = pos_edges.join(pivots.select(F.col("v").alias("lo")), "lo", "left_semi").groupBy("hi").agg(F.min("lo").alias("cid"))
    member = near.join(pivots.select(F.col("v").alias("hi")), "hi", "left_anti").select(F.col("hi").alias("rid"), "cid")
    return pivots.select(F.col("v").alias("rid"), F.col("v").alias("cid")).unionByName(member)


def sequential_asked(edges: DataFrame, places: DataFrame) -> DataFrame:
    """Pairs that the sequential form asks. Uses the final clusters, so it measures and never decides.

    A pair (pivot p, v) is asked iff v was still there, that is iff v's pivot is not earlier than p.
    """
    pivot_of = places.select(F.col("rid").alias("hi"), F.col("cid").alias("c_hi"))
    is_pivot = places.where("rid = cid").select(F.col("rid").alias("lo"))
    forward = edges.join(is_pivot, "lo", "left_semi").join(pivot_of, "hi").where("c_hi >= lo")
    # an edge whose later end is the pivot is asked if the earlier end is still there, which it never is
    return forward.select("a", "b")


def pivot_sequential(records: DataFrame, cand: DataFrame, crowd, seed: int = 0) -> tuple[DataFrame, Ledger]:
    """One pivot a batch."""
    clusters, ledger, _ = pivot_adaptive(records, cand, crowd, seed=seed, k_policy="one")
    return clusters, ledger


def pivot_batch(edges: DataFrame, last_rank: int, ledger: Ledger, ranks: DataFrame | None = None) -> tuple[DataFrame, DataFrame, int]:
    """Ask all edges at the records up to ``last_rank``; (places clustered, edges left, pairs asked).

    The result is the one of taking those records one after the other. With ``ranks``, no edge was asked before, and
    the answers' places are looked up instead of joining them to the edges.
    """
    touched = edges.where(F.col("lo") <= last_rank)
    n = ledger.ask(touched, new=ranks is not None)
    answers = ledger.answered(touched) if ranks is None else ranked_edges(ledger.last_batch.where(positive()), ranks)
    good = materialise(answers.where(positive()).select("lo", "hi") if ranks is None else answers.select("lo", "hi"), "positive")
    chosen = both_directions(edges.select("lo", "hi"), "lo", "hi").select(F.col("src").alias("v")).where(F.col("v") <= last_rank).distinct()
    done = looked_up(materialise(greedy_pivots(good, chosen), "clustered"))
    # a record later than the batch is not a pivot of it
    gone = lambda c: done.select(F.col("rid").alias(c))
    left = materialise(edges.join(gone("lo"), "lo", "left_anti").join(gone("hi"), "hi", "left_anti"), "edges")
    return done, left, n


def last_batches(edges: DataFrame, ledger: Ledger, eps: float, scan: str, k_policy: str) -> tuple[DataFrame, list[dict]]:
    """All batches over a small table of edges that were never asked, in one task; (places clustered, history).

    As in every state machine of a task, the crowd's answers travel with the edges and are read through the book,
    which holds what was asked; only that goes to the ledger.
    """
    rows = told(ledger.crowd, edges).select("lo", "hi", "a", "b", "f", "n_yes", "n_votes")
    first = ledger.batches
    rows = materialise(rows, "answers")
    folder = rows.scratch_path

    def work() -> Iterator[pa.RecordBatch]:
        lo, hi, n_yes, n_votes = arrays_of(folder, {"lo": np.int64, "hi": np.int64, "n_yes": np.int32, "n_votes": np.int32})
        if k_policy != "one":
            cid, asked, history = local.pivot_arrays(lo, hi, 2 * n_yes > n_votes, eps, scan, k_policy)
        else:
            pairs = list(zip(lo.tolist(), hi.tolist(), strict=True))
            answers = dict(zip(pairs, zip(n_yes.tolist(), n_votes.tolist(), strict=True), strict=True))
            book = local.Book(dict.fromkeys(pairs, 0.0), answers)
            cid, history = local.pivot([], book, sorted({v for p in pairs for v in p}), eps, scan, k_policy)
            asked = np.array([book.asked.get(p, 0) for p in pairs])
        del lo, hi, n_yes, n_votes
        yield done_rows("cluster", x=list(cid.keys()), y=list(cid.values()))
        yield done_rows("batch", n=range(len(history)), told=map(json.dumps, history))
        yield from asked_rows(folder, np.where(asked > 0, first + asked, 0))

    done = materialise(on_files(rows.sparkSession, work, DONE), "clustered")
    ledger.take(asked_of(done))
    discard(rows)
    shown = {"one": lambda k, w, e: (k, 0, None), "all": lambda k, w, e: (None, None, None)}.get(k_policy, lambda *x: x)
    history = []
    for h in history_of(done):
        k, w, e = shown(h["k"], h["predicted_waste"], h["edges"])
        history.append({"k": k, "asked": h["asked"], "predicted_waste": w, "edges": e})
    return done.where("kind = 'cluster'").select(F.col("x").alias("rid"), F.col("y").alias("cid")), history


def pivot_adaptive(
    records: DataFrame, cand: DataFrame, crowd, eps: float = 0.1, seed: int = 0, scan: str = "max", k_policy: str = "eps", ranks: DataFrame | None = None, one_task_edges: int | None = None
) -> tuple[DataFrame, Ledger, list[dict]]:
    """Clusters (``rid, cid`` with cid the pivot), the ledger and a row of history per batch.

    ``k_policy``: "eps" chooses batches by the waste bound, "one" is sequential, "all" one batch. Once no more than
    ``one_task_edges`` edges are left, and the ledger began empty, one task goes through the batches that remain;
    that is ``ARRAY_EDGES`` if not given, or ``ONE_TASK_EDGES`` in the sequential form.
    """
    spark = records.sparkSession
    ledger = crowd if isinstance(crowd, Ledger) else Ledger(spark, crowd)
    began_empty = not ledger.batches
    if one_task_edges is None:  # one pivot a batch has a form over dicts only
        one_task_edges = ONE_TASK_EDGES if k_policy == "one" else ARRAY_EDGES
    one_task_edges = one_task_edges if began_empty else 0
    ranks = looked_up(materialise(permutation(records, seed) if ranks is None else ranks, "ranks"))
    edges = materialise(ranked_edges(cand, ranks), "edges")
    places, history = None, []
    while n_edges := edges.count():
        if n_edges <= one_task_edges:
            done, more = last_batches(edges, ledger, eps, scan, k_policy)
            places = done if places is None else places.unionByName(done)
            history += more
            break
        if k_policy == "one":
            k, last, w, e = 1, edges.agg(F.min("lo")).first()[0], 0, None
        elif k_policy == "all":
            k, last = None, edges.agg(F.max("hi")).first()[0]
            w = e = None
        else:
            totals = materialise(prefix_totals(waste_profile(edges)), "profile")
            k, last = choose_k(totals, eps, scan)
            w, e = totals.where(F.col("rank") == last).select("cum_w", "cum_edges").first()
        done, left, n = pivot_batch(edges, last, ledger, ranks if began_empty else None)
        discard(edges)
        release(spark)
        edges = left
        places = done if places is None else places.unionByName(done)
        history.append({"k": k, "asked": n, "predicted_waste": w, "edges": e})
    name = lambda c: ranks.select(F.col("rank").alias(c), F.col("rid").alias(f"{c}_id"))
    if places is None:
        return records.select("rid", F.col("rid").alias("cid")), ledger, history
    named = places.withColumnRenamed("rid", "r").join(name("r"), "r").withColumnRenamed("cid", "c").join(name("c"), "c").select(F.col("r_id").alias("rid"), F.col("c_id").alias("cid"))
    clusters = records.select("rid").join(named, "rid", "left").select("rid", F.coalesce("cid", "rid").alias("cid"))
    return materialise(clusters, "clusters"), ledger, history

"""Baselines that the main method is compared with, in distributed form where one exists.

All take and return DataFrames; clusters are ``rid, cid``. The state machines behind those whose steps depend
on one another within a component of the candidate graph are in :mod:`crowddedup.operators.local`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.crowd.answers import positive, told, unit, with_confidence
from crowddedup.crowd.ledger import DONE, Ledger, asked_of, asked_rows, done_rows
from crowddedup.operators import local
from crowddedup.operators.graph import ARRAY_EDGES, both_directions, components, on_files
from crowddedup.operators.pivot import greedy_pivots, permutation, ranked_edges
from crowddedup.operators.pruning import sorted_neighbourhood
from crowddedup.operators.refine import free_in_arrays, free_phase, pair_view, smallest_names
from crowddedup.plans.ranking import row_numbers
from crowddedup.plans.scratch import arrays_of, batches_of, discard, looked_up, materialise, release


def closure(records: DataFrame, links: DataFrame) -> DataFrame:
    """Connected components; records without a link are alone."""
    label = components(links)
    return records.select("rid").join(label, "rid", "left").select("rid", F.coalesce("cid", "rid").alias("cid"))


def pivot_on(records: DataFrame, links: DataFrame, seed: int = 0) -> DataFrame:
    """Pivot clustering of given positive links (a, b), in a logarithmic number of rounds."""
    ranks = looked_up(materialise(permutation(records, seed), "ranks"))
    edges = materialise(ranked_edges(links.withColumn("f", F.lit(1.0)), ranks), "edges")
    places = greedy_pivots(edges.select("lo", "hi"), ranks.select(F.col("rank").alias("v")))
    name = lambda c: ranks.select(F.col("rank").alias(c), F.col("rid").alias(f"{c}_id"))
    named = places.withColumnRenamed("rid", "r").join(name("r"), "r").withColumnRenamed("cid", "c").join(name("c"), "c")
    return named.select(F.col("r_id").alias("rid"), F.col("c_id").alias("cid"))


def machine_only(records: DataFrame, cand: DataFrame, mode: str = "pivot", threshold: float = 0.5, seed: int = 0) -> DataFrame:
    """No questions: pivot or closure on scores above a threshold."""
    links = cand.where(F.col("f") > threshold).select("a", "b")
    return closure(records, links) if mode == "closure" else pivot_on(records, links, seed)


def ask_all(records: DataFrame, cand: DataFrame, crowd, cluster: str = "full_refine", seed: int = 0, near: DataFrame | None = None, one_task_pairs: int = ARRAY_EDGES) -> tuple[DataFrame, Ledger]:
    """Every candidate in one batch, then a clustering of the answers.

    ``cluster``: "closure", "pivot", "full_refine" (pivot, then every gaining split and merge), or
    "sorted_neighbourhood", which keeps the positive pairs that ``near`` (a, b) also holds; see :func:`near_by_keys`.
    Up to ``one_task_pairs`` candidates, one task goes through the splits and merges.
    """
    ledger = Ledger(records.sparkSession, crowd)
    ledger.ask(cand, new=True)
    good = materialise(ledger.asked.where(positive()).select("a", "b"), "positive")
    if cluster == "closure":
        return closure(records, good), ledger
    if cluster == "sorted_neighbourhood":
        return closure(records, good.join(near, ["a", "b"], "left_semi")), ledger
    clusters = pivot_on(records, good, seed)
    if cluster == "full_refine":
        if ledger.batches and ledger.asked.count() <= one_task_pairs:
            return free_in_arrays(smallest_names(clusters), ledger), ledger
        blocks = looked_up(materialise(components(cand).select("rid", F.col("cid").alias("block")), "blocks"))
        release(records.sparkSession)
        # the ledger holds every candidate with its answer
        clusters = free_phase(looked_up(materialise(smallest_names(clusters), "clusters")), ledger.asked.select("a", "b", "f", "fc"), blocks)
    return clusters, ledger


def near_by_keys(records: DataFrame, window: int = 10) -> DataFrame:
    """Pairs within ``window`` places of each other in the order of any of the sort keys."""
    out = None
    for key in sort_keys().values():
        pairs = sorted_neighbourhood(records, key, window)
        out = pairs if out is None else out.unionByName(pairs)
    return out.distinct()


def sort_keys() -> dict[str, Column]:
    """The whole text in lower case, and the tokens in order."""
    return {"front": F.lower("text"), "sorted": F.array_join(F.array_sort("tokens"), " ")}


#: A component's candidates that one task takes as a whole; more are an error of the methods without another form.
MAX_COMPONENT_PAIRS = 2_000_000
#: Larger components are read from the written table, where the method has a form over arrays.
READ_PAIRS = 1_000_000


def by_component(records: DataFrame, cand: DataFrame, crowd, run, most: int = MAX_COMPONENT_PAIRS, arrays=None, read_pairs: int = READ_PAIRS) -> tuple[DataFrame, Ledger]:
    """A method whose questions depend on one another only within a component of the candidates.

    ``run(pairs)`` is the state machine of one component of ``most`` pairs at most, a task each; it gives the clusters and
    the number of each pair's question, 0 for none. All components ask their first questions together, then their second ones. The crowd's answers travel with the candidates and
    are read when asked only, so the crowd must be one that has them: simulated or replayed. With ``arrays(a, b, f, yes)``, the
    state machine over arrays, ``run`` is not needed: a task takes many components, and one above ``read_pairs`` is read by its own.
    """
    spark = records.sparkSession
    block = looked_up(materialise(components(cand).select(F.col("rid").alias("a"), F.col("cid").alias("block")), "blocks"))
    release(spark)
    rows = materialise(told(crowd, cand.select("a", "b", "f")).select("a", "b", "f", "n_yes", "n_votes").join(block, "a"), "answers")
    sizes = materialise(rows.groupBy("block").count(), "sizes")
    largest = sizes.agg(F.max("count")).first()[0] or 0
    if largest > most:
        raise ValueError(f"a component has {largest} candidates; this method goes through them one by one")

    def work(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["a", "b"])
        cid, batch = run(pdf) if arrays is None else arrays(*[pdf[c].to_numpy() for c in "abf"], (2 * pdf["n_yes"] > pdf["n_votes"]).to_numpy())
        batch = batch if arrays is None else _within(pdf["block"].to_numpy(), batch)
        label = pd.DataFrame({"rid": list(cid.keys()), "cid": list(cid.values())})
        asked = pdf.assign(batch_no=batch)[batch > 0]
        ints = dict.fromkeys(["rid", "cid", "a", "b", "n_yes", "n_votes", "batch_no"], "Int64")
        return pd.concat([label.astype("Int64"), asked])[[*ints, "f"]].astype(ints)

    # as many as fit into the candidates, a million each
    large = {r["block"]: r["count"] for r in sizes.where(F.col("count") > read_pairs).collect()} if arrays else {}
    inner = rows.where(~F.col("block").isin(list(large))) if large else rows
    by = F.col("block")
    if arrays:  # many small components a task, which do not touch one another
        total = sizes.where(F.col("count") <= read_pairs).agg(F.coalesce(F.sum("count"), F.lit(0))).first()[0]
        by = F.pmod(F.xxhash64("block"), F.lit(max(12, total // 250_000))).alias("share")
    done = materialise(inner.groupBy(by).applyInPandas(work, "rid bigint, cid bigint, a bigint, b bigint, n_yes bigint, n_votes bigint, batch_no bigint, f double"), "components")
    asked, label = with_confidence(done.where("a IS NOT NULL").drop("rid", "cid")), done.where("rid IS NOT NULL").select("rid", "cid")
    if large:
        more = materialise(_large_components(spark, rows.scratch_path, large, arrays), "components")
        asked = asked.unionByName(asked_of(more))
        label = label.unionByName(more.where("kind = 'cluster'").select(F.col("x").alias("rid"), F.col("y").alias("cid")))
    discard(rows)
    ledger = Ledger(spark, crowd)
    ledger.take(asked)
    return records.select("rid").join(label, "rid", "left").select("rid", F.coalesce("cid", "rid").alias("cid")), ledger


def _within(block: np.ndarray, asked: np.ndarray) -> np.ndarray:
    """Question numbers within each block, from numbers over several; 0 stays."""
    out, at = np.zeros(len(asked), np.int64), np.flatnonzero(asked)
    at = at[np.lexsort((asked[at], block[at]))]
    begin = np.flatnonzero(np.diff(block[at], prepend=block[at[0]] - 1)) if len(at) else at
    out[at] = np.arange(len(at)) - np.repeat(begin, np.diff(np.append(begin, len(at)))) + 1
    return out


def _large_components(spark: SparkSession, folder: str, sizes: dict[int, int], arrays) -> DataFrame:
    """``arrays`` on every block of the folder's pairs (a, b, f, n_yes, n_votes, block), a task each."""

    def of(block: int):
        for batch in batches_of(folder, ["a", "b", "f", "n_yes", "n_votes", "block"]):
            some = batch.filter(pa.array(batch.column("block").to_numpy() == block))
            if len(some):
                yield [some.column(c).to_numpy() for c in ("a", "b", "f", "n_yes", "n_votes")]

    def work(block: int) -> Iterator[pa.RecordBatch]:
        n, at = sizes[block], 0
        a, b, f, yes = np.empty(n, np.int64), np.empty(n, np.int64), np.empty(n), np.empty(n, bool)
        for x, y, score, n_yes, n_votes in of(block):
            here = slice(at, at := at + len(x))
            a[here], b[here], f[here], yes[here] = x, y, score, 2 * n_yes > n_votes
        ids, (x, y) = local.numbered(a, b)
        del a, b
        cid, asked = arrays(x, y, f, yes)
        yield done_rows("cluster", x=ids[np.fromiter(cid.keys(), np.int64)], y=ids[np.fromiter(cid.values(), np.int64)])
        at = 0
        for rows in of(block):
            n = asked[at : at + len(rows[0])]
            at += len(n)
            yield done_rows("asked", n=n[n > 0], **{c: v[n > 0] for c, v in zip("xyfpq", rows, strict=True)})

    return on_files(spark, work, DONE, list(sizes))


def transitive_serial(records: DataFrame, cand: DataFrame, crowd) -> tuple[DataFrame, Ledger]:
    """Transitive deduction by falling score, one question at a time in each component."""

    def run(pdf: pd.DataFrame) -> tuple[dict, np.ndarray]:
        pairs = list(zip(pdf["a"].tolist(), pdf["b"].tolist(), strict=True))
        answers = dict(zip(pairs, zip(pdf["n_yes"].tolist(), pdf["n_votes"].tolist(), strict=True), strict=True))
        book = local.Book(dict(zip(pairs, pdf["f"].tolist(), strict=True)), answers)
        cid = local.transitive_by_score(sorted({v for p in pairs for v in p}), book, "serial")
        return local.smallest_names(cid), np.array([book.asked.get(p, 0) for p in pairs])

    return by_component(records, cand, crowd, run)


def transitive_by_node(records: DataFrame, cand: DataFrame, crowd, read_pairs: int = READ_PAIRS) -> tuple[DataFrame, Ledger]:
    """Transitive deduction by records of falling expected number of duplicates."""

    return by_component(records, cand, crowd, None, ARRAY_EDGES, local.transitive_by_node_arrays, read_pairs)


def transitive_by_score(records: DataFrame, cand: DataFrame, crowd) -> tuple[DataFrame, Ledger]:
    """Transitive deduction by falling score, asked in waves.

    A wave holds the pairs that are needed even if all earlier open pairs were a yes: the forest that
    a scan by falling score builds over the components known so far, found by rounds in which every
    component takes its best open pair.
    """
    ledger = Ledger(records.sparkSession, crowd)
    left = materialise(row_numbers(cand.select("a", "b", "f"), [F.desc("f"), F.col("a"), F.col("b")], "place"), "open-pairs")
    label = records.select("rid", F.col("rid").alias("cid"))
    while True:
        label = materialise(label, "labels")
        named = _named(left, label)
        no = ledger.asked.where(~positive()).select("a", "b") if ledger.batches else None
        if no is not None:
            apart = _named(no, label).where("ca <> cb").select(F.least("ca", "cb").alias("x"), F.greatest("ca", "cb").alias("y")).distinct()
            named = named.withColumn("x", F.least("ca", "cb")).withColumn("y", F.greatest("ca", "cb")).join(apart, ["x", "y"], "left_anti")
        left = materialise(named.where("ca <> cb").select("a", "b", "f", "place", "ca", "cb"), "open-pairs")
        if left.isEmpty():
            return label, ledger
        wave = _forest(left)
        left = left.drop("ca", "cb")
        ledger.ask(wave)
        label = _settled(records, ledger.asked)


def _settled(records: DataFrame, asked: DataFrame) -> DataFrame:
    """Clusters by the yes answers; where a no contradicts them, the answers count in the order they came.

    Only components with a contradiction go through a task of their own.
    """
    label = materialise(closure(records, asked.where(positive()).select("a", "b")), "labels")
    inside = _named(asked.withColumn("yes", positive()), label).where("ca = cb")
    bad = inside.where(~F.col("yes")).select("ca").distinct()
    rows = materialise(inside.join(bad, "ca", "left_semi").select(F.col("ca").alias("block"), "a", "b", "f", "yes", "batch_no"), "contradictions")
    if rows.isEmpty():
        return label

    def settle(pdf: pd.DataFrame) -> pd.DataFrame:
        known = local.Deductions()
        order = pdf.assign(down=-pdf["f"]).sort_values(["batch_no", "down", "a", "b"])
        for a, b, yes in zip(order["a"].tolist(), order["b"].tolist(), order["yes"].tolist(), strict=True):
            if known.follows((a, b)) is None:
                known.learn((a, b), yes)
        ids = sorted({*pdf["a"].tolist(), *pdf["b"].tolist()})
        return pd.DataFrame({"rid": ids, "new": [known.sets.find(v) for v in ids]})

    fixed = rows.groupBy("block").applyInPandas(settle, "rid bigint, new bigint")
    return label.join(fixed, "rid", "left").select("rid", F.coalesce("new", "cid").alias("cid"))


def _named(pairs: DataFrame, label: DataFrame) -> DataFrame:
    side = lambda c: label.select(F.col("rid").alias(c), F.col("cid").alias(f"c{c}"))
    return pairs.join(side("a"), "a").join(side("b"), "b")


def _forest(pairs: DataFrame) -> DataFrame:
    """The pairs that join two trees in a scan by ``place``, by rounds of every tree's first pair."""
    edges, taken = materialise(pairs.select("a", "b", "f", "place", F.col("ca").alias("u"), F.col("cb").alias("v")), "forest"), None
    while not edges.isEmpty():
        ends = edges.select(F.col("u").alias("t"), F.struct("place", "a", "b", "f", "u", "v").alias("e")).unionByName(edges.select(F.col("v").alias("t"), F.struct("place", "a", "b", "f", "u", "v").alias("e")))
        best = materialise(ends.groupBy("t").agg(F.min("e").alias("e")).select("e.*").distinct(), "best")
        taken = best.select("a", "b", "f") if taken is None else taken.unionByName(best.select("a", "b", "f"))
        name = components(best.select(F.col("u").alias("a"), F.col("v").alias("b")))
        side = lambda c: name.select(F.col("rid").alias(c), F.col("cid").alias(f"t{c}"))  # noqa: E731, B023
        edges = edges.join(side("u"), "u", "left").join(side("v"), "v", "left")
        edges = edges.select("a", "b", "f", "place", F.coalesce("tu", "u").alias("u"), F.coalesce("tv", "v").alias("v")).where("u <> v")
        edges = materialise(edges, "forest")
    return taken


def budgeted_rescoring(records: DataFrame, cand: DataFrame, crowd, limit: int, batch: int = 50, m: int = 20, seed: int = 0, one_task_pairs: int = ARRAY_EDGES) -> tuple[DataFrame, Ledger]:
    """Ask the pairs whose estimated confidence is nearest one half until the budget is spent.

    Up to ``one_task_pairs`` candidates, one task goes through the batches; above, each is a pass over the candidates.
    """
    ledger = Ledger(records.sparkSession, crowd)
    if limit > 0 and cand.count() <= one_task_pairs:
        rows = materialise(told(crowd, cand.select("a", "b", "f")).select("a", "b", "f", "n_yes", "n_votes"), "answers")
        folder = rows.scratch_path

        def work() -> Iterator[pa.RecordBatch]:
            _, (x, y) = local.numbered(*arrays_of(folder, {"a": np.int64, "b": np.int64}))
            f, n_yes, n_votes = arrays_of(folder, {"f": np.float64, "n_yes": np.int32, "n_votes": np.int32})
            yield from asked_rows(folder, local.rescoring_batches(x, y, f, n_yes / n_votes, limit, batch, m))

        ledger.take(asked_of(materialise(on_files(records.sparkSession, work, DONE), "asked")))
        discard(rows)
        release(records.sparkSession)
    while True:
        pairs = materialise(pair_view(cand, ledger, "histogram", m), "pairs")
        spent = ledger.asked.count() if ledger.batches else 0
        room = min(batch, limit - spent)
        open_ = pairs.where(F.col("fc").isNull())
        if room <= 0 or open_.isEmpty():
            break
        ledger.ask(open_.orderBy(F.round(F.abs(F.col("est") - 0.5), 9), "a", "b").limit(room))
    return pivot_on(records, pairs.where(F.col("est") > 0.5).select("a", "b"), seed), ledger


def pivot_best_of(records: DataFrame, cand: DataFrame, n_runs: int = 5, score: str = "f") -> DataFrame:
    """The cheapest of several pivot clusterings by disagreement with given scores."""
    from crowddedup.operators.measures import disagreement

    best = None
    for seed in range(n_runs):
        clusters = materialise(pivot_on(records, cand.where(F.col(score) > 0.5).select("a", "b"), seed), "clusters")
        cost = round(disagreement(clusters, cand, score).first()[0], 9)
        if best is None or cost < best[0]:
            best = (cost, clusters)
    return best[1]


def best_element_move(clusters: DataFrame, cand: DataFrame, max_block_rows: int = 200_000) -> DataFrame:
    """Moves of single records that lower the disagreement with ``f``, best first, until none does.

    No move leaves a component of the candidates, so each component's order is its own: components up to
    ``max_block_rows`` candidates are a task each, larger ones make their best move in every round.
    """
    blocks = materialise(components(cand).select("rid", F.col("cid").alias("block")), "blocks")
    edges = materialise(cand.select("a", "b", "f").join(blocks.withColumnRenamed("rid", "a"), "a"), "edges")
    size = edges.groupBy("block").agg(F.count("*").alias("n"))
    small, large = size.where(F.col("n") <= max_block_rows).select("block"), size.where(F.col("n") > max_block_rows).select("block")
    clusters = materialise(smallest_names(clusters), "clusters")
    node = clusters.join(blocks, "rid").select("block", F.col("rid").alias("x"), F.col("cid").alias("y"), F.lit(None).cast("double").alias("f"))
    rows = node.unionByName(edges.select("block", F.col("a").alias("x"), F.col("b").alias("y"), "f")).join(small, "block", "left_semi")

    def settle(pdf: pd.DataFrame) -> pd.DataFrame:
        n, e = pdf[pdf["f"].isna()], pdf[pdf["f"].notna()]
        scores = dict(zip(zip(e["x"].tolist(), e["y"].tolist(), strict=True), e["f"].tolist(), strict=True))
        cid = local.best_element_move(dict(zip(n["x"].tolist(), n["y"].tolist(), strict=True)), scores)
        return pd.DataFrame({"rid": list(cid.keys()), "new": list(cid.values())})

    done = rows.groupBy("block").applyInPandas(settle, "rid bigint, new bigint")
    if not large.isEmpty():
        of_large = materialise(blocks.join(large, "block", "left_semi"), "blocks")
        moved = _move_rounds(clusters.join(of_large, "rid"), edges.join(large, "block", "left_semi"))
        done = done.unionByName(moved.select("rid", F.col("cid").alias("new")))
    return clusters.join(done, "rid", "left").select("rid", F.coalesce("new", "cid").alias("cid"))


def _move_rounds(named: DataFrame, edges: DataFrame) -> DataFrame:
    """The best move of every block (``rid, cid, block``), again and again, until none lowers the cost."""
    sym = edges.select(F.col("a").alias("rid"), F.col("b").alias("u"), "f").unionByName(edges.select(F.col("b").alias("rid"), F.col("a").alias("u"), "f"))
    sym = materialise(sym, "edges")
    while True:
        size = named.groupBy("cid").agg(F.count("*").alias("n"))
        to = sym.join(named.select(F.col("rid").alias("u"), F.col("cid").alias("t")), "u").groupBy("rid", "t").agg(F.sum("f").alias("s"))
        own = named.join(size, "cid").join(to.withColumnRenamed("t", "cid"), ["rid", "cid"], "left")
        own = own.select("rid", "cid", "block", (2 * F.coalesce("s", F.lit(0.0)) - (F.col("n") - 1)).alias("stay"))
        alone = own.select("block", "rid", F.round("stay", 9).alias("down"), F.lit(0).alias("joins"), F.col("rid").alias("t"))
        join = own.join(to, "rid").where("t <> cid").join(size.withColumnRenamed("cid", "t"), "t")
        join = join.select("block", "rid", F.round(F.col("stay") + F.col("n") - 2 * F.col("s"), 9).alias("down"), F.lit(1).alias("joins"), "t")
        best = alone.unionByName(join).groupBy("block").agg(F.min(F.struct("down", "rid", "joins", "t")).alias("m")).select("m.*")
        best = materialise(best.where(F.col("down") < -local.EPS).select("rid", "joins", F.col("t").alias("to")), "moves")
        if best.isEmpty():
            return named.select("rid", "cid")
        name = F.when(F.col("joins") == 0, F.concat(F.lit("alone:"), "rid")).otherwise(F.concat(F.lit("cluster:"), F.coalesce("to", "cid")))
        moved = named.join(best, "rid", "left").select("rid", "block", name.alias("cid"))
        label = smallest_names(moved.select("rid", "cid"))
        named = materialise(moved.drop("cid").join(label, "rid").select("rid", "cid", "block"), "clusters")


def parallel_pivot(records: DataFrame, cand: DataFrame, rate: float = 0.1, seed: int = 0, threshold: float = 0.5) -> DataFrame:
    """Several random pivots a round without rank order between them; a record joins its smallest drawn neighbour.

    Records without a neighbour are alone and take no part in the rounds.
    """
    links = cand.where(F.col("f") > threshold)
    sym = materialise(both_directions(links), "edges")
    left, done, n = materialise(sym.select(F.col("src").alias("rid")).distinct(), "left"), None, 0
    while not left.isEmpty():
        drawn = materialise(left.where(unit(seed, n, F.col("rid")) < rate), "drawn")
        if drawn.isEmpty():
            drawn = materialise(left.agg(F.min("rid").alias("rid")), "drawn")
        near = sym.join(drawn.select(F.col("rid").alias("dst")), "dst", "left_semi").groupBy("src").agg(F.min("dst").alias("cid"))
        joined = left.join(drawn, "rid", "left_anti").join(near.withColumnRenamed("src", "rid"), "rid")
        got = materialise(drawn.select("rid", F.col("rid").alias("cid")).unionByName(joined), "clustered")
        done = got if done is None else done.unionByName(got)
        left = materialise(left.join(got, "rid", "left_anti"), "left")
        n += 1
    if done is None:
        return records.select("rid", F.col("rid").alias("cid"))
    return records.select("rid").join(done, "rid", "left").select("rid", F.coalesce("cid", "rid").alias("cid"))


def sampled_generalisation(records: DataFrame, cand: DataFrame, crowd, n_samples: int = 5, sample_size: int = 40, seed: int = 0) -> tuple[DataFrame, Ledger]:
    """Let the crowd judge the candidates of small samples, learn the score threshold, take the closure.

    The answers fitted are at most ``n_samples`` times the pairs of ``sample_size`` records.
    """
    ledger = Ledger(records.sparkSession, crowd)
    for i in range(n_samples):
        some = materialise(records.select("rid").orderBy(unit(seed, "sample", i, F.col("rid")), "rid").limit(sample_size), "sample")
        some = looked_up(some)
        side = lambda c: some.select(F.col("rid").alias(c))  # noqa: E731, B023
        ledger.ask(cand.join(side("a"), "a", "left_semi").join(side("b"), "b", "left_semi"))
    rows = [tuple(r) for r in ledger.asked.select("f", positive()).collect()]
    return closure(records, cand.where(F.col("f") >= local.score_cut(rows)).select("a", "b")), ledger

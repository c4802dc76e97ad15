"""The machine phase: candidate pairs ``a < b`` with similarity strictly above a threshold.

Records are ``rid, tokens`` with distinct tokens; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from crowddedup.functions.similarity import dice, jaccard, overlap, set_cosine
from crowddedup.operators.tiles import similar_pairs
from crowddedup.plans.ranking import row_numbers
from crowddedup.plans.scratch import looked_up, materialise

METRICS = {"jaccard": jaccard, "dice": dice, "overlap": overlap, "set_cosine": set_cosine}


def _sides(records: DataFrame, *more: str) -> tuple[DataFrame, DataFrame]:
    side = lambda c: records.select(F.col("rid").alias(c), *[F.col(m).alias(f"{m}_{c}") for m in more])
    return side("a"), side("b")


def candidates_brute(records: DataFrame, tau: float, metric: str = "jaccard") -> DataFrame:
    """All pairs, for tests and very small tables: a nested-loop join."""
    x, y = _sides(records, "tokens")
    f = METRICS[metric](F.col("tokens_a"), F.col("tokens_b"))
    return x.join(y, F.col("a") < F.col("b")).select("a", "b", f.alias("f")).where(F.col("f") > tau)


def candidates_token_join(records: DataFrame, tau: float) -> DataFrame:
    """Jaccard by counting shared tokens: a self-join on the token, then one count a pair."""
    rows = records.select("rid", F.size("tokens").alias("n"), F.explode("tokens").alias("token"))
    x, y = (rows.select("token", F.col("rid").alias(c), F.col("n").alias(f"n{c}")) for c in "ab")
    both = x.join(y, "token").where("a < b").groupBy("a", "b", "na", "nb").agg(F.count("*").alias("c"))
    return both.select("a", "b", (F.col("c") / (F.col("na") + F.col("nb") - F.col("c"))).alias("f")).where(F.col("f") > tau)


def ordered_tokens(records: DataFrame) -> DataFrame:
    """``rid, n, toks``: every record's tokens, rarest first: ascending document frequency, then the token."""
    rows = records.select("rid", F.explode("tokens").alias("token"))
    df = rows.groupBy("token").agg(F.count("*").alias("df"))
    keyed = rows.join(df, "token").groupBy("rid").agg(F.sort_array(F.collect_list(F.struct("df", "token"))).alias("by"))
    return keyed.select("rid", F.size("by").alias("n"), F.transform("by", lambda t: t["token"]).alias("toks"))


def candidates(records: DataFrame, tau: float = 0.3, metric: str = "jaccard", collapse_identical: bool = False, salts: int = 12) -> DataFrame:
    """Exact candidates by prefix and length filters, then verification; see :mod:`crowddedup.operators.tiles`.

    Blocks of records meet in tasks, ``salts`` of them at least. Only each record's rarest tokens are compared at
    first, and a few more than needed for one in common, so that several have to be. ``records`` are read twice and
    not written down but as hashed tokens. Metrics other than Jaccard are verified on the candidates of the Jaccard
    bound that they imply.
    """
    if metric != "jaccard":
        # dice > t iff jaccard > t / (2 - t); cosine above t makes the smaller set over t * t of the larger and
        # jaccard over t * t; overlap above t only implies a shared token
        bound = {"dice": tau / (2 - tau), "set_cosine": tau * tau * (1 - 1e-9)}.get(metric, 0.0)
        found = candidates(records, bound, salts=salts)
        x, y = _sides(records, "tokens")
        f = METRICS[metric](F.col("tokens_a"), F.col("tokens_b"))
        return found.select("a", "b").join(x, "a").join(y, "b").select("a", "b", f.alias("f")).where(F.col("f") > tau)
    if collapse_identical:
        return _collapsed(records, tau, salts)
    return similar_pairs(records, tau, salts)


def _heads(records: DataFrame) -> DataFrame:
    """``rid, tokens, head``: the smallest record with the same tokens."""
    keyed = records.where(F.size("tokens") > 0).select("rid", F.sha2(F.array_join(F.array_sort("tokens"), "\x1f"), 256).alias("key"), "tokens")
    return keyed.join(keyed.groupBy("key").agg(F.min("rid").alias("head")), "key").drop("key")


def expand_identical(records: DataFrame, collapsed: DataFrame) -> DataFrame:
    """All pairs behind those of ``candidates(.., collapse_identical=True)``: as many as the copies have, for small groups."""
    names = materialise(_heads(records).select("rid", "head"), "heads")
    side = lambda c: names.select(F.col("head").alias(c), F.col("rid").alias(f"r{c}"))
    ends = [F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")]
    across = collapsed.where("f < 1").join(side("a"), "a").join(side("b"), "b").select(*ends, "f")
    within = side("a").join(side("b").withColumnRenamed("b", "a"), "a").where("ra < rb").select(*ends, F.lit(1.0).alias("f"))
    return across.unionByName(within)


def count_expanded(collapsed: DataFrame) -> DataFrame:
    """``candidates``: how many pairs are behind those of ``candidates(.., collapse_identical=True)``."""
    size = collapsed.where("f = 1").groupBy(F.col("a").alias("head")).agg((F.count("*") + 1).alias("n"))
    side = lambda c: size.select(F.col("head").alias(c), F.col("n").alias(f"n{c}"))
    across = collapsed.where("f < 1").join(side("a"), "a", "left").join(side("b"), "b", "left")
    pairs = across.select((F.coalesce("na", F.lit(1)) * F.coalesce("nb", F.lit(1))).alias("n"))
    within = size.select(F.expr("n * (n - 1) div 2").alias("n"))
    return pairs.unionByName(within).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("bigint").alias("candidates"))


def copies_of(records: DataFrame) -> DataFrame:
    """``rid, head``: every record whose tokens a smaller one has, with the smallest that has them.

    Only digests are shuffled; a record without tokens is no copy.
    """
    digest = F.unhex(F.sha2(F.array_join(F.array_sort("tokens"), "\x1f"), 256)).alias("key")
    keyed = materialise(records.where(F.size("tokens") > 0).select("rid", digest), "digests")
    shared = keyed.groupBy("key").agg(F.min("rid").alias("head"), F.count("*").alias("n")).where("n > 1")
    return materialise(keyed.join(shared, "key").where("rid > head").select("rid", "head"), "copies")


def without_copies(records: DataFrame, copies: DataFrame) -> DataFrame:
    """One record of every class; the records' texts and tokens stay in place where the copies are few."""
    return records.join(looked_up(copies.select("rid")), "rid", "left_anti")


def _collapsed(records: DataFrame, tau: float, salts: int) -> DataFrame:
    """Identical token sets first, so that c copies cost one record; the copies' pairs are stars."""
    copies = copies_of(records)
    found = candidates(without_copies(records, copies).select("rid", "tokens"), tau, salts=salts)
    return found.unionByName(copies.select(F.col("head").alias("a"), F.col("rid").alias("b"), F.lit(1.0).alias("f")))


def candidates_minhash(records: DataFrame, tau: float, bands: int = 20, rows: int = 3) -> DataFrame:
    """Approximate candidates by banded minimum hashes, verified; recall is below 1 near tau."""
    hashed = F.transform("tokens", lambda t: F.xxhash64(t))
    low = lambda i: F.array_min(F.transform("h", lambda x: F.xxhash64(x, F.lit(i))))
    signed = records.where(F.size("tokens") > 0).select("rid", "tokens", hashed.alias("h"))
    keys = [F.struct(F.lit(j).alias("band"), F.xxhash64(*[low(j * rows + r) for r in range(rows)]).alias("key")) for j in range(bands)]
    entry = signed.select("rid", F.explode(F.array(*keys)).alias("e")).select("rid", "e.band", "e.key")
    x, y = (entry.select("band", "key", F.col("rid").alias(c)) for c in "ab")
    pairs = x.join(y, ["band", "key"]).where("a < b").select("a", "b").distinct()
    sa, sb = _sides(records, "tokens")
    f = jaccard(F.col("tokens_a"), F.col("tokens_b"))
    return pairs.join(sa, "a").join(sb, "b").select("a", "b", f.alias("f")).where(F.col("f") > tau)


def sorted_neighbourhood(records: DataFrame, key: Column, window: int, block: Column | None = None) -> DataFrame:
    """Pairs of records within ``window`` places of each other in key order.

    With ``block``, the order is within blocks, so that no task sorts everything; without it the ranks
    are global and the neighbours meet by a range-bucketed self-join.
    """
    keyed = records.select("rid", key.alias("key"), (block if block is not None else F.lit(None).cast("string")).alias("block"))
    if block is not None:
        order = Window.partitionBy("block").orderBy("key", "rid")
        near = F.array(*[F.lead("rid", i).over(order) for i in range(1, window)])
        pairs = keyed.select("rid", F.explode(near).alias("other")).where("other IS NOT NULL")
    else:
        ranked = materialise(row_numbers(keyed.select("rid", "key"), [F.col("key"), F.col("rid")], "place").select("rid", "place"), "neighbours")
        cell = lambda shift: F.floor(F.col("place") / window) + shift
        x = ranked.select("rid", "place", F.explode(F.array(cell(0), cell(1))).alias("cell"))
        y = ranked.select(F.col("rid").alias("other"), F.col("place").alias("at"), cell(0).alias("cell"))
        pairs = x.join(y, "cell").where(F.col("at").between(F.col("place") + 1, F.col("place") + (window - 1))).select("rid", "other")
    return pairs.select(F.least("rid", "other").alias("a"), F.greatest("rid", "other").alias("b")).distinct()


def from_scores(scores: DataFrame, tau: float) -> DataFrame:
    """Candidates from a table (a, b, f) of another system: each unordered pair once, its largest f."""
    pairs = scores.where("a <> b").groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).agg(F.max("f").alias("f"))
    return pairs.where(F.col("f") > tau)

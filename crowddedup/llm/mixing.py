"""Mixing sources to target weights.

Sizes are summed per source; the mix as a whole takes ``total_share`` of all words, shared out by the
sources' weights. No target exceeds ``max_rate`` times its source's size: what is too much is shared
again among the others by weight until none is above. A source's repetition rate is target / size;
each document is emitted floor(rate) times, plus once more if a hash of the seed and its id falls
below the fraction.

Defined cases: null text has size 0; null sources form one source, after all others; sources are
ordered by code point; sources without words have target 0 and rate 0; repeated rows are documents of
their own with the same draw; an empty table gives an empty result; further columns pass through, and one
that has the name of an added column gets ``_in`` at its end.
Only one row per source is joined back, and no source's rows meet in one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowddedup.llm.columns import by_position, quoted, with_added
from crowddedup.plans.ranking import row_numbers
from crowddedup.plans.scratch import materialise

#: The weights of the sources in their order, repeating.
WEIGHTS = (5, 2, 1)


def word_count(text: Column) -> Column:
    """Number of runs of characters other than ASCII white space; null counts as empty."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def unit_draw(*key: Column) -> Column:
    """A hash of the key as a number from 0 to below 1, the same in any engine with MD5."""
    return F.conv(F.substring(F.md5(F.concat_ws("|", *key)), 1, 8), 16, 10).cast("bigint") / F.lit(2.0**32)


def source_targets(sizes: DataFrame, total_share: float = 1.5, max_rate: float = 2.0) -> DataFrame:
    """``source, source_size, target, rate`` from one row per source (``source, source_size``).

    Each pass sums two numbers over the open sources and closes those whose share is too large; it
    ends when none closes, after as many passes as there are levels of capping.
    """
    order = [F.col("source").isNull(), F.col("source")]
    ranked = row_numbers(sizes, order, "place")
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in WEIGHTS]), ((F.col("place") - 1) % len(WEIGHTS) + 1).cast("int"))
    table = materialise(ranked.withColumn("weight", weight).withColumn("cap", F.col("source_size") * F.lit(float(max_rate))), "sources")
    total = (table.agg(F.sum("source_size")).first()[0] or 0) * total_share
    level = 0.0
    while True:
        closed = F.col("weight") * level > F.col("cap")
        rest, open_weight = table.agg(
            F.lit(total) - F.coalesce(F.sum(F.when(closed, F.col("cap"))), F.lit(0.0)),
            F.coalesce(F.sum(F.when(~closed, F.col("weight"))), F.lit(0.0)),
        ).first()
        if not open_weight:
            break
        higher = rest / open_weight
        if higher <= level:
            break
        level = higher
    target = F.least(F.col("weight") * F.lit(level), F.col("cap"))
    rate = F.when(F.col("source_size") > 0, target / F.col("source_size")).otherwise(F.lit(0.0))
    return table.select("source", "source_size", target.alias("target"), rate.alias("rate"))


def mix(documents: DataFrame, seed: int = 0, total_share: float = 1.5, max_rate: float = 2.0) -> DataFrame:
    """The documents with ``size, source_size, target, rate, copies``; see :func:`emit` for the rows."""
    inner, at = by_position(documents)
    sized = inner.withColumn("size", word_count(F.col(at["text"])))
    sizes = sized.groupBy(F.col(at["source"]).alias("source")).agg(F.sum("size").alias("source_size"))
    targets = source_targets(sizes, total_share, max_rate)
    joined = sized.join(_small(targets), F.col(at["source"]).eqNullSafe(F.col("source")))
    whole = F.floor("rate")
    draw = unit_draw(F.lit(str(seed)), F.coalesce(F.col(at["doc_id"]).cast("string"), F.lit("null")))
    copies = (whole + (draw < F.col("rate") - whole).cast("int")).cast("bigint")
    return with_added(joined, documents.columns, {**{c: F.col(c) for c in ("size", "source_size", "target", "rate")}, "copies": copies})


#: Sources up to this number (about 60 bytes each) are broadcast; more are joined by shuffle.
MAX_BROADCAST_SOURCES = 100_000


def _small(targets: DataFrame) -> DataFrame:
    return F.broadcast(targets) if targets.limit(MAX_BROADCAST_SOURCES + 1).count() <= MAX_BROADCAST_SOURCES else targets


def emit(mixed: DataFrame) -> DataFrame:
    """One row per copy, with the copy's number ``copy``; a column that has this name already gets ``_in`` at its end."""
    taken = mixed.where("copies > 0").select(F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("copies"))), *[F.col(quoted(c)) for c in mixed.columns])
    inner, _ = by_position(taken)
    renamed = inner.select(*[F.col(f"in{i + 1}").alias(f"in{i}") for i in range(len(mixed.columns))], F.col("in0").alias("number"))
    return with_added(renamed, mixed.columns, {"copy": F.col("number")})


def digest(mixed: DataFrame) -> DataFrame:
    return mixed.select("doc_id", "size", "source_size", F.round("target", 6).alias("target"), (F.col("copies") * F.col("size")).alias("taken"))

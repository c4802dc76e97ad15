"""Bounded samples and heads of unbounded tables, without sending a bound's worth from every task."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

_RANGE = 1 << 31


def smallest_hashes(rows: DataFrame, key: str, bound: int) -> DataFrame:
    """The ``bound`` rows with the smallest hashes of ``key``: a fixed sample over all rows.

    A cut on the hash leaves about half as many again, so that the final sort sees few rows however
    many tasks there are. Callers pass rows of ids only and join what they need.
    """
    n = rows.count()
    place = F.pmod(F.xxhash64(key), F.lit(_RANGE))
    if n > 2 * bound:
        rows = rows.where(place < math.ceil(_RANGE * (1.5 * bound + 50) / n))
    return rows.orderBy(place, key).limit(bound)


def _bin(n: Column) -> Column:
    """A step function of a count: exact up to 512, then 64 steps an octave."""
    return F.when(n <= 512, n).otherwise(512 + F.floor(64 * (F.log2(n) - 9))).cast("int")


def frequent(counts: DataFrame, bound: int) -> DataFrame:
    """Rows of a table with a count ``n`` that lie in the highest bins, ``bound`` at most."""
    bins = counts.groupBy(_bin(F.col("n")).alias("bin")).agg(F.count("*").alias("rows")).collect()  # a few thousand bins
    least, total = None, 0
    for r in sorted(bins, key=lambda r: -r["bin"]):
        total += r["rows"]
        if total > bound:
            break
        least = r["bin"]
    return counts.where("false") if least is None else counts.where(_bin(F.col("n")) >= least)

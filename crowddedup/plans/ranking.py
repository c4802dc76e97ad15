"""Global row numbers and running sums without a single-partition window."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from crowddedup.plans.scratch import materialise


def running_totals(df: DataFrame, order: list[Column], totals: dict[str, Column], label: str = "ranked") -> DataFrame:
    """Inclusive running sums over a global order, one column per entry of ``totals``.

    The rows are range-partitioned and sorted, each partition sums on its own, and the partitions'
    grand totals (one row per partition, so broadcast) shift the local sums. No task sees more than
    its own range. ``order`` must be a total order; equal rows get sums in an arbitrary order.
    """
    ranged = df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id())
    ranged = materialise(ranged, label)
    per_part = ranged.groupBy("_part").agg(*[F.sum(c).alias(f"_t_{n}") for n, c in totals.items()])
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    shifts = per_part.select("_part", *[F.coalesce(F.sum(f"_t_{n}").over(before), F.lit(0)).alias(f"_s_{n}") for n in totals])
    local = Window.partitionBy("_part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    summed = ranged.select("*", *[F.sum(c).over(local).alias(f"_l_{n}") for n, c in totals.items()])
    joined = summed.join(F.broadcast(shifts), "_part")
    return joined.select(*df.columns, *[(F.col(f"_l_{n}") + F.col(f"_s_{n}")).alias(n) for n in totals])


def row_numbers(df: DataFrame, order: list[Column], name: str = "rank") -> DataFrame:
    """Global row number from 1 in a total order."""
    return running_totals(df, order, {name: F.lit(1).cast("bigint")})

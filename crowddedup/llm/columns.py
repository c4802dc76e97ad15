"""Columns of any name: operators work on positions, so that no name of a table can clash with one of theirs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def quoted(name: str) -> str:
    return "`" + name.replace("`", "``") + "`"


def by_position(rows: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """The table with columns ``in0, in1, ..``, and the new name of every old one."""
    inner = [f"in{i}" for i in range(len(rows.columns))]
    return rows.toDF(*inner), dict(zip(rows.columns, inner, strict=True))


def outer_names(columns: list[str], added: list[str]) -> list[str]:
    """The table's names beside added ones: a name that clashes (in any case) gets ``_in`` at its end, until it is free."""
    taken = {c.lower() for c in added} | {c.lower() for c in columns}
    out = []
    for c in columns:
        name = c
        if c.lower() in {a.lower() for a in added}:
            while name.lower() in taken:
                name += "_in"
            taken.add(name.lower())
        out.append(name)
    return out


def with_added(result: DataFrame, columns: list[str], added: dict[str, Column]) -> DataFrame:
    """``result`` (with columns ``in0, ..``) under its outer names, and the added columns."""
    names = outer_names(columns, list(added))
    return result.select(*[F.col(f"in{i}").alias(n) for i, n in enumerate(names)], *[c.alias(n) for n, c in added.items()])


def as_before(result: DataFrame, columns: list[str]) -> DataFrame:
    """The columns that an operator passed through, under the names they came with."""
    return result.select(*[F.col(quoted(c)).alias(n) for c, n in zip(result.columns, columns, strict=False)])

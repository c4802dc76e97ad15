"""Names for SQL users: scalar functions, a table function, and typed views."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from crowddedup.functions.similarity import jaro_winkler

#: SQL bodies, inlined by the optimiser: no Python runs.
SQL_FUNCTIONS = {
    "word_set": ("t STRING", "ARRAY<STRING>", r"array_distinct(regexp_extract_all(lower(coalesce(t, '')), '[\\p{L}\\p{N}]+', 0))"),
    "jaccard": ("x ARRAY<STRING>, y ARRAY<STRING>", "DOUBLE", "coalesce(try_divide(size(array_intersect(x, y)), size(array_union(x, y))), 0D)"),
    "crowd_yes": ("n_yes INT, n_votes INT", "BOOLEAN", "2 * n_yes > n_votes"),
}


@udtf(returnType="place int, token string")
class PrefixTokens:
    """The tokens of an ordered array that a candidate join at ``tau`` has to look at."""

    def eval(self, tokens: list, tau: float):
        n = len(tokens or [])
        for i in range(n - int(tau * n + 1e-9)):
            yield i, tokens[i]


@udtf(returnType="a bigint, b bigint")
class PairsOf:
    """All pairs of an array of ids, smaller first; for arrays of a task's size."""

    def eval(self, ids: list):
        ids = sorted(set(ids or []))
        for i, a in enumerate(ids):
            for b in ids[i + 1 :]:
                yield a, b


def register(spark: SparkSession) -> None:
    for name, (args, out, body) in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {out} RETURN {body}")
    spark.udf.register("jaro_winkler", jaro_winkler)
    spark.udtf.register("prefix_tokens", PrefixTokens)
    spark.udtf.register("pairs_of", PairsOf)


def views(**tables: DataFrame) -> None:
    for name, df in tables.items():
        df.createOrReplaceTempView(name)

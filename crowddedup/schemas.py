"""Types of the engine's tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T


def _struct(ddl: str) -> T.StructType:
    kinds = {"bigint": T.LongType(), "int": T.IntegerType(), "double": T.DoubleType(), "string": T.StringType(), "boolean": T.BooleanType(), "timestamp": T.TimestampType(), "array<string>": T.ArrayType(T.StringType())}
    fields = [x.strip().rsplit(" ", 1) for x in ddl.split(",")]
    return T.StructType([T.StructField(n, kinds[k]) for n, k in fields])


RECORDS = _struct("rid bigint, text string, tokens array<string>, n_tok int")
TRUTH = _struct("rid bigint, entity_id bigint")
CANDIDATES = _struct("a bigint, b bigint, f double")
VOTES = _struct("a bigint, b bigint, worker int, vote boolean")
ANSWERS = _struct("a bigint, b bigint, n_yes int, n_votes int, fc double")
ASKED = _struct("a bigint, b bigint, f double, n_yes int, n_votes int, fc double, batch_no int")
CLUSTERS = _struct("rid bigint, cid bigint")
OPERATIONS = _struct("op_id string, kind string, rid bigint, c1 bigint, c2 bigint, est_benefit double, exact_benefit double, cost bigint, ratio double")
ALL = {"records": RECORDS, "truth": TRUTH, "candidates": CANDIDATES, "votes": VOTES, "answers": ANSWERS, "asked": ASKED, "clusters": CLUSTERS, "operations": OPERATIONS}


def conform(df: DataFrame, schema: T.StructType) -> DataFrame:
    """The columns of ``schema`` in its order and types."""
    return df.select(*[df[f.name].cast(f.dataType).alias(f.name) for f in schema])

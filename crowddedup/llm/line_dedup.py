"""Line deduplication with levelled sorted runs, in DataFrame functions only.

A line's key is the line without ASCII white space at its ends, A-Z in lower case; the index
stores a 128-bit hash of it and the smallest document that holds it. The index is a list of sorted
runs: each run is a Parquet table, hash-bucketed and sorted by the hash, so that a merge join reads it
without a shuffle or a sort. A batch of documents

1. reduces its lines to one row per (document, key), then to one per key with the smallest document,
2. merge-joins those keys with the runs, oldest owner first,
3. adds the keys that no run holds as a new run of level 0, and compacts a level that is full into
   one run of the next level.

Batches are ranges of ascending ``doc_id``, so an owner found in a run is always the smaller document.

A line is carried as the place in its text, so the documents are read once more to drop the lines, and
no line is hashed twice. The runs and all working tables are deleted before the call returns.

Defined cases: null and empty texts are one empty line; keys under ``min_chars`` code points are never
dropped; a key repeated only within one document stays; repeated rows of one ``doc_id`` count as one
document, each returned; all rows with a null ``doc_id`` are one document, which sorts first; an empty
table gives an empty result; further columns pass through, and one that has the name of an added column
gets ``_in`` at its end.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from crowddedup.llm.columns import by_position, with_added
from crowddedup.plans.scratch import drop_path, fresh_path

BLANKS = " \t\n\x0b\x0c\r"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def _keys(text: Column) -> Column:
    """The key of every line. Nested transforms: a lambda's repeated terms would be computed again."""
    bare = F.transform(_lines(text), lambda x: F.btrim(x, F.lit(BLANKS)))
    # lower() has a fast path for ASCII and equals translate() there
    return F.transform(bare, lambda x: F.when(F.length(x) == F.octet_length(x), F.lower(x)).otherwise(F.translate(x, UPPER, LOWER)))


def _hash(key: Column, seed: str | None = None) -> Column:
    return F.xxhash64(key) if seed is None else F.xxhash64(F.lit(seed), key)


#: Stands for a null document, which comes before all others.
_NULL_DOC = -(2**63)


@dataclass
class LineIndex:
    """Levelled runs of (h1, h2, owner). ``fan_in`` runs of a level become one run of the next."""

    spark: SparkSession
    fan_in: int = 2
    buckets: int | None = None
    levels: list[list[str]] = field(default_factory=list)
    paths: dict[str, str] = field(default_factory=dict)

    def _tables(self) -> list[str]:
        return [t for level in reversed(self.levels) for t in level]

    def _write_run(self, keys: DataFrame) -> str:
        n = self.buckets or int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        name = f"line_run_{uuid.uuid4().hex}"
        self.paths[name] = fresh_path(self.spark, name)
        spread = keys.select("h1", "h2", "owner").repartition(n, "h1", "h2")
        spread.write.format("parquet").option("compression", "none").bucketBy(n, "h1", "h2").sortBy("h1", "h2").option("path", self.paths[name]).saveAsTable(name)
        return name

    def owners(self) -> DataFrame:
        """All runs as one table; a key is in one run only.

        Read by path, without the buckets: a join with all lines is shuffled on both sides, so that
        adaptive execution can split the partition of a line that stands in very many documents.
        """
        paths = [self.paths[t] for t in self._tables()]
        return self.spark.read.schema("h1 bigint, h2 bigint, owner bigint").parquet(*paths)

    def unseen(self, keys: DataFrame) -> DataFrame:
        """Keys that no run holds: one merge anti-join a run."""
        for t in self._tables():
            keys = keys.join(self.spark.table(t).select("h1", "h2").hint("merge"), ["h1", "h2"], "left_anti")
        return keys

    def add(self, keys: DataFrame) -> None:
        """Add a batch's own keys as a run, then compact full levels upwards."""
        run, at = self._write_run(keys), 0
        while True:
            if at == len(self.levels):
                self.levels.append([])
            self.levels[at].append(run)
            if len(self.levels[at]) < self.fan_in:
                return
            merged, old = None, self.levels[at]
            for t in old:
                part = self.spark.table(t)
                merged = part if merged is None else merged.unionByName(part)
            run, self.levels[at] = self._write_run(merged), []
            for t in old:
                self._drop(t)
            at += 1

    def _drop(self, table: str) -> None:
        self.spark.sql(f"DROP TABLE {table}")
        drop_path(self.spark, self.paths.pop(table))

    def close(self) -> None:
        """Drop all runs."""
        for t in self._tables():
            self._drop(t)
        self.levels = []


#: Line keys that one batch adds to the index; a table has ``MIN_BATCHES`` batches at least.
BATCH_KEYS = 200_000_000
MIN_BATCHES = 4


def _batches(documents: DataFrame, n_batches: int) -> list[Column]:
    """Conditions on ``doc`` that split the table into ascending ranges of like size."""
    shares = [i / n_batches for i in range(1, n_batches)]
    found = documents.agg(F.percentile_approx("doc_id", shares, 1000)).first()[0] if shares else None
    cuts = sorted({int(c) for c in found or ()})
    edges = [None, *cuts, None]
    doc, out = F.col("doc"), []
    for low, high in zip(edges, edges[1:], strict=False):
        above = F.lit(True) if low is None else doc > low
        out.append(above if high is None else above & (doc <= high))
    return out


def _written(df: DataFrame, label: str, compression: str | None = None) -> tuple[DataFrame, str]:
    path = fresh_path(df.sparkSession, label)
    df.write.parquet(path, compression=compression)
    return df.sparkSession.read.schema(df.schema).parquet(path), path


def dropped_lines(documents: DataFrame, min_chars: int = 10, n_batches: int | None = None, fan_in: int = 2) -> tuple[DataFrame, str]:
    """(doc, text_hash, pos) of every line that its document must give up, and the folder it is written to.

    ``doc`` is ``doc_id``, or the smallest long for null; rows that share an id are told apart by their texts' hashes.
    """
    spark = documents.sparkSession
    lines = documents.select(_doc().alias("doc"), _text_hash().alias("text_hash"), F.posexplode(_keys(F.col("text"))).alias("pos", "key"))
    lines = lines.where(F.length("key") >= min_chars)
    # hashes do not compress, and the codec's buffers live outside the heap
    held, path = _written(lines.select("doc", "text_hash", "pos", _hash(F.col("key")).alias("h1"), _hash(F.col("key"), "second").alias("h2")), "line-keys", "none")
    index = LineIndex(spark, fan_in)
    for cond in _batches(documents, n_batches or max(MIN_BATCHES, -(-held.count() // BATCH_KEYS))):
        own = held.where(cond).groupBy("h1", "h2").agg(F.min("doc").alias("owner"))
        index.add(index.unseen(own))
    lost = held.join(index.owners(), ["h1", "h2"]).where(F.col("owner") < F.col("doc"))
    lost, lost_path = _written(lost.select("doc", "text_hash", "pos"), "lost-lines")
    index.close()
    drop_path(spark, path)
    return lost, lost_path


def _doc() -> Column:
    return F.coalesce(F.col("doc_id"), F.lit(_NULL_DOC).cast("bigint"))


def _text_hash() -> Column:
    return F.xxhash64(F.coalesce(F.col("text"), F.lit("")))


def dedup_lines(documents: DataFrame, min_chars: int = 10, n_batches: int | None = None, fan_in: int = 2) -> DataFrame:
    """The documents' rows with ``kept_text``, ``n_lines`` and ``n_dropped`` added.

    Keys of at least ``min_chars`` code points held by two documents or more lose all their lines
    except in the smallest document; other lines stay, joined by a line feed. Keys are told apart by the
    128-bit hash. ``n_batches`` is by default one for each ``BATCH_KEYS`` line keys, four at least.
    """
    inner, at = by_position(documents)
    named = inner.withColumn("doc_id", F.col(at["doc_id"])).withColumn("text", F.col(at["text"]))
    lost, _ = dropped_lines(named.select("doc_id", "text"), min_chars, n_batches, fan_in)
    per_text = lost.groupBy("doc", "text_hash").agg(F.collect_set("pos").alias("lost"))
    parts = named.withColumn("doc", _doc()).withColumn("text_hash", _text_hash()).drop("doc_id", "text").join(per_text, ["doc", "text_hash"], "left")
    parts = parts.withColumn("lines", _lines(F.col(at["text"])))
    # array_except keeps the order and looks places up by hash
    places = F.array_except(F.sequence(F.lit(0), F.size("lines") - 1), "lost")
    parts = parts.withColumn("kept", F.when(F.col("lost").isNull(), F.col("lines")).otherwise(F.transform(places, lambda i: F.get("lines", i))))
    added = {
        "kept_text": F.array_join("kept", "\n"),
        "n_lines": F.size("lines").cast("bigint"),
        "n_dropped": (F.size("lines") - F.size("kept")).cast("bigint"),
    }
    return with_added(parts, documents.columns, added)


def digest(deduped: DataFrame) -> DataFrame:
    return deduped.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))

"""Shared working storage: checkpoints and tables that cut lineage.

Everything that has to survive the loss of an executor is written below the folder named by
``spark.checkpoint.dir``. Only a local session that names none gets a temporary folder.
"""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow.parquet as pq
from pyarrow.fs import FileSelector, FileSystem
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_own_folders: dict[str, str] = {}


def scratch_root(spark: SparkSession) -> str:
    """Folder for intermediate tables, shared by driver and executors."""
    configured = spark.conf.get("spark.checkpoint.dir", None)
    if configured:
        return configured.rstrip("/")
    active = spark.sparkContext.getCheckpointDir()
    if active:
        return active.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _own_folders:
        folder = tempfile.mkdtemp(prefix="crowddedup-")
        atexit.register(shutil.rmtree, folder, True)
        spark.sparkContext.setCheckpointDir(f"file://{folder}")
        _own_folders[app] = f"file://{folder}"
    return _own_folders[app]


def fresh_path(spark: SparkSession, label: str) -> str:
    """A path below the shared folder that nobody has used yet."""
    return f"{scratch_root(spark)}/{label}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, label: str = "table", compression: str | None = None) -> DataFrame:
    """Write ``df`` once as Parquet in the shared folder and read it back.

    The result has a one-scan lineage, can be read by several branches without recomputation, and
    outlives any executor. Column order and types stay the same.
    """
    spark = df.sparkSession
    path = fresh_path(spark, label)
    df.write.parquet(path, compression=compression)
    written = spark.read.schema(df.schema).parquet(path)
    written.scratch_path = path
    return written


#: Rows of a table of a few numbers each that every task may hold whole.
LOOKED_UP_ROWS = 1_000_000


def looked_up(df: DataFrame, most_rows: int = LOOKED_UP_ROWS) -> DataFrame:
    """A written table of records' numbers, to be joined to many more pairs: where it is small, the pairs stay in place."""
    return F.broadcast(df) if df.count() <= most_rows else df


def batches_of(folder: str, columns: list[str]) -> Iterator:
    """A written folder's record batches, in the same order at every call; for tasks that read a table themselves."""
    fs, root = FileSystem.from_uri(folder)
    for path in sorted(x.path for x in fs.get_file_info(FileSelector(root)) if x.base_name.endswith(".parquet")):
        with fs.open_input_file(path) as source:
            yield from pq.ParquetFile(source).iter_batches(columns=columns)


def arrays_of(folder: str, columns: dict[str, type]) -> list[np.ndarray]:
    """Columns without nulls as arrays of the given types; a batch at a time is held besides them."""
    fs, root = FileSystem.from_uri(folder)
    n = 0
    for x in fs.get_file_info(FileSelector(root)):
        if x.base_name.endswith(".parquet"):
            with fs.open_input_file(x.path) as source:
                n += pq.ParquetFile(source).metadata.num_rows
    out, at = [np.empty(n, t) for t in columns.values()], 0
    for batch in batches_of(folder, list(columns)):
        for c, into in zip(columns, out, strict=True):
            into[at : at + len(batch)] = batch.column(c).to_numpy(zero_copy_only=False)
        at += len(batch)
    return out


def discard(df: DataFrame) -> None:
    """Delete a table of ``materialise`` that nothing reads any more."""
    drop_path(df.sparkSession, df.scratch_path)


def release(spark: SparkSession) -> None:
    """Let shuffle files of finished jobs go now: Spark deletes them when the driver has collected what refers to them."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def drop_path(spark: SparkSession, path: str) -> None:
    """Delete a folder of the shared storage, by Hadoop's file system of that path."""
    jvm = spark.sparkContext._jvm
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)

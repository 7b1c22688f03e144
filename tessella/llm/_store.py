"""Files in the folder that the driver and all executors share, and sizing helpers.

The folder is the session's ``spark.checkpoint.dir``, or the context's checkpoint folder; a local master (tests) gets one
where neither is set, a cluster must have one.
Python tasks reach it through pyarrow's filesystems, so it may be a mount, HDFS or an object store.
Writes go to a name of the attempt and are then moved, so a lost or repeated attempt leaves whole files.
"""

from __future__ import annotations

import math
import os
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
import pyarrow.fs as pafs
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession, label: str) -> str:
    """A new folder URI under the cluster's shared folder."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        sc = spark.sparkContext
        if sc._jsc.sc().getCheckpointDir().isEmpty():
            if not sc.master.startswith("local[") and sc.master != "local":
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            import tempfile

            sc.setCheckpointDir(tempfile.mkdtemp(prefix="tessella-"))
        base = sc._jsc.sc().getCheckpointDir().get()
    return f"{base.rstrip('/')}/{label}-{uuid.uuid4().hex}"


#: Rows that Spark sends a Python task at once where rows are whole texts: some megabytes in both processes.
SMALL_BATCHES = 1_000
_BATCH = "spark.sql.execution.arrow.maxRecordsPerBatch"


@contextmanager
def _batches(spark: SparkSession, rows: int | None) -> Iterator[None]:
    before = spark.conf.get(_BATCH)
    try:
        if rows:
            spark.conf.set(_BATCH, str(rows))
        yield
    finally:
        if rows:
            spark.conf.set(_BATCH, before)


def saved(df: DataFrame, label: str, batch_rows: int | None = None) -> DataFrame:
    """``df`` written as a table in the shared folder and read again: lineage is cut, a lost executor costs no recompute.

    ``batch_rows``, if given, is the session's number of rows in an Arrow batch while this table is written.
    """
    path = shared_dir(df.sparkSession, label)
    with _batches(df.sparkSession, batch_rows):
        df.write.option("compression", "zstd").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def input_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of the bytes that ``df`` scans (file sizes for tables)."""
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())


def parts_for(df: DataFrame, each: int, least: int = 8) -> int:
    """How many parts of about ``each`` scanned bytes ``df`` makes; as many as its partitions where no size is known."""
    size = input_bytes(df)
    return max(least, df.rdd.getNumPartitions() if size >= 1 << 60 else math.ceil(size / each))


def running_total(df: DataFrame, number: str, value: str, name: str, run: int = 1_000) -> DataFrame:
    """``df`` with the sum of ``value`` over the rows of lower ``number`` (from 0 on), added up in runs of numbers, so that
    the one task that adds up all runs sees a row per run."""
    of = F.floor(F.col(number) / run)
    runs = df.groupBy(of.alias("_run")).agg(F.sum(value).alias("_sum"))
    before = Window.orderBy("_run").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.select("_run", F.coalesce(F.sum("_sum").over(before), F.lit(0)).cast("long").alias("_base"))
    inner = Window.partitionBy("_run").orderBy(number).rowsBetween(Window.unboundedPreceding, -1)
    out = df.withColumn("_run", of).withColumn("_inner", F.coalesce(F.sum(value).over(inner), F.lit(0))).join(runs, "_run")
    return out.withColumn(name, F.col("_base") + F.col("_inner")).drop("_run", "_inner", "_base")


def _fs(uri: str) -> tuple[pafs.FileSystem, str]:
    if "://" not in uri:
        uri = uri.removeprefix("file:")
        return pafs.LocalFileSystem(), uri
    return pafs.FileSystem.from_uri(uri)


@contextmanager
def putting(uri: str) -> Iterator[pa.NativeFile]:
    """A stream to a file of its own, moved to ``uri`` when it is whole."""
    fs, path = _fs(uri)
    fs.create_dir(os.path.dirname(path), recursive=True)
    mine = f"{path}.{uuid.uuid4().hex}.part"
    with fs.open_output_stream(mine) as out:
        yield out
    fs.move(mine, path)


def put(uri: str, data: bytes) -> str:
    """Writes a whole file."""
    with putting(uri) as out:
        out.write(data)
    return uri


def open_map(uri: str) -> pa.NativeFile:
    """Random access: memory-mapped on a mount, ranged reads elsewhere."""
    fs, path = _fs(uri)
    if isinstance(fs, pafs.LocalFileSystem):
        return pa.memory_map(path)
    return fs.open_input_file(path)


def whole(uri: str) -> pa.Buffer:
    """A file's bytes; on a mount a view of the mapped pages."""
    with open_map(uri) as f:
        return f.read_buffer()

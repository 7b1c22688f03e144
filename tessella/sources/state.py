"""Tables of the engine's state in the folder that the cluster shares, so that lineage is cut and lost executors cost nothing."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

_made: dict[tuple[str, str], tuple[str, DataFrame]] = {}


def state_dir(spark: SparkSession, label: str) -> str:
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


def saved(df: DataFrame, label: str) -> DataFrame:
    return _saved(df, label)[1]


def _saved(df: DataFrame, label: str) -> tuple[str, DataFrame]:
    path = state_dir(df.sparkSession, label)
    df.write.parquet(path)
    # files of shuffles go when the driver's collector finds that nothing uses them: else they lie there until its heap is full
    df.sparkSession._jvm.System.gc()
    return path, df.sparkSession.read.schema(df.schema).parquet(path)


def large(df: DataFrame) -> DataFrame:
    """A side of a join that grows with the data: joined by sorting, whatever Spark expects of its size. Files are smaller than their
    rows, and rows that explode makes are not expected at all, so that it would be sent to the driver whole."""
    return df.hint("merge")


def _exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def version(spark: SparkSession, folder: str) -> str:
    """Names, lengths and times of what lies in a folder, and one level below: it changes when the tables there do."""
    p = spark._jvm.org.apache.hadoop.fs.Path(folder)
    fs, seen = p.getFileSystem(spark._jsc.hadoopConfiguration()), []
    for s in fs.listStatus(p) if fs.exists(p) else ():
        for f in fs.listStatus(s.getPath()) if s.isDirectory() else (s,):
            seen.append((f.getPath().toString(), f.getLen(), f.getModificationTime()))
    return str(hash(tuple(sorted(seen))))


def once(spark: SparkSession, d: str, label: str, make: Callable[[], DataFrame]) -> DataFrame:
    """A state table that several queries of one application use: made by the first of them, and again when the tables in
    ``d`` have changed or the state's files are gone."""
    key = (f"{spark.sparkContext.applicationId}:{d}:{version(spark, d)}", label)
    if key not in _made or not _exists(spark, _made[key][0]):
        _made[key] = _saved(make(), label)
    return _made[key][1]


def forget() -> None:
    """Drops all remembered state tables (not their files): the next query makes its own again."""
    _made.clear()

"""Structured Streaming: windows, late data, deduplication, joins, state, and curation by micro-batches.

Event times are cast from NTZ to timestamps before any watermark. Results leave through ``foreachBatch`` into tables of
the shared folder, keyed by batch, so that a replayed batch overwrites itself.
"""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from tessella.registry import query, table
from tessella.sources.state import once, state_dir

WATERMARK = "1 hour"


def event_stream(spark: SparkSession, d: str, files: int = 4, per_trigger: int = 2) -> DataFrame:
    """The events as a stream of files in order of their days; the last file also holds some rows of earlier days."""

    def make() -> DataFrame:
        e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
        day = F.least(F.lit(files - 1), F.floor((F.dayofmonth("ts") - 1) * files / 31))
        late = F.col("event_id") % 20 == 7
        return e.withColumn("part", F.when(late, files - 1).otherwise(day).cast("int")).repartitionByRange(files, "part").drop("part")

    t = once(spark, d, "event-files", make)
    return spark.readStream.schema(t.schema).option("maxFilesPerTrigger", per_trigger).parquet(t.inputFiles()[0].rsplit("/", 1)[0])


def drain(stream: DataFrame, mode: str, label: str) -> DataFrame:
    """Runs the stream over what is there; in complete mode the last batch's table, else all batches' rows."""
    spark, path, last = stream.sparkSession, state_dir(stream.sparkSession, label), []

    def put(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{path}/batch={batch}")
        last.append(batch)

    q = stream.writeStream.outputMode(mode).option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).foreachBatch(put).start()
    q.awaitTermination()
    t = spark.read.schema(stream.schema)
    return t.parquet(f"{path}/batch={last[-1]}") if mode == "complete" else t.parquet(*[f"{path}/batch={b}" for b in sorted(set(last))])


def _s(c: str) -> F.Column:
    return F.date_format(c, "yyyy-MM-dd HH:mm:ss")


_SUM = "count(*) AS n, CAST(sum(CAST(value AS DECIMAL(18,2))) AS DOUBLE) AS total"


def _agg(g) -> DataFrame:
    return g.agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("value").cast("decimal(18,2)")).cast("double").alias("total"))


@query(f"SELECT event_type, strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS begins, {_SUM} FROM events GROUP BY ALL")
def st_tumbling(spark: SparkSession, d: str) -> DataFrame:
    g = event_stream(spark, d).withWatermark("ts", WATERMARK).groupBy(F.window("ts", "1 day"), "event_type")
    return drain(_agg(g), "complete", "tumbling").select("event_type", _s("window.start").alias("begins"), "n", "total")


@query(f"SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR * k, '%Y-%m-%d %H:%M:%S') AS begins, {_SUM} FROM events, range(0, 4) t(k) GROUP BY 1")
def st_sliding(spark: SparkSession, d: str) -> DataFrame:
    g = event_stream(spark, d).withWatermark("ts", WATERMARK).groupBy(F.window("ts", "1 day", "6 hours"))
    return drain(_agg(g), "complete", "sliding").select(_s("window.start").alias("begins"), "n", "total")


@query(f"""WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM g)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS begins, {_SUM} FROM s GROUP BY user_id, k""")
def st_session(spark: SparkSession, d: str) -> DataFrame:
    g = event_stream(spark, d).withWatermark("ts", WATERMARK).groupBy("user_id", F.session_window("ts", "30 minutes"))
    return drain(_agg(g), "complete", "session").select("user_id", _s("session_window.start").alias("begins"), "n", "total")


@query(f"SELECT event_type, {_SUM} FROM events GROUP BY event_type")
def st_late(spark: SparkSession, d: str) -> DataFrame:
    """Late rows count where the state is kept: an aggregate without event time, in complete mode."""
    return drain(_agg(event_stream(spark, d).groupBy("event_type")), "complete", "late")


def late_stream(spark: SparkSession, d: str, files: int = 4) -> DataFrame:
    """The events as a stream of one file after another, the last with rows of earlier days among its own."""
    path = state_dir(spark, "late-files")
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    day = F.least(F.lit(files - 1), F.floor((F.dayofmonth("ts") - 1) * files / 31))
    e = e.withColumn("part", F.when(F.col("event_id") % 20 == 7, files - 1).otherwise(day).cast("int"))
    for i in range(files):  # one write after another: files are read in the order of their times
        e.where(F.col("part") == i).drop("part").coalesce(1).write.mode("append").parquet(path)
    return spark.readStream.schema(e.drop("part").schema).option("maxFilesPerTrigger", 1).parquet(path)


@query(f"""WITH p AS (SELECT *, CASE WHEN event_id % 20 = 7 THEN 3 ELSE CAST(least(3, floor((day(ts) - 1) * 4 / 31)) AS INTEGER) END AS part, date_trunc('day', ts) + INTERVAL 1 DAY AS ends FROM events),
w AS (SELECT (SELECT max(ts) FROM p WHERE part < 2) - INTERVAL 1 HOUR AS late, (SELECT max(ts) FROM p) - INTERVAL 1 HOUR AS final)
SELECT event_type, strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS begins, {_SUM} FROM p, w WHERE ends <= final AND (part < 3 OR ends > late) GROUP BY ALL""")
def st_late_dropped(spark: SparkSession, d: str) -> DataFrame:
    """Daily windows that the watermark has closed: rows that come after their window was given up are dropped."""
    g = late_stream(spark, d).withWatermark("ts", WATERMARK).groupBy(F.window("ts", "1 day"), "event_type")
    return drain(_agg(g), "append", "late-dropped").select("event_type", _s("window.start").alias("begins"), "n", "total")


@query("SELECT DISTINCT event_id FROM events")
def st_dedup_within_watermark(spark: SparkSession, d: str) -> DataFrame:
    """Events sent twice are kept once, with state for as long as the watermark allows a repeat."""
    s = event_stream(spark, d).select("event_id", "ts")
    return drain(s.union(s).withWatermark("ts", "40 days").dropDuplicatesWithinWatermark(["event_id"]), "append", "dedup-within").select("event_id")


@query("SELECT DISTINCT user_id, event_type FROM events")
def st_dedup(spark: SparkSession, d: str) -> DataFrame:
    s = event_stream(spark, d).select("user_id", "event_type").dropDuplicates(["user_id", "event_type"])
    return drain(s, "append", "dedup")


@query("SELECT event_id, c_mktsegment AS segment FROM events LEFT JOIN customer ON user_id = c_custkey")
def st_static_join(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return drain(event_stream(spark, d).join(c, "user_id", "left").select("event_id", "segment"), "append", "static")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def st_interval_join(spark: SparkSession, d: str) -> DataFrame:
    """Purchases within an hour of an error, stream against stream; the watermark spans the late rows' delay."""
    e = lambda t, n: event_stream(spark, d).where(F.col("event_type") == t).select(F.col("event_id").alias(n), F.col("user_id").alias(f"u{n}"), F.col("ts").alias(f"t{n}")).withWatermark(f"t{n}", "40 days")
    j = e("error", "a").join(e("purchase", "b"), F.expr("ua = ub and tb >= ta and tb <= ta + interval 1 hour"))
    return drain(j.select("a", "b"), "append", "interval")


def _load(key: tuple[Any, ...], frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
    n, total = state.get if state.exists else (0, 0)
    for f in frames:
        n, total = n + len(f), total + int((f["value"] * 100).round().sum())
    state.update((n, total))
    yield pd.DataFrame({"user_id": [key[0]], "n": [n], "cents": [total]})


@query("SELECT user_id, count(*) AS n, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM events GROUP BY user_id")
def st_profile_state(spark: SparkSession, d: str) -> DataFrame:
    """A running profile per user in keyed state; the largest count is the latest."""
    g = event_stream(spark, d).groupBy("user_id").applyInPandasWithState(_load, "user_id long, n long, cents long", "n long, total long", "update", GroupStateTimeout.NoTimeout)
    return drain(g, "update", "profile").groupBy("user_id").agg(F.max("n").alias("n"), F.max_by("cents", "n").alias("cents"))


@query("SELECT user_id, event_type, min(event_id) AS first_id, count(*) AS n FROM events GROUP BY ALL")
def st_curate_batches(spark: SparkSession, d: str) -> DataFrame:
    """Source arrivals as micro-batches, each consolidated on its own and then merged: one record per user and type."""
    path = state_dir(spark, "curated")

    def step(df: DataFrame, batch: int) -> None:
        df.groupBy("user_id", "event_type").agg(F.min("event_id").alias("first_id"), F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{path}/version={batch}")

    event_stream(spark, d).writeStream.option("checkpointLocation", f"{path}-checkpoint").trigger(availableNow=True).foreachBatch(step).start().awaitTermination()
    return spark.read.parquet(path).groupBy("user_id", "event_type").agg(F.min("first_id").alias("first_id"), F.sum("n").alias("n"))

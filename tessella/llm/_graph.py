"""Connected components of an edge table, by alternating stars, with every round a table in the shared folder."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessella.llm._store import saved


def components(edges: DataFrame) -> DataFrame:
    """edges(a, b) to (node, label), label the smallest node reachable; one row per node that has an edge to another.

    Each round links every node's larger neighbours to its smallest one, then its smaller ones, which takes about
    log(n) rounds squared at worst. The minima are pre-aggregated, so a hot node costs a row per task. They are grouped by
    another form of the key than the join's, so that the join deals both sides itself and may split a hot node (adaptive
    skew joins).
    """
    e = saved(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    seen = None
    while True:
        both = e.unionAll(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy(F.struct("a").alias("k")).agg(F.min("b").alias("m")).select("k.a", F.least("k.a", "m").alias("m"))
        large = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        low = large.groupBy(F.struct("a").alias("k")).agg(F.min("b").alias("m")).select("k.a", "m")
        small = large.join(low, "a").select(F.greatest("b", "m").alias("x"), F.col("m").alias("b")).where("x <> b").select(F.col("x").alias("a"), "b").unionAll(low.select("a", F.col("m").alias("b"))).distinct()
        e = saved(small, "edges")
        now = e.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == seen:
            break
        seen = now
    return e.groupBy("a").agg(F.min("b").alias("label")).withColumnRenamed("a", "node").unionAll(e.select(F.col("b").alias("node"), F.col("b").alias("label")).distinct())

"""Connected components of an edge table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessella.sources.state import large, saved


def components(edges: DataFrame) -> DataFrame:
    """edges(a, b) to (node, label): the smallest node that each can reach; nodes without an edge to another have no row.

    Labels spread along edges and jump to the label of their label, so the rounds grow with the logarithm of the
    longest path; each round is a written table.
    """
    e = edges.where("a <> b").select("a", "b")
    e = saved(e.unionAll(e.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct(), "edges")
    label = saved(e.groupBy("a").agg(F.least("a", F.min("b")).alias("label")).withColumnRenamed("a", "node"), "labels")
    while True:
        near = e.join(large(label), e.b == label.node).groupBy("a").agg(F.min("label").alias("m")).withColumnRenamed("a", "node")
        step = label.join(large(near), "node").select("node", F.least("label", "m").alias("label"))
        jump = step.alias("s").join(large(label.alias("l")), F.col("s.label") == F.col("l.node")).select(F.col("s.node").alias("node"), F.least("s.label", "l.label").alias("label"))
        new = saved(jump, "labels")
        moved = new.withColumnRenamed("label", "now").join(large(label), "node").where("now <> label").isEmpty()
        label = new
        if moved:
            return label

"""All queries of the library, gathered from the modules that register them, and the flagship."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tessella.operators import cleaning, exchange, matchers, relational, schema_match, surface  # noqa: F401
from tessella.operators.matchers import name_trigram, value_jaccard, welch_match
from tessella.plans import entity_queries, workloads  # noqa: F401
from tessella.registry import ORACLES, QUERIES
from tessella.sources import history, ingest  # noqa: F401
from tessella.streaming import queries as streaming  # noqa: F401

#: Functions whose operator has the short name: keys under which their queries go.
KEYS = {
    "identify_site_class": "identify_class", "route_manual_rules": "route_manual", "answer_distribution_alternates": "answer_distribution", "class_statistics_panel": "class_statistics",
    "cheapest_panel_plan": "cheapest_panel", "assign_tasks_round_robin": "assign_round_robin", "dynamic_prices_panel": "dynamic_prices",
}


def queries() -> dict:
    return {KEYS.get(k, k): f for k, f in QUERIES.items()}


def oracle_sql() -> dict[str, str]:
    return {KEYS.get(k, k): s for k, s in ORACLES.items()}


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A new source (customer) meets a class known from another (supplier): its attributes are mapped, queued or new."""
    c, s = (spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in ("customer", "supplier"))

    def long(df: DataFrame) -> DataFrame:
        cols = [F.struct(F.lit(n).alias("id"), F.col(n).cast("string").alias("value"), (F.col(n).cast("double") if t != "string" else F.lit(None).cast("double")).alias("num")) for n, t in df.dtypes]
        return df.select(F.inline(F.array(*cols)))

    names = lambda df: spark.createDataFrame([(n, n) for n in df.columns], "id string, name string")
    parts = {"name": name_trigram(names(c), names(s)), "overlap": value_jaccard(long(c), long(s)), "ttest": welch_match(long(c), long(s)).select("left", "right", "score")}
    rows = None
    for m, df in parts.items():
        one = df.select(F.lit(m).alias("matcher"), "left", "right", "score")
        rows = one if rows is None else rows.unionByName(one)
    weights = {k: schema_match.WEIGHTS[k] for k in parts}
    return schema_match.decide(schema_match.combine(rows, weights)).select("left", "right", F.round("score", 4).alias("score"), "status")

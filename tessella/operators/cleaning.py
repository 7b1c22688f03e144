"""Cleaning and transforming values, and looking at them: outliers, sentinels, rules, unit paths, previews."""

from __future__ import annotations

from collections import deque

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tessella.operators.entities import consolidate
from tessella.plans import fixtures as fx
from tessella.registry import query, table


def outliers(df: DataFrame, col: str, factor: float = 3.0) -> DataFrame:
    """Rows farther from the median than ``factor`` median deviations (scaled by 1.4826)."""
    mid = df.agg(F.median(col).alias("_m"))
    j = df.crossJoin(F.broadcast(mid))  # one row
    mad = j.agg(F.median(F.abs(F.col(col) - F.col("_m"))).alias("_d"))
    return j.crossJoin(F.broadcast(mad)).where(F.abs(F.col(col) - F.col("_m")) > factor * 1.4826 * F.col("_d")).drop("_m", "_d")  # one row


def sentinels(df: DataFrame, col: str, share: float = 0.01) -> DataFrame:
    """Values outside the middle 98 of 100 that are frequent: stand-ins for missing ones."""
    q = df.agg(F.percentile(col, F.array(F.lit(0.05), F.lit(0.95))).alias("q"), F.count(col).alias("n"))
    c = df.where(F.col(col).isNotNull()).groupBy(F.col(col).alias("value")).agg(F.count(F.lit(1)).alias("c")).crossJoin(F.broadcast(q))  # one row
    return c.where(((F.col("value") < F.col("q")[0]) | (F.col("value") > F.col("q")[1])) & (F.col("c") >= share * F.col("n"))).select("value", "c")


def check_rules(df: DataFrame, id_col: str, rules: dict[str, Column]) -> DataFrame:
    """(id, rule) of every rule that a row breaks; a null condition breaks none."""
    broken = F.array_compact(F.array(*[F.when(~c, F.lit(n)) for n, c in rules.items()]))
    return df.select(id_col, F.explode(broken).alias("rule"))


class TypeGraph:
    """Types and the transformations between them; a path is applied as one chain of expressions."""

    def __init__(self) -> None:
        self.arcs: dict[str, list[tuple[str, str]]] = {}

    def add(self, from_type: str, to_type: str, expr: str) -> TypeGraph:
        """``expr``: SQL with x for the value."""
        self.arcs.setdefault(from_type, []).append((to_type, expr))
        return self

    def path(self, from_type: str, to_type: str) -> list[str] | None:
        """Expressions of a shortest path, or None."""
        queue, seen = deque([(from_type, [])]), {from_type}
        while queue:
            at, way = queue.popleft()
            if at == to_type:
                return way
            for nxt, e in self.arcs.get(at, []):
                if nxt not in seen:
                    seen.add(nxt)
                    queue.append((nxt, [*way, e]))
        return None

    def apply(self, df: DataFrame, col: str, from_type: str, to_type: str, out: str) -> DataFrame:
        way = self.path(from_type, to_type)
        if way is None:
            raise ValueError(f"no way from {from_type} to {to_type}")
        df = df.withColumn(out, F.col(col))
        for e in way:
            df = df.withColumnRenamed(out, "x").withColumn(out, F.expr(e)).drop("x")
        return df


@query("WITH m AS (SELECT median(value) AS m FROM events), d AS (SELECT median(abs(value - m)) AS d FROM events, m) SELECT event_id FROM events, m, d WHERE abs(value - m) > 3 * 1.4826 * d")
def outlier_mad(spark: SparkSession, d: str) -> DataFrame:
    return outliers(table(spark, d, "events"), "value").select("event_id")


_PN = fx.duck(fx.PARTY_NULLS)


@query(f"WITH p AS ({_PN}), q AS (SELECT quantile_cont(balance, 0.05) AS lo, quantile_cont(balance, 0.95) AS hi, count(balance) AS n FROM p) SELECT balance AS value, count(*) AS c FROM p, q WHERE balance IS NOT NULL GROUP BY balance, lo, hi, n HAVING (balance < lo OR balance > hi) AND count(*) >= 0.01 * n")
def sentinel_values(spark: SparkSession, d: str) -> DataFrame:
    return sentinels(fx.run(spark, d, fx.PARTY_NULLS), "balance")


@query(f"WITH p AS ({_PN}) SELECT record_id, 'no phone' AS rule FROM p WHERE phone IS NULL UNION ALL SELECT record_id, 'negative balance' FROM p WHERE balance < 0 UNION ALL SELECT record_id, 'short name' FROM p WHERE length(name) < 10")
def cleaning_rule_violations(spark: SparkSession, d: str) -> DataFrame:
    rules = {"no phone": F.col("phone").isNotNull(), "negative balance": F.col("balance") >= 0, "short name": F.length("name") >= 10}
    return check_rules(fx.run(spark, d, fx.PARTY_NULLS), "record_id", rules)


@query("SELECT p_partkey, round(p_size * 2.54::DOUBLE / 100 * 1000, 4) AS mm FROM part")
def transform_path_apply(spark: SparkSession, d: str) -> DataFrame:
    g = TypeGraph().add("inch", "cm", "x * 2.54D").add("cm", "m", "x / 100").add("m", "mm", "x * 1000").add("inch", "foot", "x / 12")
    return g.apply(table(spark, d, "part"), "p_size", "inch", "mm", "mm").select("p_partkey", F.round("mm", 4).alias("mm"))


# ---------------------------------------------------------------- inspection


@query("SELECT c_custkey, c_name, c_nationkey FROM customer ORDER BY md5(CAST(c_custkey AS VARCHAR) || 'show'), c_custkey LIMIT 25")
def preview_sample(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select("c_custkey", "c_name", "c_nationkey").orderBy(F.md5(F.concat(F.col("c_custkey").cast("string"), F.lit("show"))), "c_custkey").limit(25)


@query("""WITH v AS (SELECT 'c_mktsegment' AS attr, c_mktsegment AS value FROM customer UNION ALL SELECT 'p_type', p_type FROM part UNION ALL SELECT 'o_orderstatus', o_orderstatus FROM orders), c AS (SELECT attr, value, count(*) AS n FROM v GROUP BY ALL)
SELECT row_number() OVER (PARTITION BY attr ORDER BY n DESC, value) AS r, attr, value FROM c QUALIFY r <= 5""")
def sidebyside_values(spark: SparkSession, d: str) -> DataFrame:
    """The most common values of attributes from several sources, line by line."""
    one = lambda t, c: table(spark, d, t).select(F.lit(c).alias("attr"), F.col(c).alias("value"))
    v = one("customer", "c_mktsegment").unionByName(one("part", "p_type")).unionByName(one("orders", "o_orderstatus"))
    c = v.groupBy("attr", "value").agg(F.count(F.lit(1)).alias("n"))
    return c.withColumn("r", F.row_number().over(Window.partitionBy("attr").orderBy(F.desc("n"), "value")).cast("long")).where("r <= 5").select("r", "attr", "value")


@query(f"WITH p AS ({_PN}) SELECT orig_id AS cluster, string_agg(DISTINCT name, '; ' ORDER BY name) AS name, string_agg(DISTINCT phone, '; ' ORDER BY phone) AS phone FROM p GROUP BY orig_id HAVING count(*) > 1")
def cluster_display(spark: SparkSession, d: str) -> DataFrame:
    """Clusters of several records with all their values."""
    r = fx.run(spark, d, fx.PARTY_NULLS)
    cl = r.select("record_id", F.col("orig_id").alias("cluster"))
    many = cl.groupBy("cluster").agg(F.count(F.lit(1)).alias("n")).where("n > 1")
    g = consolidate(cl.join(many, "cluster", "left_semi"), r, {"name": "all", "phone": "all"})
    return g.select("cluster", *[F.nullif(F.col(c), F.lit("")).alias(c) for c in ("name", "phone")])

"""Formats in and out, and the ways to bring one's own functions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from tessella.registry import query, table
from tessella.sources.state import state_dir

_PART = "SELECT p_partkey, p_name, p_size, p_retailprice FROM part"


def _through(spark: SparkSession, d: str, fmt: str, **options) -> DataFrame:
    t = table(spark, d, "part").select("p_partkey", "p_name", "p_size", "p_retailprice")
    path = state_dir(spark, fmt)
    t.write.format(fmt).options(**options).save(path)
    return spark.read.format(fmt).options(**options).schema(t.schema).load(path)


@query(_PART)
def op_csv_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    return _through(spark, d, "csv", header="true")


@query(_PART)
def op_json_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    return _through(spark, d, "json")


@query(_PART)
def op_orc_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    return _through(spark, d, "orc")


@query("SELECT p_name AS line, count(*) AS n FROM part GROUP BY 1")
def op_text_lines(spark: SparkSession, d: str) -> DataFrame:
    path = state_dir(spark, "lines")
    table(spark, d, "part").select("p_name").write.text(path)
    return spark.read.text(path).groupBy(F.col("value").alias("line")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_partkey, p_type FROM part WHERE p_type = 'ECONOMY'")
def op_partitioned_roundtrip(spark: SparkSession, d: str) -> DataFrame:
    """Written by category; a read of one category opens its folder only."""
    path = state_dir(spark, "by-type")
    table(spark, d, "part").select("p_partkey", "p_type").write.partitionBy("p_type").parquet(path)
    return spark.read.parquet(path).where("p_type = 'ECONOMY'").select("p_partkey", "p_type")


@pandas_udf(T.DoubleType())
def _robust(x: pd.Series) -> pd.Series:
    return (x.abs() + 1).pow(0.5)


@query("SELECT p_partkey, round(sqrt(abs(p_retailprice) + 1), 6) AS y FROM part")
def udf_scalar(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").select("p_partkey", F.round(_robust("p_retailprice"), 6).alias("y"))


@pandas_udf(T.DoubleType())
def _spread(x: pd.Series) -> float:
    return float(x.max() - x.min())


@query("SELECT p_type, round(max(p_retailprice) - min(p_retailprice), 4) AS spread FROM part GROUP BY 1")
def udf_grouped(spark: SparkSession, d: str) -> DataFrame:
    """A consolidation rule of one's own as a grouped aggregate."""
    return table(spark, d, "part").groupBy("p_type").agg(F.round(_spread("p_retailprice"), 4).alias("spread"))


@udtf(returnType=T.StructType([T.StructField("word", T.StringType()), T.StructField("at", T.IntegerType())]))
class _Split:
    def eval(self, text: str) -> Iterator[tuple[str, int]]:
        for i, w in enumerate((text or "").split(" ")):
            yield w, i


@query("SELECT word, CAST(i - 1 AS INTEGER) AS at, count(*) AS n FROM (SELECT unnest(string_split(p_name, ' ')) AS word, unnest(range(1, len(string_split(p_name, ' ')) + 1)) AS i FROM part) GROUP BY ALL")
def udf_udtf(spark: SparkSession, d: str) -> DataFrame:
    spark.udtf.register("tessella_split", _Split)
    return spark.sql(f"SELECT word, at, count(*) AS n FROM parquet.`{d}/part.parquet`, LATERAL tessella_split(p_name) GROUP BY word, at")


@query("SELECT p_partkey, CASE WHEN p_size * 2 > 50 THEN 'big' ELSE 'small' END AS c FROM part")
def udf_sql(spark: SparkSession, d: str) -> DataFrame:
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION tessella_band(x INT) RETURNS STRING RETURN CASE WHEN x * 2 > 50 THEN 'big' ELSE 'small' END")
    return spark.sql(f"SELECT p_partkey, tessella_band(p_size) AS c FROM parquet.`{d}/part.parquet`")

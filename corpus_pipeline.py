"""From raw documents to token files: quality, near duplicates, benchmark leaks, source mix, token ids.

``STAGES`` are (name, function) in order; each function takes (spark, docs, sf_dir) and returns a DataFrame that is
written as Parquet and read again as the next one's ``docs``. All but the last return the columns of ``documents``, and any
further ones that come with them, whatever their names.

Null texts count as empty. Rows without id go through every stage, as any other; so do repeated rows, of which the second
stage keeps one. An empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tessella.llm._store import saved
from tessella.llm.decontaminate import contamination
from tessella.llm.jaccard import jaccard_join
from tessella.llm.mixing import source_key, whole_copies
from tessella.llm.quality import classified
from tessella.llm.token_files import token_file_rows


def columns(docs: DataFrame) -> list[str]:
    """The names of the columns, quoted."""
    return [f"`{c.replace('`', '``')}`" for c in docs.columns]


def free_names(docs: DataFrame, *names: str) -> list[str]:
    """The names with as many underscores before them as no column of ``docs`` has."""
    used, out = {c.lower() for c in docs.columns}, []
    for name in names:
        while name.lower() in used:
            name = f"_{name}"
        out.append(name)
    return out


def keep_good(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality classifier does not reject."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").select("doc_id", "quality")
    score, predicted = free_names(docs, "score", "predicted")
    return classified(docs, labels, score=score, predicted=predicted).where(F.col(predicted) == 1).select(*columns(docs))


def keep_one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near duplicates the document with the smallest id (none is last), of equal ids that with the
    smallest digest; of rows equal in all columns one."""
    row, of = free_names(docs, "row", "component_id")
    keyed = docs.withColumn(row, F.xxhash64(*columns(docs)))
    groups = jaccard_join(keyed.select(row, "text"), id_col=row).select(F.col(row), F.col("component_id").alias(of)).distinct()
    named = keyed.select(row, "doc_id").join(groups, row)
    firsts = named.groupBy(of).agg(F.min(F.struct(F.col("doc_id").isNull(), "doc_id", row))[row].alias(row))
    return keyed.join(firsts.select(row), row, "left_semi").dropDuplicates([row]).select(*columns(docs))


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a ten-word window of a benchmark item; by their texts, so that repeated and missing ids do no harm."""
    (key,) = free_names(docs, "text_key")
    keyed = docs.withColumn(key, F.xxhash64("text"))
    found = contamination(keyed.select(F.col(key).alias("doc_id"), "text"), spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text"))
    return keyed.join(found.where("contaminated").select(F.col("doc_id").alias(key)).distinct(), key, "left_anti").select(*columns(docs))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the source mix takes their size: whole copies, none too, that keep each source's words.

    Rows without id share their copies, as rows of one id do. Documents without words are not taken.
    """
    key, copies, copy = free_names(docs, "source_key", "copies", "copy")
    times = whole_copies(docs.select("doc_id", "source", "text")).select(F.col("doc_id").alias("_id"), F.col("_key").alias("_of"), F.col("copies").alias(copies))
    keyed = docs.withColumn(key, source_key(F.col("source")))
    kept = keyed.join(times, keyed["doc_id"].eqNullSafe(times["_id"]) & (keyed[key] == times["_of"]))
    return kept.withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(copies)))).select(*[keyed[c] for c in columns(docs)])


def to_tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files; per document its place in them."""
    return token_file_rows(docs.select("doc_id", "text"))


STAGES = [("quality", keep_good), ("near-duplicates", keep_one_of_each_group), ("benchmark-leaks", drop_leaks), ("source-mix", mix), ("token-files", to_tokens)]
#: The stages learn, hash and tokenise: SQL cannot express them; tests hold run() against a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = saved(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs

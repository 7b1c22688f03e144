"""Sources into records: ids, wrappers to key/value pairs, long and wide forms, statistics of attributes, snapshots."""

from __future__ import annotations

import io
import re
from collections.abc import Iterator

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from tessella.plans import fixtures as fx
from tessella.registry import query, table
from tessella.sources.state import state_dir


def ingest(df: DataFrame, site_id: str, key_cols: list[str] | None = None) -> DataFrame:
    """``df`` with a stable record_id: the key if the source has one, else the row's digest and its number among equals."""
    if key_cols:
        rid = F.concat_ws("|", *[F.col(c).cast("string") for c in key_cols])
        return df.withColumn("record_id", F.concat(F.lit(f"{site_id}:"), rid))
    digest = F.md5(F.to_json(F.struct(*df.columns)))
    nth = F.row_number().over(Window.partitionBy("_digest").orderBy(F.lit(1)))
    return df.withColumn("_digest", digest).withColumn("record_id", F.concat(F.lit(f"{site_id}:"), "_digest", F.lit("#"), nth.cast("string"))).drop("_digest")


def _tag(html: str | Column, name: str) -> Column:
    return F.regexp_extract(html, f"(?s)<{name}[^>]*>(.*?)</{name}>", 1)


def wrap_html(pages: DataFrame) -> DataFrame:
    """(record_id, kv) of pages: title, lang, first heading, number of links, host of the url."""
    kv = F.create_map(
        F.lit("title"), _tag("html", "title"), F.lit("lang"), F.regexp_extract("html", '<html[^>]*lang="([^"]*)"', 1), F.lit("h1"), _tag("html", "h1"),
        F.lit("links"), F.regexp_count("html", F.lit("<a ")).cast("string"), F.lit("host"), F.regexp_extract("url", "://([^/?#]+)", 1),
    )
    return pages.select(F.col("page_id").cast("string").alias("record_id"), F.map_filter(kv, lambda k, v: v.isNotNull() & (v != "")).alias("kv"))


def wrap_json(df: DataFrame, id_col: str, json_col: str) -> DataFrame:
    return df.select(F.col(id_col).cast("string").alias("record_id"), F.from_json(json_col, "map<string,string>").alias("kv"))


def wrap_conversation(df: DataFrame) -> DataFrame:
    return df.select(F.concat_ws("-", F.col("conv_id").cast("string"), F.col("turn").cast("string")).alias("record_id"), F.create_map(F.lit("role"), F.col("role"), F.lit("text"), F.col("text")).alias("kv"))


def to_long(df: DataFrame, id_col: str) -> DataFrame:
    """(record_id, attr, value) without missing values; never stored, since wide columns are smaller."""
    cols = [c for c in df.columns if c != id_col]
    s = df.select(F.col(id_col).cast("string").alias("record_id"), *[F.col(c).cast("string").alias(c) for c in cols])
    return s.unpivot("record_id", cols, "attr", "value").where("value is not null")


def to_wide(long: DataFrame, attrs: list[str]) -> DataFrame:
    """One row per record, the named attributes as columns: no pass to find the names."""
    return long.groupBy("record_id").pivot("attr", attrs).agg(F.first("value"))


def profile_numeric(df: DataFrame, cols: list[str]) -> DataFrame:
    """Counts and moments of columns in one scan and one aggregate, then a row each."""
    aggs = [f(c) for c in cols for f in (lambda c: F.count(c).alias(f"{c}__n"), lambda c: F.avg(F.col(c).cast("double")).alias(f"{c}__mean"), lambda c: F.var_samp(F.col(c).cast("double")).alias(f"{c}__var"), lambda c: F.min(F.col(c).cast("double")).alias(f"{c}__low"), lambda c: F.max(F.col(c).cast("double")).alias(f"{c}__high"), lambda c: F.countDistinct(c).alias(f"{c}__ndv"))]
    one = df.agg(F.count(F.lit(1)).alias("rows"), *aggs)
    rows = F.array(*[F.struct(F.lit(c).alias("attr"), (F.col("rows") - F.col(f"{c}__n")).alias("n_null"), F.col(f"{c}__n").alias("n"), F.col(f"{c}__ndv").alias("ndv"), F.col(f"{c}__mean").alias("mean"), F.col(f"{c}__var").alias("var"), F.col(f"{c}__low").alias("low"), F.col(f"{c}__high").alias("high")) for c in cols])
    return one.select(F.inline(rows))


def profile_text(df: DataFrame, cols: list[str]) -> DataFrame:
    one = df.agg(*[a for c in cols for a in (F.count(c).alias(f"{c}__n"), F.countDistinct(c).alias(f"{c}__ndv"), F.sum(F.length(c)).alias(f"{c}__len"), F.min(c).alias(f"{c}__low"), F.max(c).alias(f"{c}__high"))])
    return one.select(F.inline(F.array(*[F.struct(F.lit(c).alias("attr"), F.col(f"{c}__n").alias("n"), F.col(f"{c}__ndv").alias("ndv"), (F.col(f"{c}__len") / F.col(f"{c}__n")).alias("avg_len"), F.col(f"{c}__low").alias("low"), F.col(f"{c}__high").alias("high")) for c in cols])))


def top_values(long: DataFrame, k: int) -> DataFrame:
    """The k most frequent values of each attribute; ties by value."""
    c = long.groupBy("attr", "value").agg(F.count(F.lit(1)).alias("n"))
    return c.withColumn("r", F.row_number().over(Window.partitionBy("attr").orderBy(F.desc("n"), "value"))).where(f"r <= {k}").drop("r")


def inferred_types(long: DataFrame) -> DataFrame:
    """number, timestamp or string by the share of values that can be read so (95 of 100)."""
    share = lambda t: F.count_if(F.col("value").try_cast(t).isNotNull()) / F.count("value")
    s = long.groupBy("attr").agg(share("double").alias("num"), share("timestamp").alias("time"))
    return s.select("attr", F.when(F.col("num") >= 0.95, "number").when(F.col("time") >= 0.95, "timestamp").otherwise("string").alias("inferred"))


def sample_values(long: DataFrame, k: int, seed: str) -> DataFrame:
    """The k distinct values lowest in md5: samples of two attributes are coordinated, so they can be compared."""
    v = long.select("attr", "value").distinct().withColumn("h", F.md5(F.concat("value", F.lit(seed))))
    return v.withColumn("r", F.row_number().over(Window.partitionBy("attr").orderBy("h", "value"))).where(f"r <= {k}").select("attr", "value")


def diff_snapshot(old: DataFrame, new: DataFrame, key: str) -> DataFrame:
    """(key, change): insert, delete or update, by one full outer join on key and row digest."""
    digest = lambda df: df.select(key, F.md5(F.to_json(F.struct(*[c for c in df.columns if c != key]))).alias("h"))
    j = digest(old).withColumnRenamed("h", "h0").join(digest(new).withColumnRenamed("h", "h1"), key, "full")
    return j.select(key, F.when(F.col("h0").isNull(), "insert").when(F.col("h1").isNull(), "delete").when(F.col("h0") != F.col("h1"), "update").alias("change")).where("change is not null")


class KeyValueSource(DataSource):
    """``spark.read.format("tessella_kv")``: text of ``key=value`` lines, records parted by blank lines; given whole (``text``) or as a folder
    that all executors see (``path``), a partition a file. ``id`` names the key that identifies a record; else records are numbered."""

    @classmethod
    def name(cls) -> str:
        return "tessella_kv"

    def schema(self) -> str:
        return "record_id string, attr string, value string"

    def reader(self, schema) -> DataSourceReader:
        return _KeyValueReader(self.options)


class _KeyValueReader(DataSourceReader):
    def __init__(self, options):
        self.text, self.n = options.get("text", ""), int(options.get("partitions", "2"))
        self.path, self.key = options.get("path"), options.get("id")

    def partitions(self) -> list[InputPartition]:
        if not self.path:
            return [InputPartition(i) for i in range(self.n)]
        from pyarrow import fs

        store, folder = fs.FileSystem.from_uri(self.path)
        names = sorted(f.path for f in store.get_file_info(fs.FileSelector(folder)) if f.is_file and not f.base_name.startswith(("_", ".")))
        return [InputPartition(name) for name in names]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        if not self.path:
            records = [(f"r{i}", rec.splitlines()) for i, rec in enumerate(self.text.split("\n\n")) if i % self.n == partition.value]
            yield from self._rows(iter(records))
            return
        from pyarrow import fs

        store, _ = fs.FileSystem.from_uri(self.path)
        with store.open_input_stream(partition.value) as raw:
            name = partition.value.rsplit("/", 1)[-1]
            yield from self._rows((f"{name}-{i}", rec) for i, rec in enumerate(_blocks(io.TextIOWrapper(raw, encoding="utf-8", newline="\n"))))

    def _rows(self, records: Iterator[tuple[str, list[str]]]) -> Iterator[tuple]:
        for at, lines in records:
            pairs = [tuple(x.strip() for x in line.split("=", 1)) for line in lines if "=" in line]
            name = next((v for k, v in pairs if k == self.key), at)
            yield from ((name, k, v) for k, v in pairs if k != self.key)


def _blocks(lines: Iterator[str]) -> Iterator[list[str]]:
    """Runs of lines that are not blank, one at a time."""
    block: list[str] = []
    for line in lines:
        if line.strip():
            block.append(line.rstrip("\n"))
        elif block:
            yield block
            block = []
    if block:
        yield block


# ---------------------------------------------------------------- queries

_LI = "l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate"


@query(f"SELECT count(*) AS records, count(*) AS ids, count(*) - (SELECT count(*) FROM (SELECT DISTINCT {_LI} FROM lineitem)) AS repeats FROM lineitem")
def ingest_record_ids(spark: SparkSession, d: str) -> DataFrame:
    li = ingest(table(spark, d, "lineitem"), "lineitem")
    nth = F.substring_index("record_id", "#", -1).cast("long")
    return li.agg(F.count(F.lit(1)).alias("records"), F.countDistinct("record_id").alias("ids"), F.count_if(nth > 1).alias("repeats"))


_WRAP = """SELECT page_id, regexp_extract(html, '(?s)<title[^>]*>(.*?)</title>', 1) AS title, regexp_extract(html, '<html[^>]*lang="([^"]*)"', 1) AS lang,
 len(regexp_extract_all(html, '<a '))::BIGINT AS links, regexp_extract(url, '://([^/?#]+)', 1) AS host FROM pages"""


@query(_WRAP)
def wrap_pages_kv(spark: SparkSession, d: str) -> DataFrame:
    kv = wrap_html(table(spark, d, "pages"))
    get = lambda k: F.coalesce(F.element_at("kv", k), F.lit("")).alias(k)
    return kv.select(F.col("record_id").cast("long").alias("page_id"), get("title"), get("lang"), F.element_at("kv", "links").cast("long").alias("links"), get("host"))


@query("SELECT event_id, json_extract_string(props, '$.k') AS k, CAST(len(json_keys(props)) AS BIGINT) AS n FROM events")
def wrap_event_props(spark: SparkSession, d: str) -> DataFrame:
    kv = wrap_json(table(spark, d, "events"), "event_id", "props")
    return kv.select(F.col("record_id").cast("long").alias("event_id"), F.element_at("kv", "k").alias("k"), F.size("kv").cast("long").alias("n"))


_PARTY = fx.duck(fx.PARTY_NULLS)
_LONG = " UNION ALL ".join(f"SELECT record_id, '{c}' AS attr, CAST({c} AS VARCHAR) AS value FROM p WHERE {c} IS NOT NULL" for c in ("site", "name", "address", "phone", "nation"))


def _party_long(spark: SparkSession, d: str) -> DataFrame:
    return to_long(fx.run(spark, d, fx.PARTY_NULLS).drop("balance", "orig_id"), "record_id")


@query(f"WITH p AS ({_PARTY}), l AS ({_LONG}) SELECT attr, count(*) AS n, count(DISTINCT value) AS ndv FROM l GROUP BY attr")
def long_form_counts(spark: SparkSession, d: str) -> DataFrame:
    return _party_long(spark, d).groupBy("attr").agg(F.count(F.lit(1)).alias("n"), F.countDistinct("value").alias("ndv"))


@query(f"SELECT record_id, name, phone FROM ({_PARTY})")
def wide_from_long(spark: SparkSession, d: str) -> DataFrame:
    return to_wide(_party_long(spark, d), ["name", "phone"])


_NUM = {"customer": ["c_nationkey", "c_acctbal"], "part": ["p_size", "p_retailprice"], "lineitem": ["l_quantity", "l_discount", "l_tax"]}


@query(" UNION ALL ".join(f"SELECT '{c}' AS attr, count(*) - count({c}) AS n_null, count({c}) AS n, count(DISTINCT {c}) AS ndv, round(avg(CAST({c} AS DOUBLE)), 4) AS mean, round(var_samp(CAST({c} AS DOUBLE)), 4) AS var, CAST(min({c}) AS DOUBLE) AS low, CAST(max({c}) AS DOUBLE) AS high FROM {t}" for t, cs in _NUM.items() for c in cs))
def attr_profile_numeric(spark: SparkSession, d: str) -> DataFrame:
    parts = [profile_numeric(table(spark, d, t).select(*cs), cs) for t, cs in _NUM.items()]
    out = parts[0].unionByName(parts[1]).unionByName(parts[2])
    return out.withColumn("mean", F.round("mean", 4)).withColumn("var", F.round("var", 4))


_TXT = {"customer": ["c_name", "c_mktsegment"], "part": ["p_name", "p_brand", "p_type"]}


@query(" UNION ALL ".join(f"SELECT '{c}' AS attr, count({c}) AS n, count(DISTINCT {c}) AS ndv, round(sum(length({c})) / count({c}), 4) AS avg_len, min({c}) AS low, max({c}) AS high FROM {t}" for t, cs in _TXT.items() for c in cs))
def attr_profile_text(spark: SparkSession, d: str) -> DataFrame:
    a, b = (profile_text(table(spark, d, t).select(*cs), cs) for t, cs in _TXT.items())
    return a.unionByName(b).withColumn("avg_len", F.round("avg_len", 4))


@query(f"WITH p AS ({_PARTY}), l AS ({_LONG}) SELECT attr, value, n FROM (SELECT attr, value, count(*) AS n FROM l GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY attr ORDER BY n DESC, value) <= 10")
def attr_topk(spark: SparkSession, d: str) -> DataFrame:
    return top_values(_party_long(spark, d), 10)


@query(f"WITH p AS ({_PARTY}), l AS ({_LONG}) SELECT attr, CASE WHEN avg(CASE WHEN TRY_CAST(value AS DOUBLE) IS NOT NULL THEN 1.0 ELSE 0 END) >= 0.95 THEN 'number' ELSE 'string' END AS inferred FROM l GROUP BY attr")
def attr_inferred_type(spark: SparkSession, d: str) -> DataFrame:
    return inferred_types(_party_long(spark, d))


@query(f"WITH p AS ({_PARTY}), l AS ({_LONG}) SELECT attr, value FROM (SELECT DISTINCT attr, value FROM l) QUALIFY row_number() OVER (PARTITION BY attr ORDER BY md5(value || 's'), value) <= 20")
def attr_value_sample(spark: SparkSession, d: str) -> DataFrame:
    return sample_values(_party_long(spark, d), 20, "s")


@query(
    f"WITH a AS ({fx.duck(fx.SNAPSHOT_1)}), b AS ({fx.duck(fx.SNAPSHOT_2)}) SELECT coalesce(a.c_custkey, b.c_custkey) AS c_custkey, CASE WHEN a.c_custkey IS NULL THEN 'insert' WHEN b.c_custkey IS NULL THEN 'delete' ELSE 'update' END AS change FROM a FULL JOIN b ON a.c_custkey = b.c_custkey WHERE a.c_custkey IS NULL OR b.c_custkey IS NULL OR a.c_acctbal <> b.c_acctbal OR a.c_name <> b.c_name"
)
def snapshot_diff(spark: SparkSession, d: str) -> DataFrame:
    return diff_snapshot(fx.run(spark, d, fx.SNAPSHOT_1), fx.run(spark, d, fx.SNAPSHOT_2), "c_custkey")


@query("SELECT CAST(c_custkey AS VARCHAR) AS record_id, 'name' AS attr, trim(c_name) AS value FROM customer WHERE c_name IS NOT NULL UNION ALL SELECT CAST(c_custkey AS VARCHAR), 'segment', trim(c_mktsegment) FROM customer WHERE c_mktsegment IS NOT NULL")
def op_datasource_kv(spark: SparkSession, d: str) -> DataFrame:
    """Customers as a source that delivers text of ``key=value`` lines, read back by the data source, a task a file."""
    line = lambda k, c: F.concat(F.lit(f"{k}="), F.regexp_replace(c, r"[\r\n]+", " "))
    c = table(spark, d, "customer").select(F.concat(F.concat_ws("\n", F.concat(F.lit("id="), F.col("c_custkey").cast("string")), line("name", "c_name"), line("segment", "c_mktsegment")), F.lit("\n")).alias("value"))
    path = state_dir(spark, "key-values")
    c.write.text(path)
    spark.dataSource.register(KeyValueSource)
    uri = re.sub(r"^(file:)?/(?!/)", "file:///", path)
    return spark.read.format("tessella_kv").option("path", uri).option("id", "id").load()

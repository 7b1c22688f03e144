"""The relational operators around the curation methods, each as a query on the given tables with its SQL twin.

All are Catalyst plans: scans prune and push down, joins choose their strategy from sizes unless a query is about one.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tessella.registry import query, table


def _ts(c: str):
    """Event times as UTC timestamps without zone, cut to whole seconds for printing."""
    return F.date_format(F.col(c).cast("timestamp"), "yyyy-MM-dd HH:mm:ss")


@query("SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_quantity >= 45 AND l_returnflag = 'R'")
def op_scan_prune(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").where("l_quantity >= 45 and l_returnflag = 'R'").select("l_orderkey", "l_linenumber", "l_quantity")


@query("SELECT o_orderkey, CASE WHEN o_totalprice >= 300000 THEN 'high' WHEN o_totalprice >= 100000 THEN 'mid' ELSE 'low' END AS band, CAST(o_custkey AS VARCHAR) AS cust FROM orders")
def op_project_case(spark: SparkSession, d: str) -> DataFrame:
    band = F.when(F.col("o_totalprice") >= 300000, "high").when(F.col("o_totalprice") >= 100000, "mid").otherwise("low")
    return table(spark, d, "orders").select("o_orderkey", band.alias("band"), F.col("o_custkey").cast("string").alias("cust"))


@query("SELECT p_partkey, p_size FROM part WHERE p_size BETWEEN 10 AND 20 AND p_type IN ('ECONOMY', 'PROMO') AND p_retailprice > 900")
def op_filter_conj(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "part")
    return p.where(p.p_size.between(10, 20) & p.p_type.isin("ECONOMY", "PROMO") & (p.p_retailprice > 900)).select("p_partkey", "p_size")


@query("SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%red%' AND regexp_matches(p_brand, '^Brand#1[0-9]$')")
def op_filter_like(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").where("p_name like '%red%' and p_brand rlike '^Brand#1[0-9]$'").select("p_partkey", "p_name")


@query("SELECT c_custkey, (nullif(c_mktsegment, 'BUILDING') IS NOT DISTINCT FROM nullif(c_mktsegment, 'MACHINERY')) AS same, TRY_CAST(c_mktsegment AS BIGINT) IS NULL AS not_number FROM customer")
def op_nullsafe(spark: SparkSession, d: str) -> DataFrame:
    a, b = F.expr("nullif(c_mktsegment, 'BUILDING')"), F.expr("nullif(c_mktsegment, 'MACHINERY')")
    return table(spark, d, "customer").select("c_custkey", a.eqNullSafe(b).alias("same"), F.col("c_mktsegment").try_cast("bigint").isNull().alias("not_number"))


@query("SELECT o_orderkey, c_name, o_totalprice FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_totalprice > 400000")
def op_join_inner(spark: SparkSession, d: str) -> DataFrame:
    o, c = table(spark, d, "orders"), table(spark, d, "customer")
    return o.where("o_totalprice > 400000").join(c, o.o_custkey == c.c_custkey).select("o_orderkey", "c_name", "o_totalprice")


@query("SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def op_join_broadcast(spark: SparkSession, d: str) -> DataFrame:
    # nation and region are dictionaries of fixed size
    c, n, r = (table(spark, d, t) for t in ("customer", "nation", "region"))
    return c.join(F.broadcast(n), c.c_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select("c_custkey", "n_name", "r_name")


@query("SELECT c_custkey, count(o_orderkey) AS n_orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_totalprice > 300000 GROUP BY c_custkey")
def op_join_left(spark: SparkSession, d: str) -> DataFrame:
    c, o = table(spark, d, "customer"), table(spark, d, "orders")
    few = o.where("o_totalprice > 300000").groupBy("o_custkey").agg(F.count("o_orderkey").alias("n"))
    return c.join(few, c.c_custkey == few.o_custkey, "left").groupBy("c_custkey").agg(F.sum(F.coalesce("n", F.lit(0))).alias("n_orders"))


@query("SELECT coalesce(s_suppkey, c_custkey) AS k, s_name, c_name FROM supplier FULL JOIN customer ON s_suppkey = c_custkey")
def op_join_full(spark: SparkSession, d: str) -> DataFrame:
    s, c = table(spark, d, "supplier"), table(spark, d, "customer")
    return s.join(c, s.s_suppkey == c.c_custkey, "full").select(F.coalesce("s_suppkey", "c_custkey").alias("k"), "s_name", "c_name")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
def op_join_semi(spark: SparkSession, d: str) -> DataFrame:
    c, o = table(spark, d, "customer"), table(spark, d, "orders").where("o_orderstatus = 'P'")
    return c.join(o, c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 450000)")
def op_join_anti(spark: SparkSession, d: str) -> DataFrame:
    c, o = table(spark, d, "customer"), table(spark, d, "orders").where("o_totalprice > 450000")
    return c.join(o, c.c_custkey == o.o_custkey, "left_anti").select("c_custkey")


@query("SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def op_join_theta(spark: SparkSession, d: str) -> DataFrame:
    n = table(spark, d, "nation")
    return n.alias("a").join(n.alias("b"), F.expr("a.n_regionkey = b.n_regionkey and a.n_nationkey < b.n_nationkey")).select(F.col("a.n_nationkey").alias("a"), F.col("b.n_nationkey").alias("b"))


@query("SELECT s_suppkey, c_custkey FROM supplier JOIN customer ON abs(s_acctbal - c_acctbal) <= 5")
def op_join_band(spark: SparkSession, d: str) -> DataFrame:
    """A band join as an equi-join: buckets of the band's width, one side in three of them, then the exact test."""
    s, c = table(spark, d, "supplier"), table(spark, d, "customer")
    left = s.select("s_suppkey", "s_acctbal", F.explode(F.array(*[F.floor(F.col("s_acctbal") / 5) + i for i in (-1, 0, 1)])).alias("k"))
    right = c.select("c_custkey", "c_acctbal", F.floor(F.col("c_acctbal") / 5).alias("k"))
    return left.join(right, "k").where("abs(s_acctbal - c_acctbal) <= 5").select("s_suppkey", "c_custkey")


@query(
    """SELECT e.event_id, p.event_id AS before_id FROM events e ASOF LEFT JOIN (SELECT event_id, user_id, ts FROM events WHERE event_type = 'click') p
ON e.user_id = p.user_id AND e.ts >= p.ts WHERE e.event_type = 'purchase'"""
)
def op_join_asof(spark: SparkSession, d: str) -> DataFrame:
    """The latest click at or before each purchase: one sort per user, no range join."""
    e = table(spark, d, "events").where("event_type in ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") == "purchase", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    click = F.last(F.when(F.col("event_type") == "click", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("before_id", click).where("event_type = 'purchase'").select("event_id", "before_id")


@query("SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 1 HOUR")
def op_join_interval(spark: SparkSession, d: str) -> DataFrame:
    """Purchases within an hour of an error of the user, joined on hour buckets."""
    e = table(spark, d, "events").withColumn("s", F.unix_micros(F.col("ts").cast("timestamp")))
    hour = 3_600_000_000
    a = e.where("event_type = 'error'").select(F.col("event_id").alias("a"), "user_id", F.col("s").alias("sa"), F.explode(F.array(F.floor(F.col("s") / hour), F.floor(F.col("s") / hour) + 1)).alias("k"))
    b = e.where("event_type = 'purchase'").select(F.col("event_id").alias("b"), "user_id", F.col("s").alias("sb"), F.floor(F.col("s") / hour).alias("k"))
    return a.join(b, ["user_id", "k"]).where(f"sb between sa and sa + {hour}").select("a", "b")


@query("SELECT a.p_partkey AS a, b.p_partkey AS b FROM part a JOIN part b ON a.p_name = b.p_name AND a.p_brand = b.p_brand AND a.p_type = b.p_type AND a.p_partkey < b.p_partkey")
def op_join_self(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "part").select("p_partkey", "p_name", "p_brand", "p_type")
    b = p.withColumnRenamed("p_partkey", "b")
    return p.withColumnRenamed("p_partkey", "a").join(b, ["p_name", "p_brand", "p_type"]).where("a < b").select("a", "b")


@query("SELECT r_name, n FROM region CROSS JOIN (SELECT count(*) AS n FROM nation)")
def op_join_cross(spark: SparkSession, d: str) -> DataFrame:
    """The cross product of a dictionary with one row."""
    return table(spark, d, "region").select("r_name").crossJoin(table(spark, d, "nation").agg(F.count(F.lit(1)).alias("n")))


@query("SELECT r_name, n_name FROM region, LATERAL (SELECT n_name FROM nation WHERE n_regionkey = r_regionkey)")
def op_join_lateral(spark: SparkSession, d: str) -> DataFrame:
    return spark.sql(f"SELECT r_name, n_name FROM parquet.`{d}/region.parquet` r, LATERAL (SELECT n_name FROM parquet.`{d}/nation.parquet` n WHERE n.n_regionkey = r.r_regionkey)")


@query(
    """SELECT n_name, count(*) AS n, CAST(round(sum(CAST(l_extendedprice AS DECIMAL(18,2))), 2) AS DOUBLE) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey
JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey WHERE l_returnflag = 'R' GROUP BY n_name"""
)
def op_join_star(spark: SparkSession, d: str) -> DataFrame:
    li, o, c, n = (table(spark, d, t) for t in ("lineitem", "orders", "customer", "nation"))
    j = li.where("l_returnflag = 'R'").join(o, li.l_orderkey == o.o_orderkey).join(c, o.o_custkey == c.c_custkey).join(F.broadcast(n), c.c_nationkey == n.n_nationkey)
    return j.groupBy("n_name").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("revenue"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(l_quantity AS DECIMAL(18,2))) AS DOUBLE) AS qty, min(l_tax) AS low, max(l_tax) AS high FROM lineitem GROUP BY ALL")
def op_agg_group(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("decimal(18,2)")).cast("double").alias("qty"), F.min("l_tax").alias("low"), F.max("l_tax").alias("high"))


@query("SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers, count(DISTINCT o_orderstatus) AS states FROM orders GROUP BY 1")
def op_agg_distinct(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupBy("o_orderpriority").agg(F.countDistinct("o_custkey").alias("customers"), F.countDistinct("o_orderstatus").alias("states"))


@query("SELECT event_type, count(*) FILTER (WHERE value > 50) AS n_high, CAST(sum(CASE WHEN value <= 50 THEN 1 ELSE 0 END) AS BIGINT) AS n_low FROM events GROUP BY 1")
def op_agg_filter(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("n_high"), F.sum((F.col("value") <= 50).cast("long")).alias("n_low"))


@query("SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def op_agg_rollup(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT lang, source, count(*) AS n FROM documents GROUP BY CUBE (lang, source)")
def op_agg_cube(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY GROUPING SETS ((p_brand), (p_type), ())")
def op_agg_gsets(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").groupingSets([[F.col("p_brand")], [F.col("p_type")], []], F.col("p_brand"), F.col("p_type")).agg(F.count(F.lit(1)).alias("n"))


@query(
    """SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o, count(*) FILTER (WHERE o_orderstatus = 'P') AS p FROM orders GROUP BY 1"""
)
def op_pivot(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))
    return p.select("o_orderpriority", *[F.coalesce(F.col(x), F.lit(0)).alias(x.lower()) for x in "FOP"])


@query("SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1 HAVING count(*) >= 15")
def op_having(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n")).where("n >= 15")


@query("SELECT l_returnflag, round(var_samp(l_quantity), 6) AS var_q, round(corr(l_quantity, l_extendedprice), 6) AS corr_qp, round(stddev_pop(l_tax), 6) AS sd_tax FROM lineitem GROUP BY 1")
def op_agg_stats(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.var_samp("l_quantity"), 6).alias("var_q"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr_qp"), F.round(F.stddev_pop("l_tax"), 6).alias("sd_tax"))


@query("SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
def op_agg_collect(spark: SparkSession, d: str) -> DataFrame:
    # a dictionary: the list of a region is of fixed size
    return table(spark, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


@query(
    """SELECT p_type, (SELECT p_brand FROM part q WHERE q.p_type = p.p_type GROUP BY p_brand ORDER BY count(*) DESC, p_brand LIMIT 1) AS top_brand, median(p_size) AS median_size FROM part p GROUP BY p_type"""
)
def op_agg_mode_median(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").groupBy("p_type").agg(F.mode("p_brand", deterministic=True).alias("top_brand"), F.median("p_size").alias("median_size"))


@query()
def op_agg_approx(spark: SparkSession, d: str) -> DataFrame:
    """Sketches: distinct counts and quantiles that merge; engines differ in the last digits, so rows only."""
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_extendedprice", 0.5).alias("median_price"))


_RANKS = "row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd"


@query(f"SELECT p_partkey, {_RANKS.replace('row_number() OVER w', 'row_number() OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey)')} FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def op_win_rank(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("p_brand").orderBy("p_size")
    rn = F.row_number().over(Window.partitionBy("p_brand").orderBy("p_size", "p_partkey"))
    cols = {"rn": rn, "rk": F.rank().over(w), "dr": F.dense_rank().over(w), "pr": F.round(F.percent_rank().over(w), 6), "cd": F.round(F.cume_dist().over(w), 6)}
    return table(spark, d, "part").select("p_partkey", *[(c.cast("long") if k in ("rn", "rk", "dr") else c).alias(k) for k, c in cols.items()])


@query("SELECT event_id, lag(event_id) OVER w AS before_id, lead(event_type) OVER w AS next_type, first_value(event_id) OVER w AS first_id FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def op_win_lag(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", F.lag("event_id").over(w).alias("before_id"), F.lead("event_type").over(w).alias("next_type"), F.first("event_id").over(w).alias("first_id"))


@query("SELECT o_orderkey, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING) AS DOUBLE) AS running FROM orders")
def op_win_running(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, d, "orders").select("o_orderkey", F.sum(F.col("o_totalprice").cast("decimal(18,2)")).over(w).cast("double").alias("running"))


@query("SELECT p_partkey, count(*) OVER (PARTITION BY p_type ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM part")
def op_win_range(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("p_type").orderBy("p_size").rangeBetween(-2, 2)
    return table(spark, d, "part").select("p_partkey", F.count(F.lit(1)).over(w).alias("near"))


@query("SELECT c_custkey, CAST(ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS BIGINT) AS quarter FROM customer")
def op_win_ntile(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    return table(spark, d, "customer").select("c_custkey", F.ntile(4).over(w).cast("long").alias("quarter"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_topk(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


@query("SELECT p_type, p_partkey FROM part QUALIFY row_number() OVER (PARTITION BY p_type ORDER BY p_retailprice DESC, p_partkey) <= 3")
def op_topk_group(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("p_type").orderBy(F.desc("p_retailprice"), "p_partkey")
    return table(spark, d, "part").withColumn("r", F.row_number().over(w)).where("r <= 3").select("p_type", "p_partkey")


@query("SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal NULLS FIRST, c_custkey LIMIT 50")
def op_sort_limit(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select("c_custkey", "c_acctbal").orderBy(F.asc_nulls_first("c_acctbal"), "c_custkey").limit(50)


_ACC = ("SELECT c_nationkey AS k FROM customer WHERE c_acctbal > 5000", "SELECT s_nationkey AS k FROM supplier WHERE s_acctbal > 5000")


def _sides(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, d, "customer").where("c_acctbal > 5000").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").where("s_acctbal > 5000").select(F.col("s_nationkey").alias("k"))


@query(f"SELECT k, count(*) AS n FROM ({_ACC[0]} UNION ALL {_ACC[1]}) GROUP BY k")
def op_union(spark: SparkSession, d: str) -> DataFrame:
    a, b = _sides(spark, d)
    return a.unionByName(b).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query(f"{_ACC[0]} INTERSECT {_ACC[1]}")
def op_intersect(spark: SparkSession, d: str) -> DataFrame:
    a, b = _sides(spark, d)
    return a.intersect(b)


@query("SELECT c_custkey AS k FROM customer EXCEPT SELECT o_custkey FROM orders")
def op_except(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select(F.col("c_custkey").alias("k")).subtract(table(spark, d, "orders").select("o_custkey"))


@query(f"{_ACC[0]} EXCEPT ALL {_ACC[1]}")
def op_except_all(spark: SparkSession, d: str) -> DataFrame:
    a, b = _sides(spark, d)
    return a.exceptAll(b)


@query("SELECT p_partkey, lower(p_brand) AS lo, lpad(CAST(p_size AS VARCHAR), 4, '0') AS pad, substr(p_name, 1, 3) AS head, replace(p_type, 'O', '0') AS rep, concat_ws('/', p_brand, p_type) AS path, md5(p_name) AS digest, translate(p_name, 'aeiou', 'AEIOU') AS tr FROM part")
def op_str_basic(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").select("p_partkey", F.lower("p_brand").alias("lo"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("pad"), F.substring("p_name", 1, 3).alias("head"), F.replace("p_type", F.lit("O"), F.lit("0")).alias("rep"), F.concat_ws("/", "p_brand", "p_type").alias("path"), F.md5("p_name").alias("digest"), F.translate("p_name", "aeiou", "AEIOU").alias("tr"))


@query("SELECT page_id, regexp_extract(url, '://([^/]+)', 1) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS shape, len(regexp_extract_all(html, '<p>'))::BIGINT AS paragraphs FROM pages")
def op_str_regex(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "pages").select("page_id", F.regexp_extract("url", "://([^/]+)", 1).alias("host"), F.regexp_replace("url", "[0-9]+", "#").alias("shape"), F.regexp_count("html", F.lit("<p>")).cast("long").alias("paragraphs"))


@query("SELECT c_custkey, trim(regexp_replace(lower(c_name), '[^a-z0-9]+', ' ', 'g')) AS norm, levenshtein(c_name, c_mktsegment)::BIGINT AS dist FROM customer")
def op_str_norm(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select("c_custkey", F.trim(F.regexp_replace(F.lower("c_name"), "[^a-z0-9]+", " ")).alias("norm"), F.levenshtein("c_name", "c_mktsegment").cast("long").alias("dist"))


@query("SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, day(o_orderdate) AS dd, quarter(o_orderdate) AS q, strftime(o_orderdate, '%Y/%m') AS ym FROM orders")
def op_date_parts(spark: SparkSession, d: str) -> DataFrame:
    c = "o_orderdate"
    return table(spark, d, "orders").select("o_orderkey", *[f(c).cast("long").alias(n) for n, f in (("y", F.year), ("m", F.month), ("dd", F.day), ("q", F.quarter))], F.date_format(c, "yyyy/MM").alias("ym"))


@query("SELECT event_type, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS hour, count(*) AS n FROM events GROUP BY ALL")
def op_date_trunc(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events").withColumn("h", F.date_trunc("hour", "ts"))
    return e.groupBy("event_type", _ts("h").alias("hour")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT l_orderkey, l_linenumber, l_partkey, date_diff('day', o_orderdate, l_shipdate) AS days, strftime(o_orderdate + INTERVAL 30 DAY, '%Y-%m-%d') AS due FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_quantity = 50")
def op_date_diff(spark: SparkSession, d: str) -> DataFrame:
    li, o = table(spark, d, "lineitem").where("l_quantity = 50"), table(spark, d, "orders")
    return li.join(o, li.l_orderkey == o.o_orderkey).select("l_orderkey", "l_linenumber", "l_partkey", F.date_diff("l_shipdate", "o_orderdate").cast("long").alias("days"), F.date_format(F.date_add("o_orderdate", 30), "yyyy-MM-dd").alias("due"))


@query("SELECT p_partkey, round(ln(p_retailprice), 6) AS lg, floor(p_retailprice / 10)::BIGINT AS fl, round(sqrt(p_size), 6) AS sq, p_partkey % 7 AS md, greatest(p_size, 25) AS gr, least(p_size, 25) AS le, round(pow(p_size, 2), 2) AS pw FROM part")
def op_math(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").select("p_partkey", F.round(F.ln("p_retailprice"), 6).alias("lg"), F.floor(F.col("p_retailprice") / 10).cast("long").alias("fl"), F.round(F.sqrt("p_size"), 6).alias("sq"), (F.col("p_partkey") % 7).alias("md"), F.greatest("p_size", F.lit(25)).alias("gr"), F.least("p_size", F.lit(25)).alias("le"), F.round(F.pow("p_size", F.lit(2)), 2).alias("pw"))


@query("SELECT least(9, greatest(0, floor(value / 10)))::BIGINT AS bucket, count(*) AS n FROM events GROUP BY 1")
def op_bucket(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy(F.least(F.lit(9), F.greatest(F.lit(0), F.floor(F.col("value") / 10))).cast("long").alias("bucket")).agg(F.count(F.lit(1)).alias("n"))


@query("SELECT w, count(*) AS n FROM (SELECT unnest(string_split(p_name, ' ')) AS w FROM part) GROUP BY w")
def op_array_explode(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "part").select(F.explode(F.split("p_name", " ")).alias("w")).groupBy("w").agg(F.count(F.lit(1)).alias("n"))


@query("SELECT vec_id, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * x)), 4) AS norm2, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS positive FROM embeddings")
def op_array_hof(spark: SparkSession, d: str) -> DataFrame:
    e = F.transform("embedding", lambda x: x.cast("double"))
    return table(spark, d, "embeddings").select("vec_id", F.round(F.aggregate(e, F.lit(0.0), lambda a, x: a + x * x), 4).alias("norm2"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


@query("SELECT n_nationkey, 'name' AS k, n_name AS v FROM nation UNION ALL SELECT n_nationkey, 'region', CAST(n_regionkey AS VARCHAR) FROM nation")
def op_map_build(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "nation").select("n_nationkey", F.explode(F.create_map(F.lit("name"), F.col("n_name"), F.lit("region"), F.col("n_regionkey").cast("string"))).alias("k", "v"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def op_json_extract(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(CAST(o_totalprice AS DECIMAL(18,2))) * 1.5 FROM orders)")
def op_subquery_scalar(spark: SparkSession, d: str) -> DataFrame:
    return spark.sql(f"SELECT o_orderkey FROM parquet.`{d}/orders.parquet` WHERE o_totalprice > (SELECT avg(CAST(o_totalprice AS DECIMAL(18,2))) * 1.5 FROM parquet.`{d}/orders.parquet`)")


@query("SELECT s_suppkey FROM supplier s WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_suppkey = s.s_suppkey AND l.l_quantity = 50 AND l.l_returnflag = 'N')")
def op_subquery_exists(spark: SparkSession, d: str) -> DataFrame:
    return spark.sql(f"SELECT s_suppkey FROM parquet.`{d}/supplier.parquet` s WHERE EXISTS (SELECT 1 FROM parquet.`{d}/lineitem.parquet` l WHERE l.l_suppkey = s.s_suppkey AND l.l_quantity = 50 AND l.l_returnflag = 'N')")


_CHAIN = "WITH RECURSIVE up(n, k) AS (SELECT n_nationkey, 0 FROM {n} WHERE n_nationkey < 3 UNION ALL SELECT n + 3, k + 1 FROM up WHERE n + 3 < 25) SELECT CAST(n AS BIGINT) AS n, CAST(k AS BIGINT) AS k FROM up"


@query(_CHAIN.format(n="nation"))
def op_recursive(spark: SparkSession, d: str) -> DataFrame:
    return spark.sql(_CHAIN.format(n=f"parquet.`{d}/nation.parquet`"))


@query("SELECT c_custkey FROM customer ORDER BY md5(CAST(c_custkey AS VARCHAR) || 's1'), c_custkey LIMIT 100")
def op_sample_hash(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").select("c_custkey").orderBy(F.md5(F.concat(F.col("c_custkey").cast("string"), F.lit("s1"))), "c_custkey").limit(100)


@query("SELECT lang, doc_id FROM documents QUALIFY row_number() OVER (PARTITION BY lang ORDER BY md5(CAST(doc_id AS VARCHAR) || 's1'), doc_id) <= 10")
def op_sample_strat(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("lang").orderBy(F.md5(F.concat(F.col("doc_id").cast("string"), F.lit("s1"))), "doc_id")
    return table(spark, d, "documents").withColumn("r", F.row_number().over(w)).where("r <= 10").select("lang", "doc_id")

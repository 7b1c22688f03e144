"""Pairwise attribute scorers. Each takes two sides and returns (left, right, score), score in [0, 1], null = abstains.

Sides are tables of attributes: ``names(id, name)`` for scorers of metadata, ``values(id, value, num)`` for scorers of
data, the lazily unpivoted columns. All-pairs work is avoided: pairs arise by joining on grams, tokens or values, so an
attribute meets only those with which it shares something; what is left out scores 0.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tessella.functions.numerics import t_two_sided, welch
from tessella.functions.text import char_grams, normal_name
from tessella.plans import fixtures as fx
from tessella.registry import query
from tessella.sources.state import saved

MATCHERS: dict[str, Callable] = {}


def register_matcher(name: str, needs: str) -> Callable:
    """Adds a scorer to the set that composites draw on; ``needs``: names or values."""

    def add(f: Callable) -> Callable:
        f.needs = needs
        MATCHERS[name] = f
        return f

    return add


def _cosine(left: DataFrame, right: DataFrame, key: str) -> DataFrame:
    """Cosine of sparse vectors (id, key, w), by their common keys."""
    norm = lambda t, n: t.groupBy("id").agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm")).select(F.col("id").alias(n), F.col("norm").alias(f"norm_{n}"))
    a = left.select(F.col("id").alias("left"), key, F.col("w").alias("wl"))
    b = right.select(F.col("id").alias("right"), key, F.col("w").alias("wr"))
    dots = a.join(b, key).groupBy("left", "right").agg(F.sum(F.col("wl") * F.col("wr")).alias("dot"))
    return dots.join(norm(left, "left"), "left").join(norm(right, "right"), "right").select("left", "right", (F.col("dot") / (F.col("norm_left") * F.col("norm_right"))).alias("score"))


@register_matcher("name", "names")
def name_trigram(left: DataFrame, right: DataFrame, prefixes: bool = True) -> DataFrame:
    """Cosine of the bags of character trigrams of the names; a one-letter prefix and its mark are dropped first."""

    def bag(t: DataFrame) -> DataFrame:
        name = F.regexp_replace("name", "^[a-z]_", "") if prefixes else F.col("name")
        return t.select("id", F.explode(char_grams(normal_name(name))).alias("g")).groupBy("id", "g").agg(F.count(F.lit(1)).cast("double").alias("w"))

    return _cosine(bag(left), bag(right), "g")


@register_matcher("tfidf", "values")
def value_tfidf(left: DataFrame, right: DataFrame) -> DataFrame:
    """Columns as documents: cosine of token counts weighted by ln((1+N)/(1+df)) + 1 over all columns of both sides."""

    def counts(t: DataFrame, side: str) -> DataFrame:
        token = F.explode(F.regexp_extract_all(F.lower("value"), F.lit(r"[\p{L}\p{N}]+"), 0)).alias("token")
        return t.select("id", token).groupBy("id", "token").agg(F.count(F.lit(1)).alias("tf")).withColumn("side", F.lit(side))

    both = counts(left, "l").unionByName(counts(right, "r"))
    n = left.select("id").distinct().unionAll(right.select("id").distinct()).agg(F.count(F.lit(1)).alias("n"))
    df = both.groupBy("token").agg(F.count(F.lit(1)).alias("df")).crossJoin(F.broadcast(n))  # n is one row
    w = both.join(df, "token").withColumn("w", F.col("tf") * (F.ln((1 + F.col("n")) / (1 + F.col("df"))) + 1))
    return _cosine(w.where("side = 'l'"), w.where("side = 'r'"), "token")


@register_matcher("overlap", "values")
def value_jaccard(left: DataFrame, right: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """Common distinct values over all distinct values; of ``pairs`` (left, right) only, where given: attributes in none
    of them are not read further, and an attribute meets only those it is paired with."""
    a, b = left.select(F.col("id").alias("left"), "value").distinct(), right.select(F.col("id").alias("right"), "value").distinct()
    if pairs is not None:
        a, b = a.join(pairs.select("left").distinct(), "left", "left_semi"), b.join(pairs.select("right").distinct(), "right", "left_semi")
        common = a.join(pairs.select("left", "right"), "left").join(b, ["right", "value"]).groupBy("left", "right").agg(F.count(F.lit(1)).alias("c"))
        na, nb = a.groupBy("left").agg(F.count(F.lit(1)).alias("na")), b.groupBy("right").agg(F.count(F.lit(1)).alias("nb"))
        return common.join(na, "left").join(nb, "right").select("left", "right", (F.col("c") / (F.col("na") + F.col("nb") - F.col("c"))).alias("score"))
    common = a.join(b, "value").groupBy("left", "right").agg(F.count(F.lit(1)).alias("c"))
    na, nb = a.groupBy("left").agg(F.count(F.lit(1)).alias("na")), b.groupBy("right").agg(F.count(F.lit(1)).alias("nb"))
    return common.join(na, "left").join(nb, "right").select("left", "right", (F.col("c") / (F.col("na") + F.col("nb") - F.col("c"))).alias("score"))


def value_bag_jaccard(left: DataFrame, right: DataFrame) -> DataFrame:
    """Sum of the smaller counts over the sum of the larger ones."""
    bag = lambda t, n: t.groupBy(F.col("id").alias(n), "value").agg(F.count(F.lit(1)).alias(f"c_{n}"))
    a, b = bag(left, "left"), bag(right, "right")
    low = a.join(b, "value").groupBy("left", "right").agg(F.sum(F.least("c_left", "c_right")).alias("low"))
    na, nb = a.groupBy("left").agg(F.sum("c_left").alias("na")), b.groupBy("right").agg(F.sum("c_right").alias("nb"))
    return low.join(na, "left").join(nb, "right").select("left", "right", (F.col("low") / (F.col("na") + F.col("nb") - F.col("low"))).alias("score"))


def value_theta(left: DataFrame, right: DataFrame, pairs: DataFrame) -> DataFrame:
    """Estimated overlap of given pairs from theta sketches: bounded bytes per attribute, mergeable."""
    s = lambda t, n: t.groupBy(F.col("id").alias(n)).agg(F.expr("theta_sketch_agg(value)").alias(f"s_{n}"))
    j = pairs.join(s(left, "left"), "left").join(s(right, "right"), "right")
    both, all_ = F.expr("theta_sketch_estimate(theta_intersection(s_left, s_right))"), F.expr("theta_sketch_estimate(theta_union(s_left, s_right))")
    return j.select("left", "right", F.when(all_ > 0, both / all_).alias("score"))


def moments(values: DataFrame) -> DataFrame:
    return values.where("num is not null").groupBy("id").agg(F.avg("num").alias("m"), F.var_samp("num").alias("v"), F.count("num").alias("n"))


@register_matcher("ttest", "values")
def welch_match(left: DataFrame, right: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """Two-sided p of Welch's test on numeric attributes; abstains elsewhere. Of ``pairs`` (left, right) only, where given, by keys;
    without, every numeric attribute meets every known one: for the few of one scan, not for all that ever came in."""
    a = moments(left).select(F.col("id").alias("left"), *[F.col(c).alias(f"{c}1") for c in "mvn"])
    b = moments(right).select(F.col("id").alias("right"), *[F.col(c).alias(f"{c}2") for c in "mvn"])
    pairs = (pairs.select("left", "right").join(a, "left").join(b, "right") if pairs is not None else a.crossJoin(b)).where("n1 * n2 >= 4")
    t, nu = welch(F.col("m1"), F.col("v1"), F.col("n1"), F.col("m2"), F.col("v2"), F.col("n2"))
    p = F.when(nu.isNotNull(), t_two_sided(t, nu)).when((F.col("n1") >= 2) & (F.col("n2") >= 2), (F.col("m1") == F.col("m2")).cast("double"))
    return pairs.select("left", "right", p.alias("score"), t.alias("t"), nu.alias("nu"))


def topk(values: DataFrame, k: int) -> DataFrame:
    c = values.groupBy("id", "value").agg(F.count(F.lit(1)).alias("n"))
    return c.withColumn("r", F.row_number().over(Window.partitionBy("id").orderBy(F.desc("n"), "value"))).where(f"r <= {k}").select("id", "value")


@register_matcher("topk", "values")
def topk_jaccard(left: DataFrame, right: DataFrame, k: int = 20) -> DataFrame:
    """Overlap of the most common values: a first pass over small summaries."""
    return value_jaccard(topk(left, k), topk(right, k))


def bottom_k(values: DataFrame, k: int, seed: str) -> DataFrame:
    v = values.select("id", "value").distinct().withColumn("h", F.md5(F.concat("value", F.lit(seed))))
    return v.withColumn("r", F.row_number().over(Window.partitionBy("id").orderBy("h", "value"))).where(f"r <= {k}").select("id", "value", "h")


@register_matcher("sample", "values")
def sample_jaccard(left: DataFrame, right: DataFrame, k: int = 64, seed: str = "s") -> DataFrame:
    """Estimated overlap from coordinated samples: of the k lowest hashes of both samples together, the share in both."""
    a = bottom_k(left, k, seed).groupBy(F.col("id").alias("left")).agg(F.collect_set("h").alias("a"))
    b = bottom_k(right, k, seed).groupBy(F.col("id").alias("right")).agg(F.collect_set("h").alias("b"))
    meet = bottom_k(left, k, seed).select(F.col("id").alias("left"), "value").join(bottom_k(right, k, seed).select(F.col("id").alias("right"), "value"), "value").select("left", "right").distinct()
    low = F.slice(F.array_sort(F.array_union("a", "b")), 1, k)
    share = F.size(F.array_intersect(low, F.array_intersect("a", "b"))) / F.size(low)
    return meet.join(a, "left").join(b, "right").select("left", "right", share.alias("score"))


def stats(values: DataFrame) -> DataFrame:
    return values.groupBy("id").agg((F.count("num") / F.count("value")).alias("numeric"), (F.countDistinct("value") / F.count("value")).alias("ratio"), F.avg(F.length("value")).alias("len"))


@register_matcher("metadata", "values")
def metadata_match(left: DataFrame, right: DataFrame, pairs: DataFrame | None = None) -> DataFrame:
    """1 less the mean difference of distinct ratio and length; 0 where one is numeric and the other not. Of ``pairs`` only, where
    given, as ``welch_match``."""
    a = stats(left).select(F.col("id").alias("left"), *[F.col(c).alias(f"{c}1") for c in ("numeric", "ratio", "len")])
    b = stats(right).select(F.col("id").alias("right"), *[F.col(c).alias(f"{c}2") for c in ("numeric", "ratio", "len")])
    gap = (F.abs(F.col("ratio1") - F.col("ratio2")) + F.abs(F.col("len1") - F.col("len2")) / F.greatest("len1", "len2")) / 2
    j = pairs.select("left", "right").join(a, "left").join(b, "right") if pairs is not None else a.crossJoin(b)
    return j.where((F.col("numeric1") >= 0.5) == (F.col("numeric2") >= 0.5)).select("left", "right", (1 - gap).alias("score"))


def histogram_match(left: DataFrame, right: DataFrame, bins: int = 16) -> DataFrame:
    """Intersection of histograms of numeric attributes on common bins: floor(log2(1 + |x|)) with its sign."""
    b = F.signum("num") * F.floor(F.log2(1 + F.abs("num")))
    h = lambda t, n: t.where("num is not null").groupBy(F.col("id").alias(n), b.alias("bin")).agg(F.count(F.lit(1)).alias("c")).withColumn(f"p_{n}", F.col("c") / F.sum("c").over(Window.partitionBy(n))).drop("c")
    return h(left, "left").join(h(right, "right"), "bin").groupBy("left", "right").agg(F.sum(F.least("p_left", "p_right")).alias("score"))


@register_matcher("dictionary", "values")
def dictionary_match(left: DataFrame, dictionaries: DataFrame) -> DataFrame:
    """Share of an attribute's distinct values that a dictionary (id, value) holds."""
    a = left.select(F.col("id").alias("left"), "value").distinct()
    n = a.groupBy("left").agg(F.count(F.lit(1)).alias("n"))
    hit = a.join(dictionaries.select(F.col("id").alias("right"), "value").distinct(), "value").groupBy("left", "right").agg(F.count(F.lit(1)).alias("c"))
    return hit.join(n, "left").select("left", "right", (F.col("c") / F.col("n")).alias("score"))


def sharded(matcher: Callable, left: DataFrame, right: DataFrame, shards: int) -> DataFrame:
    """A scorer run shard by shard over the incoming attributes against the whole known side: what the scorer holds at once
    is a shard's share, and the scores are those of one run."""
    part = lambda i: left.where(F.pmod(F.xxhash64("id"), F.lit(shards)) == i)
    out = matcher(part(0), right)
    for i in range(1, shards):
        out = out.unionByName(matcher(part(i), right))
    return out


def scale_free(values: DataFrame) -> DataFrame:
    """(id, bin, p): histogram of numbers over their median, on half powers of two: the same in any unit."""
    m = values.where("num > 0").groupBy("id").agg(F.median("num").alias("mid"))
    b = values.where("num > 0").join(m, "id").groupBy("id", F.floor(F.round(F.log2(F.col("num") / F.col("mid")) * 2, 6)).alias("bin")).agg(F.count(F.lit(1)).alias("c"))
    return b.withColumn("p", F.col("c") / F.sum("c").over(Window.partitionBy("id"))).drop("c")  # a few bins an attribute


def scale_free_match(left: DataFrame, right: DataFrame) -> DataFrame:
    """Intersection of histograms whatever the units."""
    a, b = scale_free(left).withColumnsRenamed({"id": "left", "p": "pl"}), scale_free(right).withColumnsRenamed({"id": "right", "p": "pr"})
    return a.join(b, "bin").groupBy("left", "right").agg(F.sum(F.least("pl", "pr")).alias("score"))


def check_authority(records: DataFrame, authority: DataFrame, cols: list[str]) -> DataFrame:
    """Rows of ``records`` whose tuple the authoritative table does not hold."""
    return records.join(authority.select(*cols).distinct(), cols, "left_anti")


def synonym_pairs(synonyms: DataFrame) -> DataFrame:
    """Transitive closure (narrow, broad) of is-a, by a recursive query."""
    synonyms.createOrReplaceTempView("_tessella_synonyms")
    return synonyms.sparkSession.sql("WITH RECURSIVE up(narrow, broad) AS (SELECT narrow, broad FROM _tessella_synonyms UNION ALL SELECT u.narrow, s.broad FROM up u JOIN _tessella_synonyms s ON u.broad = s.narrow) SELECT DISTINCT narrow, broad FROM up")


@register_matcher("synonym", "names")
def synonym_match(left: DataFrame, right: DataFrame, closure: DataFrame) -> DataFrame:
    """1 where the left name is the right name or a kind of it."""
    same = left.select(F.col("id").alias("left"), "name").join(right.select(F.col("id").alias("right"), "name"), "name")
    kind = left.select(F.col("id").alias("left"), F.col("name").alias("narrow")).join(closure, "narrow").join(right.select(F.col("id").alias("right"), F.col("name").alias("broad")), "broad")
    return same.select("left", "right").unionByName(kind.select("left", "right")).distinct().withColumn("score", F.lit(1.0))


# ---------------------------------------------------------------- the sites fixture


def sides(spark: SparkSession, d: str, what: str) -> tuple[DataFrame, DataFrame]:
    t = fx.run(spark, d, fx.NAMES if what == "names" else fx.VALUES)
    return t.where("side = 'l'").drop("side"), t.where("side = 'r'").drop("side")


def _r(df: DataFrame, digits: int = 6) -> DataFrame:
    return df.withColumn("score", F.round("score", digits))


N, V = f"n AS ({fx.duck(fx.NAMES)})", f"v AS MATERIALIZED ({fx.duck(fx.VALUES)})"

NAME_SQL = f"""{N}, grams AS (SELECT side, id, unnest(list_transform(range(1, length(p) - 1), lambda i: substr(p, CAST(i AS INTEGER), 3))) AS g FROM (SELECT side, id, '  ' || translate(lower(regexp_replace(name, '^[a-z]_', '')), '_-.', '   ') || ' ' AS p FROM n)),
bag AS (SELECT side, id, g, count(*)::DOUBLE AS w FROM grams GROUP BY ALL), nrm AS (SELECT side, id, sqrt(sum(w * w)) AS z FROM bag GROUP BY ALL),
name_scores AS (SELECT a.id AS "left", b.id AS "right", sum(a.w * b.w) / (any_value(x.z) * any_value(y.z)) AS score FROM bag a JOIN bag b ON a.g = b.g AND a.side = 'l' AND b.side = 'r' JOIN nrm x ON x.side = 'l' AND x.id = a.id JOIN nrm y ON y.side = 'r' AND y.id = b.id GROUP BY 1, 2)"""
TFIDF_SQL = f"""tok AS (SELECT side, id, token, count(*) AS tf FROM (SELECT side, id, unnest(regexp_extract_all(lower(value), '[\\p{{L}}\\p{{N}}]+')) AS token FROM v) GROUP BY ALL),
dfs AS (SELECT token, count(*) AS df FROM tok GROUP BY token), nn AS (SELECT count(*) AS n FROM (SELECT DISTINCT side, id FROM v)),
wt AS (SELECT side, id, token, tf * (ln((1 + n) / (1 + df)) + 1) AS w FROM tok JOIN dfs USING (token), nn), wn AS (SELECT side, id, sqrt(sum(w * w)) AS z FROM wt GROUP BY ALL),
tfidf_scores AS (SELECT a.id AS "left", b.id AS "right", sum(a.w * b.w) / (any_value(x.z) * any_value(y.z)) AS score FROM wt a JOIN wt b ON a.token = b.token AND a.side = 'l' AND b.side = 'r' JOIN wn x ON x.side = 'l' AND x.id = a.id JOIN wn y ON y.side = 'r' AND y.id = b.id GROUP BY 1, 2)"""


def jaccard_sql(name: str, source: str) -> str:
    return f"""{name}_d AS (SELECT DISTINCT side, id, value FROM {source}), {name}_n AS (SELECT side, id, count(*) AS n FROM {name}_d GROUP BY ALL),
{name}_scores AS (SELECT a.id AS "left", b.id AS "right", count(*) / (any_value(x.n) + any_value(y.n) - count(*)) AS score FROM {name}_d a JOIN {name}_d b ON a.value = b.value AND a.side = 'l' AND b.side = 'r' JOIN {name}_n x ON x.side = 'l' AND x.id = a.id JOIN {name}_n y ON y.side = 'r' AND y.id = b.id GROUP BY 1, 2)"""


TOPK_SQL = "tk AS (SELECT side, id, value FROM (SELECT side, id, value, count(*) AS c FROM v GROUP BY ALL) QUALIFY row_number() OVER (PARTITION BY side, id ORDER BY c DESC, value) <= 20)"
MOMENTS_SQL = "mo AS (SELECT side, id, avg(num) AS m, var_samp(num) AS v, count(num) AS n FROM v WHERE num IS NOT NULL GROUP BY ALL)"
WELCH_SQL = f"""{MOMENTS_SQL}, wp AS (SELECT a.id AS "left", b.id AS "right", a.m AS m1, b.m AS m2, a.v / a.n AS s1, b.v / b.n AS s2, a.n AS n1, b.n AS n2 FROM mo a JOIN mo b ON a.side = 'l' AND b.side = 'r' AND a.n * b.n >= 4),
wt_ AS (SELECT *, CASE WHEN n1 >= 2 AND n2 >= 2 AND s1 + s2 > 0 THEN (m1 - m2) / sqrt(s1 + s2) END AS t, CASE WHEN n1 >= 2 AND n2 >= 2 AND s1 + s2 > 0 THEN (s1 + s2) * (s1 + s2) / (s1 * s1 / (n1 - 1) + s2 * s2 / (n2 - 1)) END AS nu FROM wp)"""
P_SQL = """ttest_scores AS (SELECT "left", "right", CASE WHEN nu IS NULL THEN CASE WHEN n1 >= 2 AND n2 >= 2 THEN CASE WHEN m1 = m2 THEN 1.0 ELSE 0.0 END END WHEN t = 0 THEN 1.0 ELSE least(1.0, 2 * exp(lgamma((nu + 1) / 2) - lgamma(nu / 2)) / sqrt(pi()) * h / 3 *
 (pow(cos(a), nu - 1) + pow(cos(a + h * 1000), nu - 1) + list_sum(list_transform(range(1, 1000), lambda i: pow(cos(a + h * i), nu - 1) * (CASE WHEN i % 2 = 1 THEN 4 ELSE 2 END))))) END AS score
 FROM (SELECT *, atan(abs(t) / sqrt(nu)) AS a, (pi() / 2 - atan(abs(t) / sqrt(nu))) / 1000 AS h FROM wt_))"""


def _select(scores: str, digits: int = 6) -> str:
    return f'SELECT "left", "right", round(score, {digits}) AS score FROM {scores}'


_SEEN_SQL = NAME_SQL.replace(fx.duck(fx.NAMES), fx.duck(fx.NAMES_SEEN))


def seen_sides(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Both sides' names of the attributes that the tables hold values of: the tables are read once, the names are few."""
    t = saved(fx.run(spark, d, fx.NAMES_SEEN), "seen-names")
    return t.where("side = 'l'").drop("side"), t.where("side = 'r'").drop("side")


@query(f"WITH {_SEEN_SQL} {_select('name_scores')}")
def match_name_trigram(spark: SparkSession, d: str) -> DataFrame:
    return _r(name_trigram(*seen_sides(spark, d)))


@query(f"WITH {_SEEN_SQL} {_select('name_scores')}")
def match_name_sharded(spark: SparkSession, d: str) -> DataFrame:
    """Incoming names in four shards: the scores are those of one run (the twin)."""
    return _r(sharded(name_trigram, *seen_sides(spark, d), 4))


@query(f"WITH {V}, {TFIDF_SQL} {_select('tfidf_scores', 5)}")
def match_value_tfidf(spark: SparkSession, d: str) -> DataFrame:
    return _r(value_tfidf(*sides(spark, d, "values")), 5)


@query(f"WITH {V}, {jaccard_sql('overlap', 'v')} {_select('overlap_scores')}")
def match_value_jaccard(spark: SparkSession, d: str) -> DataFrame:
    return _r(value_jaccard(*sides(spark, d, "values")))


@query(
    f"""WITH {V}, bg AS (SELECT side, id, value, count(*) AS c FROM v GROUP BY ALL), sz AS (SELECT side, id, sum(c) AS n FROM bg GROUP BY ALL), lo AS (SELECT a.id AS l, b.id AS r, sum(least(a.c, b.c)) AS low FROM bg a JOIN bg b ON a.value = b.value AND a.side = 'l' AND b.side = 'r' GROUP BY 1, 2)
SELECT l AS "left", r AS "right", round(CAST(low / (x.n + y.n - low) AS DOUBLE), 6) AS score FROM lo JOIN sz x ON x.side = 'l' AND x.id = l JOIN sz y ON y.side = 'r' AND y.id = r"""
)
def match_value_bag_jaccard(spark: SparkSession, d: str) -> DataFrame:
    return _r(value_bag_jaccard(*sides(spark, d, "values")))


@query(f'WITH {V}, {WELCH_SQL} SELECT "left", "right", round(t, 5) AS t, round(nu, 3) AS nu FROM wt_')
def match_welch_t(spark: SparkSession, d: str) -> DataFrame:
    return welch_match(*sides(spark, d, "values")).select("left", "right", F.round("t", 5).alias("t"), F.round("nu", 3).alias("nu"))


@query(f"WITH {V}, {WELCH_SQL}, {P_SQL} {_select('ttest_scores', 5)}")
def match_welch_p(spark: SparkSession, d: str) -> DataFrame:
    return _r(welch_match(*sides(spark, d, "values")), 5).select("left", "right", "score")


@query(f"WITH {V}, {TOPK_SQL}, {jaccard_sql('topk', 'tk')} {_select('topk_scores')}")
def match_topk_jaccard(spark: SparkSession, d: str) -> DataFrame:
    return _r(topk_jaccard(*sides(spark, d, "values")))


_META = 'ms AS (SELECT side, id, count(num) / count(value) AS numeric, count(DISTINCT value) / count(value) AS ratio, avg(length(value)) AS len FROM v GROUP BY ALL), metadata_scores AS (SELECT a.id AS "left", b.id AS "right", 1 - (abs(a.ratio - b.ratio) + abs(a.len - b.len) / greatest(a.len, b.len)) / 2 AS score FROM ms a JOIN ms b ON a.side = \'l\' AND b.side = \'r\' AND (a.numeric >= 0.5) = (b.numeric >= 0.5))'


@query(f"WITH {V}, {_META} {_select('metadata_scores')}")
def match_metadata(spark: SparkSession, d: str) -> DataFrame:
    return _r(metadata_match(*sides(spark, d, "values")))


@query(
    f"""WITH {V}, bk AS (SELECT side, id, value, md5(value || 's') AS h FROM (SELECT DISTINCT side, id, value FROM v) QUALIFY row_number() OVER (PARTITION BY side, id ORDER BY md5(value || 's'), value) <= 64),
st AS (SELECT side, id, list(DISTINCT h) AS hs FROM bk GROUP BY ALL), mt AS (SELECT DISTINCT a.id AS l, b.id AS r FROM bk a JOIN bk b ON a.value = b.value AND a.side = 'l' AND b.side = 'r'),
j AS (SELECT l, r, x.hs AS a, y.hs AS b, list_sort(list_distinct(list_concat(x.hs, y.hs)))[1:64] AS low FROM mt JOIN st x ON x.side = 'l' AND x.id = l JOIN st y ON y.side = 'r' AND y.id = r)
SELECT l AS "left", r AS "right", round(len(list_intersect(low, list_intersect(a, b))) / len(low), 6) AS score FROM j"""
)
def match_sample_jaccard(spark: SparkSession, d: str) -> DataFrame:
    return _r(sample_jaccard(*sides(spark, d, "values")))


@query(
    f"""WITH {V}, hb AS (SELECT side, id, sign(num) * floor(log2(1 + abs(num))) AS bin, count(*) AS c FROM v WHERE num IS NOT NULL GROUP BY ALL), hp AS (SELECT *, c / sum(c) OVER (PARTITION BY side, id) AS p FROM hb)
SELECT a.id AS "left", b.id AS "right", round(sum(least(a.p, b.p)), 6) AS score FROM hp a JOIN hp b ON a.bin = b.bin AND a.side = 'l' AND b.side = 'r' GROUP BY 1, 2"""
)
def match_histogram(spark: SparkSession, d: str) -> DataFrame:
    return _r(histogram_match(*sides(spark, d, "values")))


_DICTS = "SELECT 'nation' AS id, n_name AS value FROM {nation} UNION ALL SELECT 'region', r_name FROM {region} UNION ALL SELECT DISTINCT 'type', p_type FROM {part} UNION ALL SELECT DISTINCT 'segment', c_mktsegment FROM {customer} UNION ALL SELECT DISTINCT 'priority', o_orderpriority FROM {orders} UNION ALL SELECT DISTINCT 'event', event_type FROM {events}"


@query(
    f"""WITH {V}, dc AS ({fx.duck(_DICTS)}), a AS (SELECT DISTINCT id, value FROM v WHERE side = 'l'), n AS (SELECT id, count(*) AS n FROM a GROUP BY id)
SELECT a.id AS "left", dc.id AS "right", round(count(*) / any_value(n.n), 6) AS score FROM a JOIN dc ON a.value = dc.value JOIN n ON n.id = a.id GROUP BY 1, 2"""
)
def match_dictionary(spark: SparkSession, d: str) -> DataFrame:
    left, _ = sides(spark, d, "values")
    return _r(dictionary_match(left, fx.run(spark, d, _DICTS)))


@query("SELECT c_custkey FROM customer WHERE (c_nationkey, c_mktsegment) NOT IN (SELECT s_nationkey, 'BUILDING' FROM supplier UNION SELECT n_nationkey, 'MACHINERY' FROM nation)")
def check_authoritative(spark: SparkSession, d: str) -> DataFrame:
    """Customers whose (nation, segment) no authoritative row holds."""
    ok = fx.run(spark, d, "SELECT s_nationkey AS c_nationkey, 'BUILDING' AS c_mktsegment FROM {supplier} UNION SELECT n_nationkey, 'MACHINERY' FROM {nation}")
    return check_authority(fx.run(spark, d, "SELECT c_custkey, c_nationkey, c_mktsegment FROM {customer}"), ok, ["c_nationkey", "c_mktsegment"]).select("c_custkey")


@query(f"WITH RECURSIVE s AS ({fx.SYNONYM_ROWS}), up(narrow, broad) AS (SELECT narrow, broad FROM s UNION SELECT u.narrow, s.broad FROM up u JOIN s ON u.broad = s.narrow) SELECT DISTINCT narrow, broad FROM up")
def synonym_closure(spark: SparkSession, d: str) -> DataFrame:
    return synonym_pairs(fx.run(spark, d, fx.SYNONYM_ROWS))


@query()
def match_value_theta(spark: SparkSession, d: str) -> DataFrame:
    left, right = sides(spark, d, "values")
    pairs = topk_jaccard(left, right).select("left", "right")
    return _r(value_theta(left, right, pairs))

"""The experiments as workloads: what is run, what is measured, how it moves with its parameters."""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tessella.operators import entities as en
from tessella.operators import exchange as ex
from tessella.operators import matchers as mt
from tessella.operators import schema_match as sc
from tessella.plans import entity_queries as eq
from tessella.plans import fixtures as fx
from tessella.registry import query


def w1_mapping(spark: SparkSession, d: str) -> dict[str, DataFrame]:
    """Attribute mapping over sites, a quarter of them labelled: all scorers together, each alone, any."""
    return {"together": sc.mapping_accuracy(spark, d), "alone": sc.single_matcher_accuracy(spark, d), "any": sc.any_matcher_accuracy(spark, d), "coverage": sc.matcher_coverage(spark, d), "effort": sc.human_effort_saved(spark, d)}


def w2_dedup(spark: SparkSession, d: str) -> dict[str, DataFrame]:
    """Duplicates among documents against exact rules: same precision, far higher recall."""
    return {"overlap": eq.pair_overlap_counts(spark, d), "incumbent": eq.pair_quality(spark, d), "clusters": eq.cluster_quality(spark, d), "published": eq.published_quality(spark)}


def w2_by_source(spark: SparkSession, d: str, sources: list[str]) -> DataFrame:
    """Sources arrive one after another: seconds and records of each."""
    tokens, rows, seen = eq.doc_tokens(spark, d), [], []
    for s in sources:
        seen.append(s)
        t0 = time.time()
        t = tokens.where(F.col("source").isin(*seen)).withColumn("is_new", F.col("source") == s).drop("source")
        pairs = en.set_join(t, 0.5, new="is_new").count()
        n = t.where("is_new").select("id").distinct().count()
        rows.append((s, n, pairs, time.time() - t0))
    return spark.createDataFrame(rows, "source string, records long, pairs long, seconds double")


def w4_claims(spark: SparkSession, d: str) -> dict[str, DataFrame]:
    """Records with missing and changed fields: quality over cutoffs, and the loose key as the baseline."""
    line = eq.lineage(spark, d)
    return {"curve": eq.threshold_sweep(spark, d), "loose": en.pair_quality(eq.baseline_loose_key(spark, d), line), "claims": eq.claims_by_provider(spark, d)}


def w5_reviews(spark: SparkSession, d: str) -> DataFrame:
    """Answers weighed by ratings against a plain majority: tasks that each gets right."""
    r = ex.responses(spark, d)
    t = r.select("task_id", "truth").distinct()
    j = t.join(ex.confidence(r), "task_id").join(ex.majority_vote(r), "task_id")
    return j.agg(F.count(F.lit(1)).alias("tasks"), F.count_if((F.col("confidence") > 0.5) == F.col("truth")).alias("posterior_right"), F.count_if(F.col("majority") == F.col("truth")).alias("majority_right"))


_R = fx.duck(fx.RESPONSES)


@query(f"""WITH r AS ({_R}), c AS (SELECT task_id, any_value(truth) AS truth, sum(round((CASE WHEN answer THEN 1 ELSE -1 END) * ln(rating / (1 - rating)), 9)) AS s, avg(CAST(answer AS INTEGER)) AS a FROM r GROUP BY task_id)
SELECT count(*) AS tasks, count(*) FILTER (WHERE (s > 0) = truth) AS posterior_right, count(*) FILTER (WHERE (a > 0.5 AND truth) OR (a < 0.5 AND NOT truth)) AS majority_right FROM c""")
def workload_reviews(spark: SparkSession, d: str) -> DataFrame:
    return w5_reviews(spark, d)


@query(f"""WITH {eq.REC}, {eq._LINE}, lk AS (SELECT a.record_id AS l, b.record_id AS r FROM rec a JOIN rec b ON a.nation = b.nation AND CAST(floor(a.balance / 100) AS BIGINT) = CAST(floor(b.balance / 100) AS BIGINT) AND a.record_id < b.record_id),
c AS (SELECT count(*) FILTER (WHERE lk.l IS NOT NULL AND ln.l IS NOT NULL) AS tp, count(*) FILTER (WHERE ln.l IS NULL) AS fp, count(*) FILTER (WHERE lk.l IS NULL) AS fn FROM lk FULL JOIN ln ON lk.l = ln.l AND lk.r = ln.r) SELECT {eq._F1} FROM c""")
def workload_loose_key_quality(spark: SparkSession, d: str) -> DataFrame:
    return en.pair_quality(eq.baseline_loose_key(spark, d), eq.lineage(spark, d))


@query(f"""WITH {eq._POST}, fo AS (SELECT l, r FROM pr WHERE posterior >= 0.5), qc AS (SELECT count(*) FILTER (WHERE fo.l IS NOT NULL AND ln.l IS NOT NULL) AS tp, count(*) FILTER (WHERE ln.l IS NULL) AS fp, count(*) FILTER (WHERE fo.l IS NULL) AS fn FROM fo FULL JOIN ln ON fo.l = ln.l AND fo.r = ln.r) SELECT {eq._F1} FROM qc""")
def workload_bayes_quality(spark: SparkSession, d: str) -> DataFrame:
    """The learned join on perturbed records: to be held against the loose key."""
    return en.pair_quality(eq.posteriors(spark, d).where("posterior >= 0.5"), eq.lineage(spark, d))


# ---------------------------------------------------------------- notebooks in units of their own, and growth

_LAB = fx.duck(fx.LAB_UNITS)
_IDS = "SELECT concat(lab, '.', attr) AS id, lab, attr, num FROM ({0}) x"
_SCALE = f"""lu AS MATERIALIZED ({_IDS.format(_LAB)}), md AS (SELECT id, median(num) AS mid FROM lu WHERE num > 0 GROUP BY id), hb AS (SELECT id, any_value(lab) AS lab, any_value(attr) AS attr, floor(round(log2(num / mid) * 2, 6)) AS bin, count(*) AS c FROM lu JOIN md USING (id) WHERE num > 0 GROUP BY id, floor(round(log2(num / mid) * 2, 6))),
hp AS (SELECT *, c / sum(c) OVER (PARTITION BY id) AS p FROM hb), raw AS (SELECT id, any_value(lab) AS lab, any_value(attr) AS attr, floor(log2(1 + num)) AS bin, count(*) AS c FROM lu GROUP BY id, floor(log2(1 + num))), rp AS (SELECT *, c / sum(c) OVER (PARTITION BY id) AS p FROM raw)"""


def _matched(t: str, name: str) -> str:
    return f"""(SELECT '{name}' AS matcher, count(*) AS attributes, count(*) FILTER (WHERE ok) AS correct FROM (SELECT a.id, a.attr = b.attr AS ok FROM (SELECT a.id AS x, b.id AS y, round(sum(least(a.p, b.p)), 6) AS s FROM {t} a JOIN {t} b ON a.bin = b.bin AND a.lab <> b.lab AND b.lab = 'lab0' GROUP BY 1, 2) m JOIN (SELECT DISTINCT id, attr FROM lu) a ON a.id = x JOIN (SELECT DISTINCT id, attr FROM lu) b ON b.id = y QUALIFY row_number() OVER (PARTITION BY a.id ORDER BY s DESC, y) = 1))"""


@query(f"WITH {_SCALE} SELECT * FROM {_matched('hp', 'scale_free')} UNION ALL SELECT * FROM {_matched('rp', 'histogram')}")
def workload_lab_units(spark: SparkSession, d: str) -> DataFrame:
    """Numbers of three laboratories in units of their own: attributes matched to the first laboratory's by histograms as they
    are, and by histograms over the median."""
    t = fx.run(spark, d, _IDS.format(fx.LAB_UNITS))
    known, new = t.where("lab = 'lab0'"), t.where("lab <> 'lab0'")
    raw = mt.histogram_match(new.select("id", "num"), known.select("id", "num"))
    out = []
    for name, scores in (("scale_free", mt.scale_free_match(new, known)), ("histogram", raw)):
        best = sc.best_of(scores.withColumn("score", F.round("score", 6)))
        ok = F.substring_index("left", ".", -1) == F.substring_index("right", ".", -1)
        out.append(best.agg(F.lit(name).alias("matcher"), F.count(F.lit(1)).alias("attributes"), F.count_if(ok).alias("correct")))
    return out[0].unionByName(out[1])


_TIMES = (1, 2, 4, 8)


@query(f"""WITH {mt.NAME_SQL}, s AS (SELECT count(*) AS p, count(*) FILTER (WHERE score >= 0.5) AS q FROM name_scores), c AS (SELECT count(*) FILTER (WHERE side = 'l') AS a, count(*) FILTER (WHERE side = 'r') AS b FROM n)
SELECT CAST(k AS INTEGER) AS times, a * k AS incoming, a * k * b AS all_pairs, p * k AS scored, q * k AS survivors FROM c, s, (SELECT unnest([1, 2, 4, 8]) AS k)""")
def workload_growth(spark: SparkSession, d: str) -> DataFrame:
    """Incoming attributes 1, 2, 4 and 8 times: pairs there are, pairs that share a gram and are scored, pairs that a cheap pass
    leaves to a dear one. The known side stays: all grow in proportion to what comes in."""
    left, right = mt.sides(spark, d, "names")
    out = []
    for k in _TIMES:
        more = left.withColumn("i", F.explode(F.sequence(F.lit(1), F.lit(k)))).select(F.concat_ws("#", "id", "i").alias("id"), "name")
        got = mt.name_trigram(more, right).agg(F.count(F.lit(1)).alias("scored"), F.count_if(F.col("score") >= 0.5).alias("survivors"))
        n = more.agg(F.count(F.lit(1)).alias("incoming")).crossJoin(right.agg(F.count(F.lit(1)).alias("b")))  # single rows
        out.append(n.crossJoin(got).select(F.lit(k).alias("times"), "incoming", (F.col("incoming") * F.col("b")).alias("all_pairs"), "scored", "survivors"))
    return reduce(DataFrame.unionByName, out)


def w2_records_by_site(spark: SparkSession, d: str) -> DataFrame:
    """Perturbed records arrive site by site: new pairs and seconds of each, by the learned join."""
    r, cuts, seen, rows = eq.categorised(spark, d), eq.usable_cutoffs(spark, d), [], []
    for site in [f"s{i}" for i in range(8)]:
        seen.append(site)
        t0 = time.time()
        part = r.where(F.col("site").isin(*seen)).withColumn("is_new", F.col("site") == site)
        pairs = eq.join_by_cutoffs(part, cuts, "is_new").count()
        rows.append((site, part.where("is_new").count(), pairs, time.time() - t0))
    return spark.createDataFrame(rows, "site string, records long, pairs long, seconds double")

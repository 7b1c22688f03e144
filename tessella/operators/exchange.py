"""The review exchange: routing questions to reviewers, weighing answers, ratings, prices, budgets."""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tessella.operators.components import components
from tessella.operators.matchers import value_jaccard
from tessella.plans import fixtures as fx
from tessella.registry import query
from tessella.sources.state import once

EPS = 0.001
#: Lower bounds of the ratings of expert classes 1, 2, 3, 4, and their prices.
CLASS_FLOORS = (0.9, 0.75, 0.6, 0.0)
CLASS_PRICES = (8, 4, 2, 1)


def logit(p: Column) -> Column:
    q = F.least(F.greatest(p, F.lit(EPS)), F.lit(1 - EPS))
    return F.ln(q / (1 - q))


def route_manual(tasks: DataFrame, rules: list[tuple[Column, str]]) -> DataFrame:
    """The first rule that holds names the reviewer; no rule, no reviewer."""
    return tasks.withColumn("reviewer", F.coalesce(*[F.when(c, F.lit(r)) for c, r in rules]))


def confidence(responses: DataFrame, prior: float = 0.5) -> DataFrame:
    """Posterior that a task's answer is TRUE, from votes weighed by ratings: each adds or takes its log odds."""
    vote = F.when(F.col("answer"), logit(F.col("rating"))).otherwise(-logit(F.col("rating")))
    s = responses.groupBy("task_id").agg(F.sum(F.round(vote, 9)).alias("s"), F.count(F.lit(1)).alias("n"))
    return s.select("task_id", "n", (1 / (1 + F.exp(-(F.col("s") + logit(F.lit(prior)))))).alias("confidence"))


def majority_vote(responses: DataFrame) -> DataFrame:
    """The baseline: all votes alike; null at a draw."""
    a = F.avg(F.col("answer").cast("double"))
    return responses.groupBy("task_id").agg(F.when(a > 0.5, True).when(a < 0.5, False).alias("majority"))


def single_response(responses: DataFrame) -> DataFrame:
    """One answer per task, that of the best reviewer; its quality is that rating."""
    w = Window.partitionBy("task_id").orderBy(F.desc("rating"), "reviewer_id")
    return responses.withColumn("_r", F.row_number().over(w)).where("_r = 1").select("task_id", "reviewer_id", "answer", F.col("rating").alias("quality"))


def answer_distribution(votes: DataFrame) -> DataFrame:
    """votes(task_id, choice, rating) to the probability of each distinct choice: a reviewer who errs picks any other."""
    k = votes.groupBy("task_id").agg(F.countDistinct("choice").alias("k"))
    v = votes.join(k, "task_id")
    r = F.least(F.greatest(F.col("rating"), F.lit(EPS)), F.lit(1 - EPS))
    gain = F.ln(r) - F.ln((1 - r) / F.greatest(F.col("k") - 1, F.lit(1)))
    s = v.groupBy("task_id", "choice").agg(F.sum(F.round(gain, 9)).alias("s"))
    w = Window.partitionBy("task_id")
    e = F.exp(F.col("s") - F.max("s").over(w))
    return s.withColumn("e", e).select("task_id", "choice", (F.col("e") / F.sum("e").over(w)).alias("p"))


def update_ratings(ratings: DataFrame, reviews: DataFrame, a0: float = 2.0) -> DataFrame:
    """ratings(reviewer_id, domain, rating); reviews(judge_rating, reviewer_id, domain, correct): only judges rated higher
    count, by their rating; the old rating weighs ``a0``."""
    j = reviews.join(ratings, ["reviewer_id", "domain"]).where(F.col("judge_rating") > F.col("rating"))
    g = j.groupBy("reviewer_id", "domain").agg(F.sum("judge_rating").alias("w"), F.sum(F.col("judge_rating") * F.col("correct").cast("double")).alias("c"))
    new = (a0 * F.col("rating") + F.coalesce("c", F.lit(0.0))) / (a0 + F.coalesce("w", F.lit(0.0)))
    return ratings.join(g, ["reviewer_id", "domain"], "left").select("reviewer_id", "domain", new.alias("rating"))


def class_of(rating: Column) -> Column:
    return F.coalesce(*[F.when(rating >= f, F.lit(i)) for i, f in enumerate(CLASS_FLOORS, 1)])


def price_of(class_no: Column) -> Column:
    return F.element_at(F.array(*[F.lit(p) for p in CLASS_PRICES]), class_no)


def class_statistics(ratings: DataFrame) -> DataFrame:
    c = ratings.withColumn("class_no", class_of(F.col("rating")))
    return c.groupBy("domain", "class_no").agg(F.count(F.lit(1)).alias("n"), F.min("rating").alias("min_rating")).withColumn("price", price_of(F.col("class_no")))


def majority_right(rating: Column, k: int) -> Column:
    """Probability that k reviewers of one rating decide rightly; a draw is right half the time."""
    out = F.lit(0.0)
    comb = 1
    for j in range(k + 1):
        weight = 1.0 if 2 * j > k else 0.5 if 2 * j == k else 0.0
        out = out + weight * comb * F.pow(rating, F.lit(j)) * F.pow(1 - rating, F.lit(k - j))
        comb = comb * (k - j) // (j + 1)
    return out


def forecast(classes: DataFrame, most: int = 7) -> DataFrame:
    """(domain, class_no, k, cost, quality): what asking k reviewers of a class costs and how sure the answer would be."""
    each = [F.struct(F.lit(k).alias("k"), (F.col("price") * k).alias("cost"), majority_right(F.col("min_rating"), k).alias("quality")) for k in range(1, most + 1)]
    return classes.select("domain", "class_no", "n", F.inline(F.array(*each))).where("k <= n").drop("n")


def cheapest_panel(plans: DataFrame, min_quality: float) -> DataFrame:
    """Per domain the cheapest plan that reaches the quality."""
    w = Window.partitionBy("domain").orderBy("cost", F.desc("quality"), "class_no", "k")
    return plans.where(F.col("quality") >= min_quality).withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")


def forecast_mixed(classes: DataFrame, most: int = 3) -> DataFrame:
    """(domain, c1, k1, c2, k2, cost, quality): panels of k1 reviewers of one class and k2 of another, votes weighed by the log
    odds of the classes' floors; the chance that the weighed vote is right, by all counts of right answers."""
    side = lambda n: classes.select("domain", F.col("class_no").alias(f"c{n}"), F.col("n").alias(f"n{n}"), F.col("min_rating").alias(f"r{n}"), F.col("price").alias(f"p{n}"))
    j = side(1).join(side(2), "domain").where("c1 < c2")  # a few classes a domain
    r1, r2 = F.col("r1"), F.col("r2")
    w1, w2 = logit(r1), logit(r2)

    def chance(r: Column, k: int, i: int) -> Column:
        return F.lit(float(math.comb(k, i))) * F.pow(r, F.lit(i)) * F.pow(1 - r, F.lit(k - i))

    each = []
    for k1 in range(1, most + 1):
        for k2 in range(1, most + 1):
            quality = F.lit(0.0)
            for i in range(k1 + 1):
                for m in range(k2 + 1):
                    vote = F.round(w1 * (2 * i - k1) + w2 * (2 * m - k2), 9)
                    quality = quality + chance(r1, k1, i) * chance(r2, k2, m) * F.when(vote > 0, 1.0).when(vote == 0, 0.5).otherwise(0.0)
            each.append(F.struct(F.lit(k1).alias("k1"), F.lit(k2).alias("k2"), (F.col("p1") * k1 + F.col("p2") * k2).alias("cost"), quality.alias("quality")))
    return j.select("domain", "c1", "c2", "n1", "n2", F.inline(F.array(*each))).where("k1 <= n1 and k2 <= n2").select("domain", "c1", "k1", "c2", "k2", "cost", "quality")


def allocate(tasks: DataFrame, plans: DataFrame, budget: float) -> DataFrame:
    """tasks(task_id, domain) with the cost of their domain's plan and whether the domain's budget still pays for it, in the
    order of the tasks; a domain without a plan gets nothing."""
    w = Window.partitionBy("domain").orderBy("task_id").rowsBetween(Window.unboundedPreceding, 0)
    j = tasks.join(plans.select("domain", "cost"), "domain", "left")
    return j.withColumn("spent", F.sum("cost").over(w)).select("task_id", "domain", "cost", F.coalesce(F.col("spent") <= budget, F.lit(False)).alias("funded"))


def assign_limited(tasks: DataFrame, reviewers: DataFrame, redundancy: int, capacity: int) -> DataFrame:
    """(task_id, domain, reviewer_id): so many different reviewers of the task's domain each, of those available, in turn, none
    above ``capacity`` tasks; what exceeds the domain's capacity is left out (null reviewer), to be asked later."""
    inside = Window.partitionBy("domain")
    t = tasks.withColumn("_t", F.row_number().over(inside.orderBy("task_id")) - 1)
    r = reviewers.where("available").select("domain", "reviewer_id").distinct()
    r = r.withColumn("_i", F.row_number().over(inside.orderBy("reviewer_id")) - 1).withColumn("_n", F.count(F.lit(1)).over(inside))
    size = r.select("domain", "_n").distinct()
    slots = t.join(size, "domain", "left").select("task_id", "domain", "_n", F.explode(F.sequence(F.lit(0), F.lit(redundancy - 1))).alias("_k"), "_t")
    turn = F.col("_t") * F.least(F.lit(redundancy), F.col("_n")) + F.col("_k")
    slots = slots.where((F.col("_k") < F.col("_n")) | F.col("_n").isNull()).withColumn("_i", F.when(F.floor(turn / F.col("_n")) < capacity, turn % F.col("_n")))
    return slots.join(r.drop("_n"), ["domain", "_i"], "left").select("task_id", "domain", "reviewer_id")


def review_ledger(reviews: DataFrame) -> DataFrame:
    """Double entries of reviews (task_id, judge_id, judge_rating, curator): the system pays a reviewer who reviews at the rate of
    answers, and credits a curator's review to the budget."""
    p = price_of(class_of(F.col("judge_rating"))).cast("decimal(18,4)")
    to = F.when(F.col("curator"), F.lit("budget")).otherwise(F.concat(F.lit("reviewer-"), F.col("judge_id").cast("string")))
    return reviews.select("task_id", F.inline(F.array(F.struct(F.lit("system").alias("account"), (-p).alias("amount")), F.struct(to.alias("account"), p.alias("amount")))))


def source_domains(overlaps: DataFrame, sources: DataFrame, least: float) -> DataFrame:
    """(source, domain): sources that overlap by ``least`` or more, directly or by way of others, are one domain, named by its first."""
    c = components(overlaps.where(F.col("score") >= least).select(F.col("left").alias("a"), F.col("right").alias("b")))
    return sources.join(c.withColumnRenamed("node", "source"), "source", "left").select("source", F.coalesce("label", "source").alias("domain"))


def assign_round_robin(tasks: DataFrame, reviewers: int, redundancy: int) -> DataFrame:
    """tasks(task_id, r) with r = 0, 1, ...: so many different reviewers each, loads equal within one."""
    return tasks.select("task_id", F.explode(F.sequence(F.lit(0), F.lit(redundancy - 1))).alias("i"), "r").select("task_id", ((F.col("r") * redundancy + F.col("i")) % reviewers).alias("reviewer_id"))


def ledger(responses: DataFrame) -> DataFrame:
    """Double entries of payments: each response is paid from the budget to its reviewer by class."""
    p = price_of(class_of(F.col("rating"))).cast("decimal(18,4)")
    each = F.array(F.struct(F.lit("budget").alias("account"), (-p).alias("amount")), F.struct(F.concat(F.lit("reviewer-"), F.col("reviewer_id").cast("string")).alias("account"), p.alias("amount")))
    return responses.select("task_id", F.inline(each))


def dynamic_prices(load: DataFrame, gain: float = 0.5, target: float = 0.7) -> DataFrame:
    """load(domain, class_no, price, used): prices follow use, within half and double, and never fall with the class."""
    p = F.col("price") * (1 + gain * (F.col("used") - target))
    p = F.least(F.greatest(p, F.col("price") * 0.5), F.col("price") * 2.0)
    w = Window.partitionBy("domain").orderBy(F.desc("class_no"))
    return load.withColumn("_p", p).select("domain", "class_no", F.max("_p").over(w).alias("new_price"))


# ---------------------------------------------------------------- queries on the simulated panel

_RESP, _REV, _ASG, _TASKS = (fx.duck(x) for x in (fx.RESPONSES, fx.REVIEWERS, fx.ASSIGNMENTS, fx.TASKS))
_LOGIT = "ln(least(greatest({0}, 0.001), 0.999) / (1 - least(greatest({0}, 0.001), 0.999)))"
_CLASS = "CASE WHEN rating >= 0.9 THEN 1 WHEN rating >= 0.75 THEN 2 WHEN rating >= 0.6 THEN 3 ELSE 4 END"
_PRICE = "CASE {0} WHEN 1 THEN 8 WHEN 2 THEN 4 WHEN 3 THEN 2 ELSE 1 END"


def responses(spark: SparkSession, d: str) -> DataFrame:
    return fx.run(spark, d, fx.RESPONSES)


@query(f"SELECT task_id, CASE WHEN domain = 'en' THEN 'ann' WHEN r % 2 = 0 THEN 'bob' WHEN domain = 'de' THEN 'eva' END AS reviewer FROM ({_TASKS})")
def route_manual_rules(spark: SparkSession, d: str) -> DataFrame:
    return route_manual(fx.run(spark, d, fx.TASKS), [(F.col("domain") == "en", "ann"), (F.col("r") % 2 == 0, "bob"), (F.col("domain") == "de", "eva")]).select("task_id", "reviewer")


@query(f"SELECT task_id, reviewer_id, answer, rating AS quality FROM ({_RESP}) QUALIFY row_number() OVER (PARTITION BY task_id ORDER BY rating DESC, reviewer_id) = 1")
def response_quality_single(spark: SparkSession, d: str) -> DataFrame:
    return single_response(responses(spark, d))


@query(f"SELECT task_id, count(*) AS n, round(1 / (1 + exp(-sum(round(CASE WHEN answer THEN 1 ELSE -1 END * {_LOGIT.format('rating')}, 9)))), 6) AS confidence FROM ({_RESP}) GROUP BY task_id")
def vote_confidence(spark: SparkSession, d: str) -> DataFrame:
    return confidence(responses(spark, d)).withColumn("confidence", F.round("confidence", 6))


@query(f"SELECT task_id, CASE WHEN avg(CAST(answer AS INTEGER)) > 0.5 THEN true WHEN avg(CAST(answer AS INTEGER)) < 0.5 THEN false END AS majority FROM ({_RESP}) GROUP BY task_id")
def baseline_majority_vote(spark: SparkSession, d: str) -> DataFrame:
    return majority_vote(responses(spark, d))


_ALT = "SELECT task_id, rating, CASE WHEN answer THEN 'keep' WHEN reviewer_id % 2 = 0 THEN 'drop' ELSE 'edit' END AS choice FROM ({0}) z"


@query(f"""WITH v AS ({_ALT.format(_RESP)}), k AS (SELECT task_id, count(DISTINCT choice) AS k FROM v GROUP BY 1), s AS (SELECT task_id, choice, sum(round(ln(rating) - ln((1 - rating) / greatest(k - 1, 1)), 9)) AS s FROM v JOIN k USING (task_id) GROUP BY 1, 2), e AS (SELECT *, exp(s - max(s) OVER (PARTITION BY task_id)) AS e FROM s)
SELECT task_id, choice, round(e / sum(e) OVER (PARTITION BY task_id), 6) AS p FROM e""")
def answer_distribution_alternates(spark: SparkSession, d: str) -> DataFrame:
    return answer_distribution(fx.run(spark, d, _ALT.format(fx.RESPONSES))).withColumn("p", F.round("p", 6))


_REVIEWS = "SELECT a.reviewer_id, a.domain, b.rating AS judge_rating, a.answer = a.truth AS correct FROM ({0}) a JOIN ({0}) b ON a.task_id = b.task_id AND a.reviewer_id <> b.reviewer_id"


@query(f"""WITH x AS ({_REVIEWS.format(_RESP)}), r AS (SELECT reviewer_id, domain, rating FROM ({_REV})), g AS (SELECT reviewer_id, domain, sum(judge_rating) AS w, sum(judge_rating * CAST(correct AS INTEGER)) AS c FROM x JOIN r USING (reviewer_id, domain) WHERE judge_rating > rating GROUP BY ALL)
SELECT reviewer_id, domain, round((2 * rating + coalesce(c, 0)) / (2 + coalesce(w, 0)), 6) AS rating FROM r LEFT JOIN g USING (reviewer_id, domain)""")
def expertise_update(spark: SparkSession, d: str) -> DataFrame:
    r = fx.run(spark, d, fx.REVIEWERS).select("reviewer_id", "domain", "rating")
    return update_ratings(r, fx.run(spark, d, _REVIEWS.format(fx.RESPONSES))).withColumn("rating", F.round("rating", 6))


@query(f"SELECT reviewer_id, domain, CASE WHEN n > 0 THEN 0.7 ELSE 0.5 END AS rating FROM (SELECT r.reviewer_id, r.domain, count(t.source) AS n FROM ({_REV}) r LEFT JOIN (SELECT DISTINCT source, lang FROM documents) t ON t.lang = r.domain AND t.source = 'src' || CAST(r.reviewer_id AS VARCHAR) GROUP BY 1, 2)")
def expertise_initial(spark: SparkSession, d: str) -> DataFrame:
    """Who entered a source of the domain starts with a better rating."""
    t = fx.run(spark, d, "SELECT DISTINCT source, lang AS domain FROM {documents}").withColumn("reviewer_id", F.expr("try_cast(substr(source, 4) as bigint)"))
    r = fx.run(spark, d, fx.REVIEWERS).select("reviewer_id", "domain")
    return r.join(t, ["reviewer_id", "domain"], "left").groupBy("reviewer_id", "domain").agg(F.when(F.count("source") > 0, 0.7).otherwise(0.5).cast("decimal(2,1)").alias("rating"))


@query(f"SELECT reviewer_id, domain, {_CLASS} AS class_no FROM ({_REV})")
def reviewer_classes(spark: SparkSession, d: str) -> DataFrame:
    return fx.run(spark, d, fx.REVIEWERS).select("reviewer_id", "domain", class_of(F.col("rating")).alias("class_no"))


_STATS = f"SELECT domain, class_no, count(*) AS n, min(rating) AS min_rating, {_PRICE.format('class_no')} AS price FROM (SELECT *, {_CLASS} AS class_no FROM ({_REV})) GROUP BY domain, class_no"


@query(_STATS)
def class_statistics_panel(spark: SparkSession, d: str) -> DataFrame:
    return class_statistics(fx.run(spark, d, fx.REVIEWERS))


_BINOM = "list_sum(list_transform(range(0, k + 1), lambda j: (CASE WHEN 2 * j > k THEN 1.0 WHEN 2 * j = k THEN 0.5 ELSE 0 END) * factorial(CAST(k AS INTEGER)) / (factorial(CAST(j AS INTEGER)) * factorial(CAST(k - j AS INTEGER))) * pow(min_rating, j) * pow(1 - min_rating, k - j)))"
_PLANS = f"st AS ({_STATS}), pl AS (SELECT domain, class_no, CAST(k AS INTEGER) AS k, CAST(price * k AS INTEGER) AS cost, {_BINOM} AS quality FROM st, range(1, 8) t(k) WHERE k <= n)"


@query(f"WITH {_PLANS} SELECT domain, class_no, k, cost, round(quality, 6) AS quality FROM pl")
def cost_quality_curve(spark: SparkSession, d: str) -> DataFrame:
    return forecast(class_statistics(fx.run(spark, d, fx.REVIEWERS))).withColumn("quality", F.round("quality", 6))


@query(f"WITH {_PLANS}, q AS (SELECT * REPLACE (round(quality, 9) AS quality) FROM pl) SELECT domain, class_no, k, cost, round(quality, 6) AS quality FROM q WHERE quality >= 0.85 QUALIFY row_number() OVER (PARTITION BY domain ORDER BY cost, quality DESC, class_no, k) = 1")
def cheapest_panel_plan(spark: SparkSession, d: str) -> DataFrame:
    p = forecast(class_statistics(fx.run(spark, d, fx.REVIEWERS))).withColumn("quality", F.round("quality", 9))
    return cheapest_panel(p, 0.85).withColumn("quality", F.round("quality", 6))


@query(f"SELECT task_id, (r * 2 + i) % 33 AS reviewer_id FROM ({_TASKS}), range(0, 2) t(i)")
def assign_tasks_round_robin(spark: SparkSession, d: str) -> DataFrame:
    return assign_round_robin(fx.run(spark, d, fx.TASKS), 33, 2).select("task_id", F.col("reviewer_id").cast("long").alias("reviewer_id"))


@query(f"WITH p AS (SELECT reviewer_id, {_PRICE.format(_CLASS)} AS p FROM ({_RESP})) SELECT 'budget' AS account, CAST(-sum(p) AS DOUBLE) AS balance FROM p UNION ALL SELECT 'reviewer-' || CAST(reviewer_id AS VARCHAR), CAST(sum(p) AS DOUBLE) FROM p GROUP BY reviewer_id")
def ledger_balances(spark: SparkSession, d: str) -> DataFrame:
    return ledger(responses(spark, d)).groupBy("account").agg(F.sum("amount").cast("double").alias("balance"))


@query(f"""WITH a AS (SELECT domain, {_CLASS} AS class_no, count(*) AS n FROM ({_ASG}) GROUP BY ALL), l AS (SELECT s.domain, s.class_no, s.price, least(1.0::DOUBLE, coalesce(a.n, 0) / (s.n * 4)) AS used FROM ({_STATS}) s LEFT JOIN a ON a.domain = s.domain AND a.class_no = s.class_no)
SELECT domain, class_no, round(max(least(greatest(price * (1 + 0.5 * (used - 0.7)), price * 0.5), price * 2.0)) OVER (PARTITION BY domain ORDER BY class_no DESC), 6)::DOUBLE AS new_price FROM l""")
def dynamic_prices_panel(spark: SparkSession, d: str) -> DataFrame:
    a = fx.run(spark, d, fx.ASSIGNMENTS).groupBy("domain", class_of(F.col("rating")).alias("class_no")).agg(F.count(F.lit(1)).alias("a"))
    s = class_statistics(fx.run(spark, d, fx.REVIEWERS)).join(a, ["domain", "class_no"], "left")
    load = s.select("domain", "class_no", "price", F.least(F.lit(1.0), F.coalesce("a", F.lit(0)) / (F.col("n") * 4)).alias("used"))
    return dynamic_prices(load).withColumn("new_price", F.round("new_price", 6))


@query(f"""WITH a AS (SELECT * FROM ({_ASG})) SELECT (SELECT count(DISTINCT task_id) FROM a) AS tasks, (SELECT count(*) FROM a) AS assignments, (SELECT count(*) FROM a WHERE logs_in) AS answered, (SELECT count(DISTINCT task_id) FROM a WHERE logs_in) AS tasks_answered,
(SELECT count(DISTINCT reviewer_id) FROM ({_REV})) AS invited, (SELECT count(DISTINCT reviewer_id) FROM ({_REV}) WHERE logs_in) AS active""")
def participation_metrics(spark: SparkSession, d: str) -> DataFrame:
    a, r = fx.run(spark, d, fx.ASSIGNMENTS), fx.run(spark, d, fx.REVIEWERS)
    x = a.agg(F.countDistinct("task_id").alias("tasks"), F.count(F.lit(1)).alias("assignments"), F.count_if("logs_in").alias("answered"), F.countDistinct(F.when(F.col("logs_in"), F.col("task_id"))).alias("tasks_answered"))
    return x.crossJoin(r.agg(F.countDistinct("reviewer_id").alias("invited"), F.countDistinct(F.when(F.col("logs_in"), F.col("reviewer_id"))).alias("active")))  # two single rows


_USE = f"SELECT reviewer_id, 1 + {fx.choice("concat('use', CAST(reviewer_id AS STRING))", 3)} AS score FROM (SELECT DISTINCT reviewer_id FROM ({{0}}) z WHERE logs_in) y"


@query(f"SELECT count(*) AS answers, round(avg(score), 4) AS mean FROM ({_USE.format(_REV)})")
def usability_mean(spark: SparkSession, d: str) -> DataFrame:
    return fx.run(spark, d, _USE.format(fx.REVIEWERS)).agg(F.count(F.lit(1)).alias("answers"), F.round(F.avg("score"), 4).alias("mean"))


_VOCABULARY = r"""v AS MATERIALIZED (SELECT DISTINCT source AS id, w AS value FROM documents, LATERAL (SELECT unnest(regexp_extract_all(lower(text), '[\p{L}\p{N}]+')) AS w)), n AS (SELECT id, count(*) AS n FROM v GROUP BY id),
so AS MATERIALIZED (SELECT a.id AS "left", b.id AS "right", round(count(*) / (any_value(x.n) + any_value(y.n) - count(*)), 6) AS score FROM v a JOIN v b ON a.value = b.value AND a.id < b.id JOIN n x ON x.id = a.id JOIN n y ON y.id = b.id GROUP BY 1, 2)"""
#: Overlap from which sources are of one domain.
ALIKE = 0.2


def _overlaps(spark: SparkSession, d: str) -> DataFrame:
    def make() -> DataFrame:
        t = spark.read.parquet(f"{d}/documents.parquet")
        v = t.select(F.col("source").alias("id"), F.explode(F.regexp_extract_all(F.lower("text"), F.lit(r"[\p{L}\p{N}]+"), 0)).alias("value")).distinct()
        return value_jaccard(v, v).where("left < right").withColumn("score", F.round("score", 6))

    return once(spark, d, "source-overlaps", make)


@query(f'WITH {_VOCABULARY} SELECT "left", "right", score FROM so')
def source_domain_overlap(spark: SparkSession, d: str) -> DataFrame:
    """How much the vocabularies of sources overlap: the ground for grouping sources into domains of expertise."""
    return _overlaps(spark, d)


@query(f"""WITH RECURSIVE {_VOCABULARY}, ln AS (SELECT "left" AS a, "right" AS b FROM so WHERE score >= {ALIKE} UNION SELECT "right", "left" FROM so WHERE score >= {ALIKE}), up(x, y) AS (SELECT a, b FROM ln UNION SELECT up.x, ln.b FROM up JOIN ln ON up.y = ln.a)
SELECT source, coalesce(least(min(y), source), source) AS domain FROM (SELECT DISTINCT source FROM documents) LEFT JOIN up ON x = source GROUP BY source""")
def source_domain_groups(spark: SparkSession, d: str) -> DataFrame:
    """Sources grouped into domains."""
    return source_domains(_overlaps(spark, d), spark.read.parquet(f"{d}/documents.parquet").select("source").distinct(), ALIKE)


_ODDS = "ln(least(greatest({0}, 0.001), 0.999) / (1 - least(greatest({0}, 0.001), 0.999)))"
_MIX = f"""mx AS (SELECT a.domain, a.class_no AS c1, CAST(k1 AS INTEGER) AS k1, b.class_no AS c2, CAST(k2 AS INTEGER) AS k2, CAST(a.price * k1 + b.price * k2 AS INTEGER) AS cost, a.min_rating AS r1, b.min_rating AS r2 FROM st a JOIN st b ON a.domain = b.domain AND a.class_no < b.class_no, range(1, 4) x(k1), range(1, 4) y(k2) WHERE k1 <= a.n AND k2 <= b.n),
mq AS (SELECT domain, c1, k1, c2, k2, cost, sum(factorial(k1) / (factorial(CAST(i AS INTEGER)) * factorial(CAST(k1 - i AS INTEGER))) * pow(r1, i) * pow(1 - r1, k1 - i) * factorial(k2) / (factorial(CAST(m AS INTEGER)) * factorial(CAST(k2 - m AS INTEGER))) * pow(r2, m) * pow(1 - r2, k2 - m)
 * CASE sign(round({_ODDS.format('r1')} * (2 * i - k1) + {_ODDS.format('r2')} * (2 * m - k2), 9)) WHEN 1 THEN 1.0 WHEN 0 THEN 0.5 ELSE 0 END) AS quality FROM mx, range(0, 4) p(i), range(0, 4) q(m) WHERE i <= k1 AND m <= k2 GROUP BY ALL)"""


@query(f"WITH {_PLANS}, {_MIX} SELECT domain, c1, k1, c2, k2, cost, round(quality, 6) AS quality FROM mq")
def cost_quality_mixed(spark: SparkSession, d: str) -> DataFrame:
    """Panels of two classes."""
    return forecast_mixed(class_statistics(fx.run(spark, d, fx.REVIEWERS))).withColumn("quality", F.round("quality", 6))


_EVERY = f"{_PLANS}, {_MIX}, ev AS (SELECT domain, cost, round(quality, 9) AS quality FROM pl UNION ALL SELECT domain, cost, round(quality, 9) FROM mq), bp AS (SELECT * FROM ev WHERE quality >= 0.8 QUALIFY row_number() OVER (PARTITION BY domain ORDER BY cost, quality DESC) = 1)"


def _best_plans(spark: SparkSession, d: str) -> DataFrame:
    c = class_statistics(fx.run(spark, d, fx.REVIEWERS))
    every = forecast(c).select("domain", "cost", "quality").unionByName(forecast_mixed(c).select("domain", "cost", "quality")).withColumn("quality", F.round("quality", 9))
    w = Window.partitionBy("domain").orderBy("cost", F.desc("quality"))
    return every.where("quality >= 0.8").withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")


@query(f"WITH {_EVERY}, t AS (SELECT task_id, tk.domain, cost, sum(cost) OVER (PARTITION BY tk.domain ORDER BY task_id) AS spent FROM ({_TASKS}) tk LEFT JOIN bp ON bp.domain = tk.domain) SELECT task_id, domain, cost, coalesce(spent <= 200, false) AS funded FROM t")
def allocation_under_budget(spark: SparkSession, d: str) -> DataFrame:
    """The cheapest panel, of one class or two, that reaches the quality, for as many tasks of a domain as its budget pays."""
    return allocate(fx.run(spark, d, fx.TASKS).select("task_id", "domain"), _best_plans(spark, d), 200)


@query(f"""WITH t AS (SELECT task_id, domain, row_number() OVER (PARTITION BY domain ORDER BY task_id) - 1 AS t FROM ({_TASKS})), r AS (SELECT domain, reviewer_id, row_number() OVER (PARTITION BY domain ORDER BY reviewer_id) - 1 AS i, count(*) OVER (PARTITION BY domain) AS n FROM (SELECT DISTINCT domain, reviewer_id FROM ({_REV}) WHERE logs_in)),
s AS (SELECT task_id, t.domain, n, t * least(2, n) + k AS turn FROM t LEFT JOIN (SELECT DISTINCT domain, n FROM r) z ON z.domain = t.domain, range(0, 2) q(k) WHERE k < n OR n IS NULL)
SELECT task_id, s.domain, reviewer_id FROM s LEFT JOIN r ON r.domain = s.domain AND r.i = CASE WHEN turn // s.n < 6 THEN turn % s.n END""")
def assign_tasks_limited(spark: SparkSession, d: str) -> DataFrame:
    """Two reviewers of the domain who log in for each task, none more than six tasks of a domain."""
    r = fx.run(spark, d, fx.REVIEWERS).select("domain", "reviewer_id", F.col("logs_in").alias("available"))
    return assign_limited(fx.run(spark, d, fx.TASKS).select("task_id", "domain"), r, 2, 6)


#: Who reviews an answer: others who answered the task, and the curator one answer in four.
_JUDGED = f"SELECT a.task_id, a.reviewer_id, a.domain, b.reviewer_id AS judge_id, b.rating AS judge_rating, false AS curator, a.answer = a.truth AS correct FROM ({{0}}) a JOIN ({{0}}) b ON a.task_id = b.task_id AND a.reviewer_id <> b.reviewer_id UNION ALL SELECT task_id, reviewer_id, domain, CAST(-1 AS BIGINT), CAST(0.99 AS DOUBLE), true, answer = truth FROM ({{0}}) c WHERE {fx.choice("concat('cur', CAST(task_id AS STRING), CAST(reviewer_id AS STRING))", 4)} = 0"


@query(f"""WITH x AS ({_JUDGED.format(_RESP)}), r AS (SELECT reviewer_id, domain, rating FROM ({_REV})), g AS (SELECT reviewer_id, domain, sum(judge_rating) AS w, sum(judge_rating * CAST(correct AS INTEGER)) AS c FROM x JOIN r USING (reviewer_id, domain) WHERE judge_rating > rating GROUP BY ALL)
SELECT reviewer_id, domain, round((2 * rating + coalesce(c, 0)) / (2 + coalesce(w, 0)), 6) AS rating FROM r LEFT JOIN g USING (reviewer_id, domain)""")
def expertise_update_curated(spark: SparkSession, d: str) -> DataFrame:
    """Ratings after reviews by better-rated peers and by the curator."""
    r = fx.run(spark, d, fx.REVIEWERS).select("reviewer_id", "domain", "rating")
    return update_ratings(r, fx.run(spark, d, _JUDGED.format(fx.RESPONSES))).withColumn("rating", F.round("rating", 6))


@query(f"""WITH x AS ({_JUDGED.format(_RESP)}), e AS (SELECT 'budget' AS account, -{_PRICE.format(_CLASS)} AS p FROM ({_RESP}) UNION ALL SELECT 'reviewer-' || CAST(reviewer_id AS VARCHAR), {_PRICE.format(_CLASS)} FROM ({_RESP})
UNION ALL SELECT 'system', -{_PRICE.format(_CLASS.replace('rating', 'judge_rating'))} FROM x UNION ALL SELECT CASE WHEN curator THEN 'budget' ELSE 'reviewer-' || CAST(judge_id AS VARCHAR) END, {_PRICE.format(_CLASS.replace('rating', 'judge_rating'))} FROM x) SELECT account, CAST(sum(p) AS DOUBLE) AS balance FROM e GROUP BY account""")
def ledger_with_reviews(spark: SparkSession, d: str) -> DataFrame:
    """Balances of all accounts after answers and reviews: they add up to nothing."""
    every = ledger(responses(spark, d)).unionByName(review_ledger(fx.run(spark, d, _JUDGED.format(fx.RESPONSES))))
    return every.groupBy("account").agg(F.sum("amount").cast("double").alias("balance"))

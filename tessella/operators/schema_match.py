"""Combining matcher scores, deciding on mappings, and matching at three levels of what is known of the schema."""

from __future__ import annotations

import hashlib
from functools import reduce

from pyspark.ml.fpm import FPGrowth
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tessella.operators import matchers as mt
from tessella.operators.components import components
from tessella.plans import fixtures as fx
from tessella.registry import query
from tessella.sources.state import once, saved

#: Weights of the four scorers, from how often each alone is right.
WEIGHTS = {"name": 0.80, "overlap": 0.65, "ttest": 0.65, "tfidf": 0.55}
ACCEPT, REVIEW = 0.5, 0.3


def combine(scores: DataFrame, weights: dict[str, float], abstain: tuple[str, ...] = ("ttest",)) -> DataFrame:
    """Long scores (matcher, left, right, score) to (left, right, score): the weighted mean.

    Scorers named in ``abstain`` count only where they give a score; of the others a missing score is 0.
    """
    w = F.coalesce(*[F.when(F.col("matcher") == m, F.lit(v)) for m, v in weights.items()])
    fixed = sum(v for m, v in weights.items() if m not in abstain)
    s = scores.where(F.col("matcher").isin(*weights)).withColumn("w", w).where("score is not null")
    free = F.col("matcher").isin(*abstain)
    return s.groupBy("left", "right").agg((F.sum(F.col("w") * F.col("score")) / (F.lit(fixed) + F.sum(F.when(free, F.col("w")).otherwise(F.lit(0.0))))).alias("score"))


def best_of(scores: DataFrame) -> DataFrame:
    """(left, right, score, second): each left's best; ties to the smaller name; second is the next best score or 0."""
    w = Window.partitionBy("left").orderBy(F.desc("score"), "right")
    return scores.withColumn("second", F.coalesce(F.lead("score").over(w), F.lit(0.0))).withColumn("_r", F.row_number().over(w)).where("_r = 1").drop("_r")


def decide(scores: DataFrame, accept: float = ACCEPT, review: float = REVIEW, margin: float = 0.0) -> DataFrame:
    """best_of with status: adopt, review (queued for a reviewer) or reject."""
    s, gap = F.col("score"), F.col("score") - F.col("second")
    return best_of(scores).withColumn("status", F.when((s >= accept) & (gap >= margin), "adopt").when(s >= review, "review").otherwise("reject"))


def one_to_one(scores: DataFrame) -> DataFrame:
    """Greedy one-to-one mappings: mutually best pairs of a (site, target) leave, until none is left. ``scores`` has site.

    Each round settles at least the best pair left of each site, so there are no more rounds than attributes of a site.
    """
    # repeated rows would tie with themselves
    left, out = scores.dropDuplicates(["site", "left", "right", "score"]), None
    while True:
        a = F.row_number().over(Window.partitionBy("left").orderBy(F.desc("score"), "right"))
        b = F.row_number().over(Window.partitionBy("site", "right").orderBy(F.desc("score"), "left"))
        won = saved(left.withColumn("_a", a).withColumn("_b", b).where("_a = 1 and _b = 1").drop("_a", "_b"), "won")
        if won.isEmpty():
            break
        out = won if out is None else out.unionByName(won)
        l, r = won.select(F.col("left").alias("_l")), won.select(F.col("site").alias("_s"), F.col("right").alias("_r"))
        left = left.join(l, F.col("left").eqNullSafe(F.col("_l")), "left_anti")
        # cut, or the plan grows with the rounds
        left = saved(left.join(r, F.col("site").eqNullSafe(F.col("_s")) & F.col("right").eqNullSafe(F.col("_r")), "left_anti"), "left")
    if not left.isEmpty():
        raise ValueError("one_to_one does not settle")
    return out if out is not None else scores.limit(0)


def fit_weights(scores: DataFrame, truth: DataFrame, method: str = "accuracy") -> DataFrame:
    """(matcher, n_scored, n_correct, weight) from labelled attributes; 'uniform' weighs all alike."""
    best = F.row_number().over(Window.partitionBy("matcher", "left").orderBy(F.desc("score"), "right"))
    top = scores.where("score is not null").withColumn("_r", best).where("_r = 1").join(truth.select(F.col("attr_id").alias("left"), "canon_id"), "left")
    g = top.groupBy("matcher").agg(F.count(F.lit(1)).alias("n_scored"), F.count_if(F.col("right") == F.col("canon_id")).alias("n_correct"))
    return g.withColumn("weight", F.lit(1.0) if method == "uniform" else F.col("n_correct") / F.col("n_scored"))


def identify_class(scores: DataFrame, attrs: DataFrame, low: float = 0.3, margin: float = 0.05) -> DataFrame:
    """Per site the class with the highest mean, over its attributes, of their best scores; review if low or close.

    ``scores``: (left, right, score) with right = class.canon; ``attrs``: (attr_id, site).
    """
    cls = F.substring_index("right", ".", 1)
    best = scores.groupBy("left", cls.alias("class_id")).agg(F.max("score").alias("s")).join(attrs.select(F.col("attr_id").alias("left"), "site"), "left")
    n = attrs.groupBy("site").agg(F.count(F.lit(1)).alias("n"))
    # whole hundred-thousandths, summed exactly and divided once: the order of summing decides no digit
    total = F.sum(F.round(F.col("s") * 100_000).cast("long"))
    mean = best.groupBy("site", "class_id").agg(total.alias("t")).join(n, "site").withColumn("score", F.floor(F.col("t") / F.col("n") + 0.5) / 100_000)
    w = Window.partitionBy("site").orderBy(F.desc("score"), "class_id")
    top = mean.withColumn("second", F.coalesce(F.lead("score").over(w), F.lit(0.0))).withColumn("_r", F.row_number().over(w)).where("_r = 1")
    gap = F.round((F.col("score") - F.col("second")) * 100_000)
    unsure = (F.col("score") < low) | (gap < round(margin * 100_000))
    return top.select("site", "class_id", "score", F.when(unsure, "review").otherwise("adopt").alias("status"))


def match_templates(scores: DataFrame, attrs: DataFrame, templates: DataFrame, boost: float = 0.5) -> DataFrame:
    """Two passes: the best template member of each attribute, then a boost by the other members matched in its site.

    s' = s + boost * (1 - s) * (sum of the others' best scores) / (members - 1). ``templates``: (template_id, member).
    """
    size = templates.groupBy("template_id").agg(F.count(F.lit(1)).alias("size"))
    first = best_of(scores.join(templates.select(F.col("member").alias("right")).distinct(), "right", "left_semi")).drop("second")
    t = first.join(templates, F.col("right") == F.col("member")).join(size, "template_id").join(attrs.select(F.col("attr_id").alias("left"), "site"), "left")
    member = t.groupBy("site", "template_id", "right").agg(F.max("score").alias("top"))
    whole = member.groupBy("site", "template_id").agg(F.sum("top").alias("all"))
    t = t.join(member, ["site", "template_id", "right"]).join(whole, ["site", "template_id"])
    f = F.when(F.col("size") > 1, (F.col("all") - F.col("top")) / (F.col("size") - 1)).otherwise(F.lit(0.0))
    return t.select("template_id", "left", "right", "score", (F.col("score") + boost * (1 - F.col("score")) * f).alias("boosted"))


def mine_templates(site_attrs: DataFrame, min_support: int = 2) -> DataFrame:
    """(a, b, support): canonical attributes that occur together in at least so many sites."""
    s = site_attrs.select("site", "canon").distinct()
    return s.withColumnRenamed("canon", "a").join(s.withColumnRenamed("canon", "b"), "site").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("support")).where(F.col("support") >= min_support)


def cascade(cheap: DataFrame, dear, gate: float) -> tuple[DataFrame, DataFrame]:
    """Pairs whose best cheap score reaches the gate, and the dear scorer's result on these only (dear takes the pairs)."""
    pairs = cheap.groupBy("left", "right").agg(F.max("score").alias("s")).where(F.col("s") >= gate).select("left", "right")
    return pairs, dear(pairs)


def bottom_up(names: DataFrame, order: list[str], accept: float, synonyms: DataFrame | None = None) -> DataFrame:
    """Level 1, site by site in ``order``: an attribute joins the canonical one with the best name score among all
    attributes seen so far, or starts its own. ``names``: (id, name, site); names that are ``synonyms`` (narrow, broad) of each
    other, or of one word, are as good as equal. Returns (id, canonical).

    Names are scored once, all sites at a time; a round then looks at its site's scores only."""
    n = saved(names, "level1-names")
    scores = mt.name_trigram(n, n)
    if synonyms is not None:
        up = mt.synonym_pairs(synonyms).select(F.col("narrow").alias("name"), F.col("broad").alias("word"))
        word = n.join(up, "name").select("id", "word").unionAll(n.select("id", F.col("name").alias("word"))).distinct()
        same = word.select(F.col("id").alias("left"), "word").join(word.select(F.col("id").alias("right"), "word"), "word").select("left", "right", F.lit(1.0).alias("score"))
        scores = scores.unionByName(same)
    site = n.select("id", "site")
    j = scores.join(site.select(F.col("id").alias("left"), F.col("site").alias("to")), "left").join(site.select(F.col("id").alias("right"), F.col("site").alias("frm")), "right")
    scores = saved(j.where(F.col("to") != F.col("frm")).select("left", "right", "score", "to"), "level1-scores")
    known = None
    for one in order:
        new = n.where(F.col("site") == one)
        if known is None:
            got = new.select("id", "name", F.col("id").alias("canonical"))
        else:
            s = scores.where(F.col("to") == one).join(known.select(F.col("id").alias("right"), "canonical"), "right")
            g = s.groupBy("left", "canonical").agg(F.max("score").alias("score")).where(F.col("score") >= accept)
            top = g.withColumn("_r", F.row_number().over(Window.partitionBy("left").orderBy(F.desc(F.round("score", 9)), "canonical"))).where("_r = 1")
            got = new.join(top.select(F.col("left").alias("id"), "canonical"), "id", "left").select("id", "name", F.coalesce("canonical", "id").alias("canonical"))
        known = saved(got if known is None else known.unionByName(got), "level1")
    return known.select("id", "canonical")


def order_free(scores: DataFrame, accept: float) -> DataFrame:
    """Groups of attributes linked by accepted scores, whatever the order of arrival: (node, label)."""
    return components(scores.where(F.col("score") >= accept).select(F.col("left").alias("a"), F.col("right").alias("b")))


def rand_agreement(x: DataFrame, y: DataFrame) -> DataFrame:
    """Of two groupings (id, g): pairs together in both, in the first, in the second; from counts, never from pairs."""
    pairs = lambda t: F.coalesce(F.sum(t * (t - 1) / 2), F.lit(0.0)).cast("long")
    j = x.withColumnRenamed("g", "g1").join(y.withColumnRenamed("g", "g2"), "id")
    each = lambda *c: j.groupBy(*c).agg(F.count(F.lit(1)).alias("n")).agg(pairs(F.col("n")).alias("p"))
    return each("g1", "g2").select(F.col("p").alias("both")).crossJoin(each("g1").select(F.col("p").alias("first"))).crossJoin(each("g2").select(F.col("p").alias("second")))  # three single rows


def apply_answers(mappings: DataFrame, answers: DataFrame) -> DataFrame:
    """Mappings after review: (left, answer, alternate): true adopts, false remaps to the alternate or rejects."""
    j = mappings.join(answers, "left", "left")
    target = F.when(F.col("answer").isNull() | F.col("answer"), F.col("right")).otherwise(F.col("alternate"))
    status = F.when(F.col("answer").isNull(), F.col("status")).when(F.col("answer") | F.col("alternate").isNotNull(), "adopt").otherwise("reject")
    return j.select("left", target.alias("right"), status.alias("status"))


def integrate(parts: list[tuple[DataFrame, dict[str, str]]]) -> DataFrame:
    """One wide table of sources with their mappings {canonical: column}: a scan, no shuffle."""
    views = [df.select(*[F.col(c).alias(k) for k, c in m.items()]) for df, m in parts]
    return reduce(lambda a, b: a.unionByName(b, allowMissingColumns=True), views)


# ---------------------------------------------------------------- the sites experiment


def score_all(n: tuple[DataFrame, DataFrame], v: tuple[DataFrame, DataFrame]) -> DataFrame:
    """(matcher, left, right, score) of the four scorers on two sides' names and values."""
    got = {"name": mt.name_trigram(*n), "overlap": mt.value_jaccard(*v), "ttest": mt.welch_match(*v), "tfidf": mt.value_tfidf(*v)}
    # the last digits depend on the order of summing: cut, so that ties stay ties
    return reduce(DataFrame.unionByName, [s.select(F.lit(m).alias("matcher"), "left", "right", F.round("score", 6).alias("score")) for m, s in got.items()])


def all_scores(spark: SparkSession, d: str) -> DataFrame:
    """The four scorers on the sites fixture."""
    return once(spark, d, "matcher-scores", lambda: score_all(mt.sides(spark, d, "names"), mt.sides(spark, d, "values")))


def training_scores(spark: SparkSession, d: str) -> DataFrame:
    """The four scorers on the labelled sites alone: half of them taken for new, with the other half known."""

    def make() -> DataFrame:
        two = lambda sql: tuple(fx.run(spark, d, sql).where(F.col("side") == x).drop("side") for x in "lr")
        return score_all(two(fx.NAMES_TRAIN), two(fx.VALUES_TRAIN))

    return once(spark, d, "training-scores", make)


def learned_weights(spark: SparkSession, d: str) -> DataFrame:
    """Weights of the scorers from the labelled sites: the share each alone gets right."""
    return fit_weights(training_scores(spark, d), fx.run(spark, d, fx.TRUTH_TRAIN)).withColumn("weight", F.round("weight", 6))


def composite(spark: SparkSession, d: str) -> DataFrame:
    return combine(all_scores(spark, d), WEIGHTS).withColumn("score", F.round("score", 5))


def truth(spark: SparkSession, d: str) -> DataFrame:
    return fx.run(spark, d, fx.TRUTH)


#: CTEs of the same in SQL; a WITH clause of them is long, so the twins share it.
SCORES = f"""{mt.NAME_SQL}, {mt.V}, {mt.TFIDF_SQL}, {mt.jaccard_sql('overlap', 'v')}, {mt.WELCH_SQL}, {mt.P_SQL},
sc AS MATERIALIZED ({' UNION ALL '.join(f"""SELECT '{m}' AS matcher, "left", "right", round(score, 6) AS score FROM {m}_scores""" for m in WEIGHTS)})"""
_W = "CASE matcher " + " ".join(f"WHEN '{m}' THEN {w}::DOUBLE" for m, w in WEIGHTS.items()) + " END"
COMPOSITE = f"""{SCORES}, co AS (SELECT "left", "right", round(sum({_W} * score) / (2.0::DOUBLE + sum(CASE WHEN matcher = 'ttest' THEN 0.65::DOUBLE ELSE 0 END)), 5) AS score FROM sc WHERE score IS NOT NULL GROUP BY ALL)"""
BEST = f"""{COMPOSITE}, be AS (SELECT *, coalesce(lead(score) OVER w, 0) AS second, row_number() OVER w AS r FROM co WINDOW w AS (PARTITION BY "left" ORDER BY score DESC, "right")),
de AS (SELECT "left", "right", score, second, CASE WHEN score >= {ACCEPT} THEN 'adopt' WHEN score >= {REVIEW} THEN 'review' ELSE 'reject' END AS status FROM be WHERE r = 1), tr AS ({fx.duck(fx.TRUTH)})"""


@query(f'WITH {COMPOSITE} SELECT "left", "right", score FROM co')
def match_composite(spark: SparkSession, d: str) -> DataFrame:
    return composite(spark, d)


@query(f"""WITH {SCORES}, tr AS ({fx.duck(fx.TRUTH)}), b AS (SELECT * FROM sc WHERE score IS NOT NULL QUALIFY row_number() OVER (PARTITION BY matcher, "left" ORDER BY score DESC, "right") = 1)
SELECT matcher, count(*) AS n_scored, count(*) FILTER (WHERE "right" = canon_id) AS n_correct, round(count(*) FILTER (WHERE "right" = canon_id) / count(*), 6) AS weight FROM b JOIN tr ON attr_id = "left" GROUP BY matcher""")
def matcher_accuracy_weights(spark: SparkSession, d: str) -> DataFrame:
    return fit_weights(all_scores(spark, d), truth(spark, d)).withColumn("weight", F.round("weight", 6))


#: The scores of the labelled sites, and the weights learned from them, as one SELECT.
_SCORES_TRAIN = SCORES.replace(fx.duck(fx.NAMES), fx.duck(fx.NAMES_TRAIN)).replace(fx.duck(fx.VALUES), fx.duck(fx.VALUES_TRAIN))
_LEARNED = f"""WITH {_SCORES_TRAIN}, tr AS ({fx.duck(fx.TRUTH_TRAIN)}), b AS (SELECT * FROM sc WHERE score IS NOT NULL QUALIFY row_number() OVER (PARTITION BY matcher, "left" ORDER BY score DESC, "right") = 1)
SELECT matcher, count(*) AS n_scored, count(*) FILTER (WHERE "right" = canon_id) AS n_correct, round(count(*) FILTER (WHERE "right" = canon_id) / count(*), 6) AS weight FROM b JOIN tr ON attr_id = "left" GROUP BY matcher"""


@query(_LEARNED)
def weights_from_training(spark: SparkSession, d: str) -> DataFrame:
    return learned_weights(spark, d)


@query(f"""WITH {SCORES}, lw AS MATERIALIZED (SELECT matcher, weight FROM ({_LEARNED})), co AS (SELECT "left", "right", round(sum(weight * score) / ((SELECT sum(weight) FROM lw WHERE matcher <> 'ttest') + sum(CASE WHEN matcher = 'ttest' THEN weight ELSE 0 END)), 5) AS score FROM sc JOIN lw USING (matcher) WHERE score IS NOT NULL GROUP BY ALL),
tr AS ({fx.duck(fx.TRUTH)}), be AS (SELECT * FROM co QUALIFY row_number() OVER (PARTITION BY "left" ORDER BY score DESC, "right") = 1)
SELECT count(*) AS attributes, count(*) FILTER (WHERE "right" = canon_id) AS correct, count(*) FILTER (WHERE score >= {ACCEPT}) AS adopted, count(*) FILTER (WHERE score >= {ACCEPT} AND "right" = canon_id) AS adopted_correct FROM tr LEFT JOIN be ON attr_id = "left" """)
def mapping_accuracy_trained(spark: SparkSession, d: str) -> DataFrame:
    """Accuracy on the unlabelled sites with weights learned on the labelled ones only."""
    w = {r["matcher"]: r["weight"] for r in learned_weights(spark, d).collect()}  # a row a scorer
    return _accuracy(spark, d, combine(all_scores(spark, d), w).withColumn("score", F.round("score", 5)))


@query(f'WITH {BEST} SELECT "left", "right", score, status FROM de')
def mapping_decisions(spark: SparkSession, d: str) -> DataFrame:
    return decide(composite(spark, d)).drop("second")


@query(f"""WITH {COMPOSITE}, tr AS ({fx.duck(fx.TRUTH)}), own AS (SELECT co.* FROM co JOIN tr ON attr_id = "left" AND split_part("right", '.', 1) = class_id)
SELECT "left", "right", score FROM own QUALIFY row_number() OVER (PARTITION BY "left" ORDER BY score DESC, "right") = 1""")
def match_level3_known(spark: SparkSession, d: str) -> DataFrame:
    """The class is known: candidates are its attributes only."""
    t = truth(spark, d).select(F.col("attr_id").alias("left"), "class_id")
    own = composite(spark, d).join(t, "left").where(F.substring_index("right", ".", 1) == F.col("class_id"))
    return best_of(own.drop("class_id")).drop("second")


@query(f"""WITH {COMPOSITE}, tr AS ({fx.duck(fx.TRUTH)}), bc AS (SELECT "left", split_part("right", '.', 1) AS class_id, max(score) AS s FROM co GROUP BY ALL),
me AS (SELECT site, bc.class_id, floor(sum(CAST(round(s * 100000) AS BIGINT))::DOUBLE / any_value(n) + 0.5) / 100000 AS score FROM bc JOIN tr ON attr_id = "left" JOIN (SELECT site, count(*) AS n FROM tr GROUP BY site) USING (site) GROUP BY ALL),
tp AS (SELECT *, coalesce(lead(score) OVER w, 0) AS second, row_number() OVER w AS r FROM me WINDOW w AS (PARTITION BY site ORDER BY score DESC, class_id))
SELECT site, class_id, score, CASE WHEN score < 0.3 OR round((score - second) * 100000) < 5000 THEN 'review' ELSE 'adopt' END AS status FROM tp WHERE r = 1""")
def identify_site_class(spark: SparkSession, d: str) -> DataFrame:
    """The class is unknown: that of the best mean score."""
    return identify_class(composite(spark, d), truth(spark, d))


@query(f"""WITH {BEST} SELECT class_id, attr_id FROM tr LEFT JOIN de ON attr_id = "left" AND status <> 'reject' WHERE "left" IS NULL""")
def level2_new_attributes(spark: SparkSession, d: str) -> DataFrame:
    """Attributes that match nothing known: they are added to their class."""
    kept = decide(composite(spark, d)).where("status <> 'reject'").select(F.col("left").alias("attr_id"))
    return truth(spark, d).join(kept, "attr_id", "left_anti").select("class_id", "attr_id")


def extend_classes(known: DataFrame, new: DataFrame) -> DataFrame:
    """(class_id, attribute) of the classes with the attributes that matched nothing added."""
    return known.select("class_id", "attribute").unionByName(new.select("class_id", "attribute")).distinct()


_KNOWN = f"SELECT DISTINCT class_id, concat(class_id, '.', canon) AS attribute FROM ({fx.ATTRIBUTES}) a WHERE training"


@query(f"""WITH {BEST}, kn AS ({fx.duck(_KNOWN)}) SELECT class_id, attribute FROM kn UNION SELECT class_id, attr_id FROM tr LEFT JOIN de ON attr_id = "left" AND status <> 'reject' WHERE "left" IS NULL""")
def level2_extended_classes(spark: SparkSession, d: str) -> DataFrame:
    """The classes after all sites: their known attributes, and those that came in unmatched."""
    return extend_classes(fx.run(spark, d, _KNOWN), level2_new_attributes(spark, d).withColumnRenamed("attr_id", "attribute"))


_TEMPLATES = "SELECT * FROM (VALUES ('contact', 'party.name'), ('contact', 'party.nationkey'), ('contact', 'party.acctbal'), ('money', 'line.discount'), ('money', 'line.tax'), ('good', 'item.title'), ('good', 'item.brand'), ('good', 'item.kind')) AS t(template_id, member)"


@query(f"""WITH {COMPOSITE}, tr AS ({fx.duck(fx.TRUTH)}), te AS ({_TEMPLATES}), sz AS (SELECT template_id, count(*) AS size FROM te GROUP BY 1),
f1 AS (SELECT co.* FROM co WHERE "right" IN (SELECT member FROM te) QUALIFY row_number() OVER (PARTITION BY "left" ORDER BY score DESC, "right") = 1),
t1 AS (SELECT te.template_id, site, f1.*, size FROM f1 JOIN te ON member = "right" JOIN sz ON sz.template_id = te.template_id JOIN tr ON attr_id = "left"),
mb AS (SELECT site, template_id, "right", max(score) AS top FROM t1 GROUP BY ALL), wh AS (SELECT site, template_id, sum(top) AS al FROM mb GROUP BY ALL)
SELECT template_id, "left", "right", score, round(score + 0.5 * (1 - score) * CASE WHEN size > 1 THEN (al - top) / (size - 1) ELSE 0 END, 5) AS boosted FROM t1 JOIN mb USING (site, template_id, "right") JOIN wh USING (site, template_id)""")
def template_two_pass(spark: SparkSession, d: str) -> DataFrame:
    return match_templates(composite(spark, d), truth(spark, d), fx.run(spark, d, _TEMPLATES)).withColumn("boosted", F.round("boosted", 5))


def widened(scores: DataFrame, *more: DataFrame) -> DataFrame:
    """(left, right, score): the best of the scores and of what further sources (dictionaries, synonyms) say."""
    return reduce(DataFrame.unionByName, [x.select("left", "right", "score") for x in (scores, *more)]).groupBy("left", "right").agg(F.max("score").alias("score"))


#: Dictionaries and the canonical attributes that they are of.
_NAMED = "SELECT * FROM (VALUES ('nation', 'place.nationname'), ('segment', 'party.segment'), ('priority', 'order.orderpriority'), ('event', 'event.event_type'), ('type', 'item.kind')) AS t(dictionary, member)"
_FULL = f"""{COMPOSITE}, tr AS ({fx.duck(fx.TRUTH)}), dc AS ({fx.duck(mt._DICTS)}), nd AS ({_NAMED}), da AS (SELECT DISTINCT id, value FROM v WHERE side = 'l'), dn AS (SELECT id, count(*) AS n FROM da GROUP BY id),
dh AS (SELECT da.id AS "left", member AS "right", round(count(*) / any_value(dn.n), 5) AS score FROM da JOIN dc ON da.value = dc.value JOIN nd ON dictionary = dc.id JOIN dn ON dn.id = da.id GROUP BY ALL),
sy AS (SELECT x.id AS "left", y.id AS "right", 0.9::DOUBLE AS score FROM n x JOIN ({fx.SYNONYM_ROWS}) s ON s.narrow = x.name OR s.broad = x.name JOIN n y ON y.side = 'r' AND y.name IN (s.narrow, s.broad) AND y.name <> x.name WHERE x.side = 'l'),
wd AS MATERIALIZED (SELECT "left", "right", max(score) AS score FROM (SELECT * FROM co UNION ALL SELECT * FROM dh UNION ALL SELECT * FROM sy) GROUP BY ALL)"""


def widened_scores(spark: SparkSession, d: str) -> DataFrame:
    """Composite scores, or the share of an attribute's values in a named dictionary, or 0.9 for another word of the name."""

    def make() -> DataFrame:
        left, _ = mt.sides(spark, d, "values")
        words = mt.dictionary_match(left, fx.run(spark, d, mt._DICTS)).join(F.broadcast(fx.run(spark, d, _NAMED)), F.col("right") == F.col("dictionary"))  # a row a dictionary
        named = words.select("left", F.col("member").alias("right"), F.round("score", 5).alias("score"))
        x, y = mt.sides(spark, d, "names")
        s = fx.run(spark, d, fx.SYNONYM_ROWS)
        both = s.select(F.col("narrow").alias("a"), F.col("broad").alias("b")).unionAll(s.select(F.col("broad").alias("a"), F.col("narrow").alias("b")))
        same = x.select(F.col("id").alias("left"), F.col("name").alias("a")).join(both, "a").join(y.select(F.col("id").alias("right"), F.col("name").alias("b")), "b")
        return widened(composite(spark, d), named, same.select("left", "right", F.lit(0.9).alias("score")))

    return once(spark, d, "widened-scores", make)


def _two_pass_sql(scores: str, templates: str) -> str:
    return f"""te AS ({templates}), sz AS (SELECT template_id, count(*) AS size FROM te GROUP BY 1),
f1 AS (SELECT x.* FROM {scores} x WHERE "right" IN (SELECT member FROM te) QUALIFY row_number() OVER (PARTITION BY "left" ORDER BY score DESC, "right") = 1),
t1 AS (SELECT te.template_id, site, f1.*, size FROM f1 JOIN te ON member = "right" JOIN sz ON sz.template_id = te.template_id JOIN tr ON attr_id = "left"),
mb AS (SELECT site, template_id, "right", max(score) AS top FROM t1 GROUP BY ALL), wh AS (SELECT site, template_id, sum(top) AS al FROM mb GROUP BY ALL),
bs AS (SELECT template_id, "left", "right", round(score + 0.5 * (1 - score) * CASE WHEN size > 1 THEN (al - top) / (size - 1) ELSE 0 END, 5) AS boosted FROM t1 JOIN mb USING (site, template_id, "right") JOIN wh USING (site, template_id))"""


@query(f"""WITH {_FULL}, {_two_pass_sql('wd', _TEMPLATES)} SELECT "left", "right", max(boosted) AS score FROM bs GROUP BY ALL HAVING max(boosted) >= {ACCEPT}""")
def template_mappings(spark: SparkSession, d: str) -> DataFrame:
    """Two passes over template members, dictionaries and synonyms; what the boost lifts over the threshold is adopted."""
    got = match_templates(widened_scores(spark, d), truth(spark, d), fx.run(spark, d, _TEMPLATES)).withColumn("boosted", F.round("boosted", 5))
    return got.groupBy("left", "right").agg(F.max("boosted").alias("score")).where(F.col("score") >= ACCEPT)


_SITE_ATTRS = f"SELECT DISTINCT site, concat(class_id, '.', canon) AS canon FROM ({fx.ATTRIBUTES}) a"


@query(f"WITH s AS ({fx.duck(_SITE_ATTRS)}) SELECT a.canon AS a, b.canon AS b, count(*) AS support FROM s a JOIN s b ON a.site = b.site AND a.canon < b.canon GROUP BY ALL HAVING count(*) >= 2")
def template_pair_support(spark: SparkSession, d: str) -> DataFrame:
    return mine_templates(fx.run(spark, d, _SITE_ATTRS))


def with_mined(templates: DataFrame, pairs: DataFrame) -> DataFrame:
    """(template_id, member): the templates, and each mined pair (a, b) as one more."""
    name = F.concat_ws("+", "a", "b")
    return templates.unionByName(pairs.select(name.alias("template_id"), F.explode(F.array("a", "b")).alias("member")))


_MINED = f"WITH s AS ({_SITE_ATTRS.replace(') a', ') a WHERE training')}) SELECT a.canon AS a, b.canon AS b FROM s a JOIN s b ON a.site = b.site AND a.canon < b.canon GROUP BY ALL HAVING count(*) >= 2"


@query(f"""WITH {COMPOSITE}, tr AS ({fx.duck(fx.TRUTH)}), mi AS ({fx.duck(_MINED)}), {_two_pass_sql('co', _TEMPLATES + " UNION ALL SELECT a || '+' || b, unnest([a, b]) FROM mi")} SELECT template_id, "left", "right", boosted FROM bs""")
def template_two_pass_mined(spark: SparkSession, d: str) -> DataFrame:
    """Templates mined from the labelled sites join the given ones."""
    pairs = mine_templates(fx.run(spark, d, _SITE_ATTRS.replace(") a", ") a WHERE training"))).select("a", "b")
    got = match_templates(composite(spark, d), truth(spark, d), with_mined(fx.run(spark, d, _TEMPLATES), pairs))
    return got.select("template_id", "left", "right", F.round("boosted", 5).alias("boosted"))


@query()
def template_fpgrowth(spark: SparkSession, d: str) -> DataFrame:
    """Frequent sets of canonical attributes over sites."""
    baskets = fx.run(spark, d, _SITE_ATTRS).groupBy("site").agg(F.collect_set("canon").alias("items"))
    return FPGrowth(itemsCol="items", minSupport=0.1).fit(baskets).freqItemsets.select(F.array_join(F.array_sort("items"), ",").alias("items"), "freq").where("instr(items, ',') > 0")


_ALL_NAMES = f"SELECT attr_id AS id, name, site FROM ({fx.ATTRIBUTES}) a"
_L1_GRAMS = """gr AS (SELECT id, name, site, unnest(list_transform(range(1, length(p) - 1), lambda i: substr(p, CAST(i AS INTEGER), 3))) AS g FROM (SELECT id, name, site, '  ' || translate(lower(regexp_replace(name, '^[a-z]_', '')), '_-.', '   ') || ' ' AS p FROM l1)),
bg AS (SELECT id, site, g, count(*)::DOUBLE AS w FROM gr GROUP BY ALL), nm AS (SELECT id, sqrt(sum(w * w)) AS z FROM bg GROUP BY id),
sm AS (SELECT a.id AS a, b.id AS b, any_value(a.site) AS sa, any_value(b.site) AS sb, sum(a.w * b.w) / (any_value(x.z) * any_value(y.z)) AS s FROM bg a JOIN bg b ON a.g = b.g AND a.site <> b.site JOIN nm x ON x.id = a.id JOIN nm y ON y.id = b.id GROUP BY 1, 2)"""


def site_order(seed: str | None) -> list[str]:
    """All sites as they arrive, or in the md5 order of a seed."""
    order = [f"{t}{i}" for t, n, *_ in fx.SITES for i in range(n)]
    return order if seed is None else sorted(order, key=lambda s: hashlib.md5(f"{s}{seed}".encode()).hexdigest())


def _rounds(order: list[str]) -> str:
    """CTEs k0, k1, ..: what is known after each site, as the rounds of ``bottom_up`` find it."""
    out = [f"k0 AS MATERIALIZED (SELECT id, id AS c FROM l1 WHERE site = '{order[0]}')"]
    for i, site in enumerate(order[1:], 1):
        out.append(f"""m{i} AS (SELECT a, c, max(s) AS s FROM sm JOIN k{i - 1} ON b = id WHERE sa = '{site}' GROUP BY ALL HAVING max(s) >= 0.5), t{i} AS (SELECT * FROM m{i} QUALIFY row_number() OVER (PARTITION BY a ORDER BY round(s, 9) DESC, c) = 1),
k{i} AS MATERIALIZED (SELECT * FROM k{i - 1} UNION ALL SELECT id, coalesce(c, id) FROM l1 LEFT JOIN t{i} ON a = id WHERE site = '{site}')""")
    return ", ".join(out)


@query(f"WITH l1 AS ({fx.duck(_ALL_NAMES)}), {_L1_GRAMS.replace('sm AS (', 'sm AS MATERIALIZED (')}, {_rounds(site_order(None))} SELECT id, c AS canonical FROM k{len(site_order(None)) - 1}")
def level1_sequential(spark: SparkSession, d: str) -> DataFrame:
    """Level 1 over all sites as they arrive."""
    return bottom_up(fx.run(spark, d, _ALL_NAMES), site_order(None), 0.5)


@query(f"""WITH {mt.NAME_SQL}, {mt.V}, {mt.TOPK_SQL}, {mt.jaccard_sql('topk', 'tk')}, {mt.jaccard_sql('overlap', 'v')},
ch AS (SELECT "left", "right", max(score) AS s FROM (SELECT * FROM name_scores UNION ALL SELECT * FROM topk_scores) GROUP BY ALL HAVING max(score) >= 0.2)
SELECT (SELECT count(*) FROM n WHERE side = 'l') * (SELECT count(*) FROM n WHERE side = 'r') AS all_pairs, (SELECT count(*) FROM ch) AS survivors, (SELECT count(*) FROM ch JOIN overlap_scores o ON o."left" = ch."left" AND o."right" = ch."right" WHERE score >= 0.5) AS strong,
(SELECT count(*) FROM overlap_scores WHERE score >= 0.5) AS strong_without""")
def cascade_survivors(spark: SparkSession, d: str) -> DataFrame:
    """Cheap passes first: how many pairs the dear one still sees, and what it finds compared with seeing all."""
    names, values = mt.sides(spark, d, "names"), mt.sides(spark, d, "values")
    cheap = mt.name_trigram(*names).unionByName(mt.topk_jaccard(*values))
    # the dear scorer gets the survivors and reads no other attribute
    pairs, kept = cascade(cheap, lambda p: mt.value_jaccard(*values, saved(p, "survivors")), 0.2)
    one = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    n = names[0].agg(F.count(F.lit(1)).alias("a")).crossJoin(names[1].agg(F.count(F.lit(1)).alias("b"))).select((F.col("a") * F.col("b")).alias("all_pairs"))  # single rows
    without = all_scores(spark, d).where("matcher = 'overlap' and score >= 0.5")  # what it would have found with all: the loss in recall
    return n.crossJoin(one(pairs, "survivors")).crossJoin(one(kept.where("score >= 0.5"), "strong")).crossJoin(one(without, "strong_without"))


def _name_links(n: DataFrame) -> DataFrame:
    return mt.name_trigram(n, n).where("left < right and substring_index(left, '.', 1) <> substring_index(right, '.', 1)")


_LINKS = f"l1 AS ({fx.duck(_ALL_NAMES)}), {_L1_GRAMS}, ln AS (SELECT a, b FROM sm WHERE s >= 0.9)"
_COMP = "up(x, y) AS (SELECT a, b FROM ln UNION SELECT up.x, ln.b FROM up JOIN ln ON up.y = ln.a)"


@query(f"WITH RECURSIVE {_LINKS}, {_COMP} SELECT x AS node, least(min(y), x) AS label FROM up GROUP BY x")
def schema_redo_components(spark: SparkSession, d: str) -> DataFrame:
    return order_free(_name_links(fx.run(spark, d, _ALL_NAMES)), 0.9)


_SEEN_NAMES = _ALL_NAMES.replace(fx.ATTRIBUTES, fx.ATTRIBUTES_SEEN)


@query(f"""WITH RECURSIVE {_LINKS.replace(fx.duck(_ALL_NAMES), fx.duck(_SEEN_NAMES))}, {_COMP}, g1 AS (SELECT l1.id, coalesce(least(min(y), l1.id), l1.id) AS g FROM l1 LEFT JOIN up ON x = l1.id GROUP BY l1.id), g2 AS (SELECT id, name AS g FROM l1), j AS (SELECT g1.id, g1.g AS a, g2.g AS b FROM g1 JOIN g2 USING (id))
SELECT (SELECT CAST(sum(n * (n - 1) // 2) AS BIGINT) FROM (SELECT count(*) AS n FROM j GROUP BY a, b)) AS "both", (SELECT CAST(sum(n * (n - 1) // 2) AS BIGINT) FROM (SELECT count(*) AS n FROM j GROUP BY a)) AS first, (SELECT CAST(sum(n * (n - 1) // 2) AS BIGINT) FROM (SELECT count(*) AS n FROM j GROUP BY b)) AS second""")
def grouping_agreement(spark: SparkSession, d: str) -> DataFrame:
    """How far two groupings of all attributes that the tables hold values of agree: by linked names and by equal names."""
    n = saved(fx.run(spark, d, _SEEN_NAMES), "seen-names")
    g = order_free(_name_links(n), 0.9)
    x = n.join(g.withColumnRenamed("node", "id"), "id", "left").select("id", F.coalesce("label", "id").alias("g"))
    return rand_agreement(x, n.select("id", F.col("name").alias("g")))


@query()
def order_sensitivity(spark: SparkSession, d: str) -> DataFrame:
    """(seed, both, first, second): level 1 over all sites as they arrive, against two other orders: attribute pairs that are
    together in both groupings, in the first and in the second. SQL would spell out a round for each site."""
    n = fx.run(spark, d, _ALL_NAMES)
    first = bottom_up(n, site_order(None), 0.5).withColumnRenamed("canonical", "g")
    each = [rand_agreement(first, bottom_up(n, site_order(s), 0.5).withColumnRenamed("canonical", "g")).withColumn("seed", F.lit(s)) for s in ("1", "2")]
    return reduce(DataFrame.unionByName, each)


@query()
def level1_with_synonyms(spark: SparkSession, d: str) -> DataFrame:
    """level1_sequential with other words of a name taken for the name."""
    return bottom_up(fx.run(spark, d, _ALL_NAMES), site_order(None), 0.5, fx.run(spark, d, fx.SYNONYM_ROWS))


def train_by_asking(names: DataFrame, truth: DataFrame, order: list[str], seeds: dict[str, DataFrame], accept: float = 0.6) -> DataFrame:
    """(mode, position, site, n_attrs, questions): sites arrive one after another; an attribute whose name is ``accept`` like one that
    is known is mapped as that one is, for all others a reviewer is asked, whose answer is known from then on.

    ``truth`` (id, canon) is what reviewers answer; ``seeds``: mode to the ids known at the start, none of them wrong.
    Names are scored once; a round looks at its site's scores, for all modes at once."""
    spark = names.sparkSession
    n = saved(names.select("id", "name", "site"), "asking-names")
    site = n.select("id", "site")
    s = mt.name_trigram(n, n).where(F.col("left") != F.col("right")).join(site.withColumnsRenamed({"id": "left", "site": "to"}), "left")
    s = saved(s.select("left", "right", F.round("score", 9).alias("score"), "to"), "asking-scores")
    modes = spark.createDataFrame([(m,) for m in seeds], "mode string")
    start = [ids.join(truth, "id").select(F.lit(m).alias("mode"), "id", "canon", F.lit(False).alias("asked"), F.lit(-1).alias("position")) for m, ids in seeds.items()]
    known = saved(reduce(DataFrame.unionByName, start), "asking-known")
    for i, one in enumerate(order):
        new = n.where(F.col("site") == one).select("id").join(F.broadcast(modes), F.lit(True))  # a row a mode
        new = new.join(known.select("mode", "id"), ["mode", "id"], "left_anti")
        like = s.where((F.col("to") == one) & (F.col("score") >= accept)).join(known.select("mode", F.col("id").alias("right"), "canon"), "right")
        best = like.groupBy("mode", F.col("left").alias("id")).agg(F.min(F.struct((-F.col("score")).alias("s"), "canon"))["canon"].alias("canon"))
        got = new.join(best, ["mode", "id"], "left").join(truth.withColumnRenamed("canon", "said"), "id")
        got = got.select("mode", "id", F.coalesce("canon", "said").alias("canon"), F.col("canon").isNull().alias("asked"), F.lit(i).alias("position"))
        known = saved(known.unionByName(got), "asking-known")
    j = known.where("position >= 0").join(site, "id")
    return j.groupBy("mode", "position", "site").agg(F.count(F.lit(1)).alias("n_attrs"), F.count_if("asked").alias("questions"))


@query()
def training_scenarios(spark: SparkSession, d: str) -> DataFrame:
    """Questions of each site, in the order of arrival: from nothing, and with the labelled sites known at the start. A round a
    site, which SQL would spell out one by one."""
    a = fx.run(spark, d, fx.ATTRIBUTES)
    truth_ = a.select(F.col("attr_id").alias("id"), F.concat_ws(".", "class_id", "canon").alias("canon"))
    ids = a.where("training").select(F.col("attr_id").alias("id"))
    return train_by_asking(fx.run(spark, d, _ALL_NAMES), truth_, site_order(None), {"cold": ids.limit(0), "known": ids})


@query(f"""WITH RECURSIVE s AS ({fx.duck(_SITE_ATTRS)}), n AS (SELECT site, count(*) AS n FROM s GROUP BY site), ln AS (SELECT a.site AS a, b.site AS b FROM s a JOIN s b ON a.canon = b.canon AND a.site <> b.site JOIN n x ON x.site = a.site JOIN n y ON y.site = b.site GROUP BY 1, 2 HAVING count(*) / least(any_value(x.n), any_value(y.n)) >= 0.5),
{_COMP} SELECT x AS node, least(min(y), x) AS label FROM up GROUP BY x""")
def site_class_components(spark: SparkSession, d: str) -> DataFrame:
    """Sites into classes from the bottom: linked when they share half of the smaller one's attributes."""
    s = fx.run(spark, d, _SITE_ATTRS)
    n = s.groupBy("site").agg(F.count(F.lit(1)).alias("n"))
    p = s.withColumnRenamed("site", "a").join(s.withColumnRenamed("site", "b"), "canon").where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("c"))
    j = p.join(n.select(F.col("site").alias("a"), F.col("n").alias("na")), "a").join(n.select(F.col("site").alias("b"), F.col("n").alias("nb")), "b")
    return components(j.where("c / least(na, nb) >= 0.5").select("a", "b"))


@query(f"""WITH {BEST} SELECT "left", CASE WHEN status <> 'review' OR "right" = canon_id THEN "right" ELSE canon_id END AS "right", CASE WHEN status = 'review' THEN 'adopt' ELSE status END AS status FROM de JOIN tr ON attr_id = "left" """)
def apply_review_answers(spark: SparkSession, d: str) -> DataFrame:
    """Queued mappings after reviewers who know the truth: true, or false with the right one as alternate."""
    m = decide(composite(spark, d))
    t = truth(spark, d).select(F.col("attr_id").alias("left"), "canon_id")
    answers = m.where("status = 'review'").join(t, "left").select("left", (F.col("right") == F.col("canon_id")).alias("answer"), F.when(F.col("right") != F.col("canon_id"), F.col("canon_id")).alias("alternate"))
    return apply_answers(m.drop("score", "second"), answers)


@query("SELECT c_name AS name, c_nationkey AS nationkey, c_acctbal AS acctbal, c_mktsegment AS segment FROM customer UNION ALL SELECT s_name, s_nationkey, s_acctbal, NULL FROM supplier")
def integrated_party(spark: SparkSession, d: str) -> DataFrame:
    c, s = (spark.read.parquet(f"{d}/{t}.parquet") for t in ("customer", "supplier"))
    return integrate([(c, {"name": "c_name", "nationkey": "c_nationkey", "acctbal": "c_acctbal", "segment": "c_mktsegment"}), (s, {"name": "s_name", "nationkey": "s_nationkey", "acctbal": "s_acctbal"})])


@query(f"""WITH {BEST} SELECT site, count(*) AS n_attrs, count(*) FILTER (WHERE status = 'review') AS questions FROM de JOIN tr ON attr_id = "left" GROUP BY site""")
def questions_per_site(spark: SparkSession, d: str) -> DataFrame:
    """How many questions each unlabelled site still causes once the labelled ones are known."""
    j = decide(composite(spark, d)).join(truth(spark, d).select(F.col("attr_id").alias("left"), "site"), "left")
    return j.groupBy("site").agg(F.count(F.lit(1)).alias("n_attrs"), F.count_if(F.col("status") == "review").alias("questions"))


# ---------------------------------------------------------------- accuracy of mappings


@query(f"""WITH {BEST} SELECT count(*) AS attributes, count(*) FILTER (WHERE "right" = canon_id) AS correct, count(*) FILTER (WHERE status = 'adopt') AS adopted, count(*) FILTER (WHERE status = 'adopt' AND "right" = canon_id) AS adopted_correct FROM tr LEFT JOIN de ON attr_id = "left" """)
def mapping_accuracy(spark: SparkSession, d: str) -> DataFrame:
    return _accuracy(spark, d, composite(spark, d))


def score_survivors(n: tuple[DataFrame, DataFrame], v: tuple[DataFrame, DataFrame], gate: float) -> DataFrame:
    """The four scorers behind a cheap pass: names and most common values first, all others on the pairs that either lets through."""
    name = mt.name_trigram(*n)
    pairs, _ = cascade(name.unionByName(mt.topk_jaccard(*v)), lambda p: p, gate)
    pairs = saved(pairs, "survivors")
    got = {"name": name.join(pairs, ["left", "right"], "left_semi"), "overlap": mt.value_jaccard(*v, pairs), "ttest": mt.welch_match(*v, pairs), "tfidf": mt.value_tfidf(*v).join(pairs, ["left", "right"], "left_semi")}
    return reduce(DataFrame.unionByName, [s.select(F.lit(m).alias("matcher"), "left", "right", F.round("score", 6).alias("score")) for m, s in got.items()])


_CHEAP = f"""{mt.TOPK_SQL}, {mt.jaccard_sql('topk', 'tk')}, ch AS MATERIALIZED (SELECT "left", "right" FROM (SELECT * FROM name_scores UNION ALL SELECT * FROM topk_scores) GROUP BY ALL HAVING max(score) >= 0.2)"""
_GATED = COMPOSITE.replace("FROM sc WHERE score IS NOT NULL", """FROM sc SEMI JOIN ch USING ("left", "right") WHERE score IS NOT NULL""").replace(", co AS (", f", {_CHEAP}, co AS (")


@query(f"""WITH {BEST.replace(COMPOSITE, _GATED)} SELECT count(*) AS attributes, count(*) FILTER (WHERE "right" = canon_id) AS correct, count(*) FILTER (WHERE status = 'adopt') AS adopted, count(*) FILTER (WHERE status = 'adopt' AND "right" = canon_id) AS adopted_correct FROM tr LEFT JOIN de ON attr_id = "left" """)
def mapping_accuracy_cascaded(spark: SparkSession, d: str) -> DataFrame:
    """Accuracy where the dear scorers see the survivors of the cheap pass only: what the saving costs."""
    scores = once(spark, d, "survivor-scores", lambda: score_survivors(mt.sides(spark, d, "names"), mt.sides(spark, d, "values"), 0.2))
    return _accuracy(spark, d, combine(scores, WEIGHTS).withColumn("score", F.round("score", 5)))


def _accuracy(spark: SparkSession, d: str, scores: DataFrame) -> DataFrame:
    j = truth(spark, d).join(decide(scores).withColumnRenamed("left", "attr_id"), "attr_id", "left")
    ok = F.col("right") == F.col("canon_id")
    return j.agg(F.count(F.lit(1)).alias("attributes"), F.count_if(ok).alias("correct"), F.count_if(F.col("status") == "adopt").alias("adopted"), F.count_if(ok & (F.col("status") == "adopt")).alias("adopted_correct"))


def _tops(spark: SparkSession, d: str) -> DataFrame:
    best = F.row_number().over(Window.partitionBy("matcher", "left").orderBy(F.desc("score"), "right"))
    top = all_scores(spark, d).where("score is not null").withColumn("_r", best).where("_r = 1")
    return top.join(truth(spark, d).select(F.col("attr_id").alias("left"), "canon_id"), "left").withColumn("ok", F.col("right") == F.col("canon_id"))


_TOPS = f"""{SCORES}, tr AS ({fx.duck(fx.TRUTH)}), tp AS (SELECT matcher, "left", "right" = canon_id AS ok FROM (SELECT * FROM sc WHERE score IS NOT NULL QUALIFY row_number() OVER (PARTITION BY matcher, "left" ORDER BY score DESC, "right") = 1) JOIN tr ON attr_id = "left")"""


@query(f"WITH {_TOPS} SELECT matcher, count(*) FILTER (WHERE ok) AS correct, (SELECT count(*) FROM tr) AS attributes FROM tp GROUP BY matcher")
def single_matcher_accuracy(spark: SparkSession, d: str) -> DataFrame:
    return _tops(spark, d).groupBy("matcher").agg(F.count_if("ok").alias("correct")).crossJoin(truth(spark, d).agg(F.count(F.lit(1)).alias("attributes")))


@query(f'WITH {_TOPS} SELECT count(DISTINCT "left") FILTER (WHERE ok) AS correct, (SELECT count(*) FROM tr) AS attributes FROM tp')
def any_matcher_accuracy(spark: SparkSession, d: str) -> DataFrame:
    """At least one scorer right: the bound of what any combination can reach."""
    return _tops(spark, d).where("ok").agg(F.countDistinct("left").alias("correct")).crossJoin(truth(spark, d).agg(F.count(F.lit(1)).alias("attributes")))


@query(f'WITH {_TOPS} SELECT matcher, count(*) AS scored, round(count(*) / (SELECT count(*) FROM tr), 6) AS coverage FROM tp GROUP BY matcher')
def matcher_coverage(spark: SparkSession, d: str) -> DataFrame:
    g = _tops(spark, d).groupBy("matcher").agg(F.count(F.lit(1)).alias("scored")).crossJoin(truth(spark, d).agg(F.count(F.lit(1)).alias("n")))
    return g.select("matcher", "scored", F.round(F.col("scored") / F.col("n"), 6).alias("coverage"))


@query(f"""WITH {BEST} SELECT count(*) AS decisions, count(*) FILTER (WHERE status = 'review') AS reviewed, round(1 - count(*) FILTER (WHERE status = 'review') / count(*), 6) AS saved FROM de""")
def human_effort_saved(spark: SparkSession, d: str) -> DataFrame:
    """Share of decisions that no human takes; the baseline takes all of them."""
    n, r = F.count(F.lit(1)), F.count_if(F.col("status") == "review")
    return decide(composite(spark, d)).agg(n.alias("decisions"), r.alias("reviewed"), F.round(1 - r / n, 6).alias("saved"))

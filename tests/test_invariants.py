"""What must hold whatever the data: joins against brute force, clusters, history, templates, prices."""

import itertools
import math
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from tessella import catalogue
from tessella.functions import similarity as sm
from tessella.functions.text import gram_set
from tessella.operators import entities as en
from tessella.operators import exchange as ex
from tessella.operators import matchers as mt
from tessella.operators import schema_match as sc
from tessella.operators.cleaning import TypeGraph
from tessella.operators.components import components
from tessella.plans import entity_queries as eq
from tessella.plans import fixtures as fx
from tessella.sources import state
from tessella.sources.history import Catalog


def alike(a, b, measure):
    return len(a & b) / (len(a | b) if measure == "jaccard" else (len(a) * len(b)) ** 0.5)


@pytest.mark.parametrize(("threshold", "measure", "share"), [(0.5, "jaccard", 1), (0.8, "jaccard", 2), (0.6, "jaccard", 3), (0.5, "cosine", 1), (0.7, "cosine", 3), (0.9, "cosine", 2)])
def test_set_join_is_brute_force(spark, threshold, measure, share):
    rng = random.Random(3)
    sets = {i: set(rng.sample(range(40), rng.randint(1, 12))) for i in range(60)}
    for i in range(60, 90):
        sets[i] = set(list(sets[i - 60])[i % 2 :]) or {0}
    want = {(a, b): (len(sets[a] & sets[b]), len(sets[a]), len(sets[b])) for a, b in itertools.combinations(sets, 2) if round(alike(sets[a], sets[b], measure), 9) >= threshold}
    t = spark.createDataFrame([(i, x) for i, s in sets.items() for x in s], "id long, tok long")
    got = [tuple(r) for r in en.set_join(t, threshold, measure=measure, share=share).collect()]
    assert sorted(got) == sorted((*k, *v) for k, v in want.items())
    cats = t.withColumn("cat", F.col("id") % 3).withColumn("is_new", F.col("id") >= 50)
    got = [(r["l"], r["r"]) for r in en.set_join(cats, threshold, "is_new", measure, share).collect()]
    assert sorted(got) == sorted((a, b) for a, b in want if a % 3 == b % 3 and b >= 50)


@pytest.mark.parametrize(("threshold", "measure", "block", "along"), [(0.5, "jaccard", 1 << 16, 16), (0.8, "jaccard", 3, 1), (0.5, "cosine", 4, 2), (0.7, "cosine", 1 << 16, 1), (0.7, "cosine", 7, 16), (0.9, "cosine", 2, 16), (1.0, "cosine", 5, 1)])
def test_block_join_is_brute_force(spark, threshold, measure, block, along):
    """sets of one token are compared in arrays, in one block or many: the same pairs as set_join, each once."""
    rng = random.Random(4)
    sets = {f"a{i}": set(rng.sample(range(20), rng.randint(1, 14))) for i in range(70)}
    for i in range(70, 110):
        sets[f"a{i}"] = set(list(sets[f"a{i - 70}"])[i % 2 :]) or {0}
    want = {(a, b): (len(sets[a] & sets[b]), len(sets[a]), len(sets[b])) for a, b in itertools.combinations(sorted(sets), 2) if round(alike(sets[a], sets[b], measure), 9) >= threshold}
    t = spark.createDataFrame([(i, x) for i, s in sets.items() for x in s], "id string, tok long")
    got = [tuple(r) for r in en.block_join(t, threshold, None, measure, block, along).collect()]
    assert sorted(got) == sorted((*k, *v) for k, v in want.items())
    number = F.substring("id", 2, 9).cast("int")
    cats = t.withColumn("cat", number % 3).withColumn("is_new", number >= 50)
    got = [(r["l"], r["r"]) for r in en.block_join(cats, threshold, "is_new", measure, block, along).collect()]
    assert sorted(got) == sorted((a, b) for a, b in want if int(a[1:]) % 3 == int(b[1:]) % 3 and max(int(a[1:]), int(b[1:])) >= 50)


def test_set_join_refuses_zero(spark):
    with pytest.raises(ValueError, match="everything"):
        en.set_join(spark.createDataFrame([(1, 1)], "id long, tok long"), 0)


def test_components_are_reachability(spark):
    edges = [(1, 2), (2, 3), (5, 6), (9, 8), (8, 7), (7, 6)]
    got = {r["node"]: r["label"] for r in components(spark.createDataFrame(edges, "a int, b int")).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 5: 5, 6: 5, 7: 5, 8: 5, 9: 5}


def _nodes(spark, n):
    return spark.createDataFrame([(f"n{i}",) for i in range(n)], "record_id string")


def _edges(spark, pairs):
    return spark.createDataFrame([(f"n{a}", f"n{b}") for a, b in pairs], "l string, r string")


@pytest.mark.parametrize("seed", ["a", "b"])
def test_strength_clusters_stop_rightly(spark, seed):
    pairs = [(0, 1), (1, 2), (3, 4), (3, 5), (4, 5), (2, 3), (6, 7)]
    c = {r["record_id"]: r["cluster"] for r in en.strength_clusters(_nodes(spark, 9), _edges(spark, pairs), 0.4, seed).collect()}
    assert len(c) == 9
    groups = {}
    for k, v in c.items():
        groups.setdefault(v, set()).add(int(k[1:]))
    for a, b in itertools.combinations(groups.values(), 2):
        cross = sum((x in a and y in b) or (x in b and y in a) for x, y in pairs)
        assert cross <= 0.4 * len(a) * len(b)


def test_two_cliques_with_a_bridge_stay_apart(spark):
    pairs = [*itertools.combinations(range(4), 2), *itertools.combinations(range(4, 8), 2), (3, 4)]
    c = {r["record_id"]: r["cluster"] for r in en.strength_clusters(_nodes(spark, 8), _edges(spark, pairs), 0.5).collect()}
    assert len({c[f"n{i}"] for i in range(8)}) >= 2
    closed = {r["cluster"] for r in en.transitive_closure(_nodes(spark, 8), _edges(spark, pairs)).collect()}
    assert closed == {"n0"}


def test_missing_is_not_dissimilar(spark):
    rows = [("a", "b", "x", 0), ("a", "c", "x", -2)]
    sims = spark.createDataFrame(rows, "l string, r string, attr string, bin int")
    train = spark.createDataFrame([("p", "q", "x", 9, True), ("p", "s", "x", -2, True), ("t", "u", "x", 0, False)], "l string, r string, attr string, bin int, is_dup boolean")
    post = {r["r"]: r["posterior"] for r in en.classify(sims, en.learn_distributions(train), 0.5).collect()}
    assert post["c"] > post["b"]


def test_distributions_sum_to_one(spark):
    train = spark.createDataFrame([("p", "q", "x", 9, True), ("t", "u", "x", 0, False), ("t", "v", "x", -1, False)], "l string, r string, attr string, bin int, is_dup boolean")
    r = en.learn_distributions(train).agg(F.sum("p_dup"), F.sum("p_non")).first()
    assert (round(r[0], 9), round(r[1], 9)) == (1, 1)


def test_composite_lies_between_its_voters(spark):
    s = spark.createDataFrame([("name", "a", "x", 0.2), ("overlap", "a", "x", 0.9), ("ttest", "a", "x", None), ("tfidf", "a", "x", 0.5)], "matcher string, left string, right string, score double")
    got = sc.combine(s, sc.WEIGHTS).first()["score"]
    assert 0.2 <= got <= 0.9
    assert got == pytest.approx((0.8 * 0.2 + 0.65 * 0.9 + 0.55 * 0.5) / 2.0)


def test_template_boost_is_monotone(spark):
    scores = spark.createDataFrame([("s.a", "t.x", 0.6), ("s.b", "t.y", 0.4), ("s.c", "t.z", 0.1)], "left string, right string, score double")
    attrs = spark.createDataFrame([("s.a", "s"), ("s.b", "s"), ("s.c", "s")], "attr_id string, site string")
    tmpl = spark.createDataFrame([("t", "t.x"), ("t", "t.y"), ("t", "t.z"), ("u", "t.x")], "template_id string, member string")
    rows = sc.match_templates(scores, attrs, tmpl).collect()
    assert all(r["score"] <= r["boosted"] <= 1 for r in rows)
    assert next(r for r in rows if r["template_id"] == "u")["boosted"] == pytest.approx(0.6)


def test_one_to_one(spark):
    s = spark.createDataFrame([("s", "a", "x", 0.9), ("s", "b", "x", 0.8), ("s", "b", "y", 0.3), ("s", "a", "y", 0.7)], "site string, left string, right string, score double")
    assert {(r["left"], r["right"]) for r in sc.one_to_one(s).collect()} == {("a", "x"), ("b", "y")}


def test_one_to_one_settles_every_attribute(spark):
    s = spark.createDataFrame([("s", f"a{i:02d}", f"x{j:02d}", 0.5) for i in range(24) for j in range(24)], "site string, left string, right string, score double")
    assert {(r["left"], r["right"]) for r in sc.one_to_one(s).collect()} == {(f"a{i:02d}", f"x{i:02d}") for i in range(24)}
    odd = s.sparkSession.createDataFrame([("s", None, "x", 0.5), ("s", "b", "y", None), ("s", "b", "y", None)], s.schema)
    assert {(r["left"], r["right"]) for r in sc.one_to_one(odd).collect()} == {(None, "x"), ("b", "y")}


def test_history_snaps_back(spark, tmp_path):
    c = Catalog(spark, str(tmp_path))
    df = lambda *x: spark.createDataFrame(list(x), "k int, v string")
    v1 = c.commit("t", df((1, "a"), (2, "b")), "load")
    c.commit("t", df((1, "z")), "change")
    c.commit("t", df((2, "b")), "drop", op="delete")
    read = lambda v=None: {(r["k"], r["v"]) for r in c.read("t", ["k"], v).collect()}
    assert read() == {(1, "z")}
    assert read(v1) == {(1, "a"), (2, "b")}
    c.snap_to(v1)
    assert read() == {(1, "a"), (2, "b")}
    c.commit("t", df((3, "c")), "other branch")
    assert read() == {(1, "a"), (2, "b"), (3, "c")}


def test_only_curators_decide(spark, tmp_path):
    c = Catalog(spark, str(tmp_path))
    c.assign("rosa", "reviewer")
    with pytest.raises(PermissionError):
        c.commit("t", spark.range(1), "x", actor="rosa")


def test_money_is_conserved(spark):
    r = spark.createDataFrame([(1, 1, 0.95), (1, 2, 0.5), (2, 1, 0.95)], "task_id int, reviewer_id int, rating double")
    assert ex.ledger(r).agg(F.sum("amount")).first()[0] == 0


def test_better_classes_are_not_cheaper(spark):
    load = spark.createDataFrame([("d", 1, 2.0, 0.0), ("d", 2, 2.0, 1.0)], "domain string, class_no int, price double, used double")
    p = {r["class_no"]: r["new_price"] for r in ex.dynamic_prices(load).collect()}
    assert p[1] >= p[2]


def test_type_graph(spark):
    g = TypeGraph().add("a", "b", "x * 2").add("b", "c", "x + 1")
    assert g.path("c", "a") is None
    assert g.apply(spark.createDataFrame([(3,)], "v int"), "v", "a", "c", "w").first()["w"] == 7


def test_similar_parts_sees_every_part(spark, tmp_path):
    rng = random.Random(1)
    parts = [(i * 97, *(rng.choice("ab") if rng.random() < 0.9 else None for _ in range(3)), rng.randint(1, 2)) for i in range(60)]
    spark.createDataFrame(parts, "p_partkey long, p_name string, p_brand string, p_type string, p_size int").write.parquet(str(tmp_path / "part.parquet"))
    got = {r["p_partkey"]: (r["class_id"], r["links"]) for r in catalogue.queries()["similar_parts"](spark, str(tmp_path)).collect()}
    brute = eq.brute_force_pairs(spark.read.parquet(str(tmp_path / "part.parquet")))
    same = lambda a, b: sum(x is not None and x == y for x, y in zip(a[1:], b[1:], strict=True))
    pairs = [(a[0], b[0]) for a, b in itertools.combinations(parts, 2) if same(a, b) >= 3]
    assert sorted((r["l"], r["r"]) for r in brute.collect()) == pairs
    ends = Counter(x for p in pairs for x in p)
    assert got == {a[0]: (min(b[0] for b in parts if b[1:] == a[1:]), ends[a[0]]) for a in parts}


def test_similar_parts_counts_copies_without_making_their_pairs(spark, tmp_path):
    """20,000 copies are 200 million pairs."""
    p = spark.range(20_000).selectExpr("id AS p_partkey", "'n' AS p_name", "'b' AS p_brand", "IF(id = 0, NULL, 't') AS p_type", "1 AS p_size")
    p.write.parquet(str(tmp_path / "part.parquet"))
    got = {tuple(r) for r in catalogue.queries()["similar_parts"](spark, str(tmp_path)).select("class_id", "links").distinct().collect()}
    assert got == {(0, 19_999), (1, 19_999)}


def test_no_side_that_grows_is_broadcast(spark):
    """F1 to F23: what explode makes of few rows looks small, and went to the driver whole."""
    assert spark.conf.get("spark.sql.autoBroadcastJoinThreshold") == "10485760b"
    toks = spark.createDataFrame([(i, i % 7 + j) for i in range(20) for j in range(6)], "id long, tok long")
    for share in (1, 3):
        assert "BroadcastHashJoin" not in en.set_join(toks, 0.7, measure="cosine", share=share)._jdf.queryExecution().executedPlan().toString()
    r = spark.createDataFrame([(str(i), "ab cd", float(i)) for i in range(20)], "record_id string, name string, balance double")
    for df in (en.key_join(r, F.col("name")), en.band_join(r, F.col("balance"), 0.9), en.pair_similarities(en.key_join(r, F.col("name")), r, {"name": sm.sim_trigram})):
        assert "BroadcastHashJoin" not in df._jdf.queryExecution().executedPlan().toString()


def test_parity_bounds_how_much_sets_differ(spark):
    rng = random.Random(5)
    rows = [([rng.randrange(60) for _ in range(rng.randint(0, 30))], [rng.randrange(60) for _ in range(rng.randint(0, 30))]) for _ in range(300)]
    t = spark.createDataFrame([(sorted(set(a)), sorted(set(b))) for a, b in rows], "a array<long>, b array<long>")
    got = t.withColumn("bits", F.bit_count(en.parity(F.col("a")).bitwiseXOR(en.parity(F.col("b"))))).collect()
    assert all(r["bits"] <= len(set(r["a"]) ^ set(r["b"])) for r in got)
    assert sum(r["bits"] for r in got) > 0.6 * sum(len(set(r["a"]) ^ set(r["b"])) for r in got)  # and tells most of it


@pytest.mark.parametrize("share", [1, 3])
def test_sets_are_told_apart_where_they_meet(spark, share):
    """pairs that share some tokens only are dropped in the join on keys, by parity, not after all of them were dealt out."""
    toks = spark.createDataFrame([(i, i % 7 + j) for i in range(20) for j in range(6)], "id long, tok long")
    plan = en.set_join(toks, 0.7, measure="cosine", share=share)._jdf.queryExecution().executedPlan().toString()
    assert any("SortMergeJoin [key" in x and "bit_count" in x for x in plan.splitlines())
    assert "flatten" not in plan


def test_all_parts_of_parity_bound_how_much_sets_differ(spark):
    rng = random.Random(6)
    rows = [(sorted(rng.sample(range(600), rng.randint(0, 25))), sorted(rng.sample(range(600), rng.randint(0, 25)))) for _ in range(200)]
    t = spark.createDataFrame(rows, "a array<long>, b array<long>")
    bits = sum((F.bit_count(en.parity(F.col("a"), i, 4).bitwiseXOR(en.parity(F.col("b"), i, 4))) for i in range(4)), F.lit(0))
    got = t.withColumn("bits", bits).collect()
    assert all(r["bits"] <= len(set(r["a"]) ^ set(r["b"])) for r in got)
    assert sum(r["bits"] for r in got) > 0.8 * sum(len(set(r["a"]) ^ set(r["b"])) for r in got)  # 64 bits tell less


@pytest.mark.parametrize("measure", ["jaccard", "cosine"])
@pytest.mark.parametrize("share", [1, 2, 3])
def test_places_bound_pairs_where_they_meet(spark, share, measure):
    """what is left of two sets is compared in the join on keys too, and no pair is lost by it."""
    rng = random.Random(share)
    sets = {i: set(rng.sample(range(24), rng.randint(1, 14))) for i in range(150)}
    toks = spark.createDataFrame([(i, t) for i, s in sets.items() for t in s], "id long, tok long")
    df = en.set_join(toks, 0.5, measure=measure, share=share)
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert any("SortMergeJoin [key" in x and "least(most" in x for x in plan.splitlines())
    alike = lambda a, b: len(a & b) / (len(a | b) if measure == "jaccard" else (len(a) * len(b)) ** 0.5)
    want = {(i, j) for i in sets for j in sets if i < j and round(alike(sets[i], sets[j]), 9) >= 0.5}
    got = [(r["l"], r["r"]) for r in df.collect()]
    assert len(got) == len(want) and set(got) == want


RECORD_QUERIES = (
    "bootstrap_bins", "calibration_bins", "candidate_band", "candidate_pairs", "candidate_pairs_incremental", "candidate_quality", "consolidation_redo", "label_prefix_stop", "learned_cutoffs", "learned_from_answers", "nb_attribute_information",
    "nb_distributions", "nb_distributions_by_category", "nb_posterior", "reclassified_pairs", "record_category_assign", "record_category_cohesion", "record_category_count", "record_cluster_quality", "record_clusters", "rules_ablation",
)


def test_records_and_pairs_are_never_broadcast(spark, sf_dir, monkeypatch):
    """F2 to F22: in all that these queries run, only tables of rules (by attribute, bin, category) are sent to the driver for a join."""
    plans, real = [], state._saved
    plan = lambda df: plans.append((name, df._jdf.queryExecution().executedPlan().toString()))
    monkeypatch.setattr(state, "_saved", lambda df, label: (plan(df), real(df, label))[1])
    state.forget()
    for name in RECORD_QUERIES:
        plan(catalogue.queries()[name](spark, sf_dir))
    keys = [(n, k) for n, p in plans for k in re.findall(r"BroadcastHashJoin \[([^\]]*)\]", p)]
    assert keys
    assert not [(n, k) for n, k in keys if not set(re.findall(r"(\w+)#", k)) <= {"attr", "bin", "category"}]


def test_level1_and_full_join_see_the_whole_tables(spark, sf_dir):
    got = catalogue.queries()["level1_sequential"](spark, sf_dir).collect()
    ids = {r[0] for r in fx.run(spark, sf_dir, f"SELECT attr_id FROM ({fx.ATTRIBUTES}) a").collect()}
    assert len(got) == len(ids)
    assert {r["id"] for r in got} == ids
    assert {r["canonical"] for r in got} < ids
    keys = {r["k"] for r in catalogue.queries()["op_join_full"](spark, sf_dir).collect()}
    assert {r["c_custkey"] for r in spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey").collect()} <= keys


# ---------------------------------------------------------------- keys without a SQL twin


def test_theta_sketches_are_near_the_exact_overlap(spark, sf_dir):
    left, right = mt.sides(spark, sf_dir, "values")
    exact = {(r["left"], r["right"]): r["score"] for r in mt.value_jaccard(left, right).collect()}
    got = {(r["left"], r["right"]): r["score"] for r in catalogue.queries()["match_value_theta"](spark, sf_dir).collect()}
    assert got
    assert all(abs(s - exact.get(k, 0.0)) < 0.03 for k, s in got.items())


def test_frequent_pairs_are_counted_pairs(spark, sf_dir):
    q = catalogue.queries()
    pairs = {f"{r['a']},{r['b']}": r["support"] for r in q["template_pair_support"](spark, sf_dir).collect()}
    sets = {r["items"]: r["freq"] for r in q["template_fpgrowth"](spark, sf_dir).collect()}
    assert {k for k in sets if k.count(",") == 1} <= set(pairs)
    assert all(pairs[k] == n for k, n in sets.items() if k.count(",") == 1)
    for k, n in sets.items():  # a set is no more frequent than its parts
        items = k.split(",")
        assert all(n <= pairs[f"{a},{b}"] for a, b in itertools.combinations(items, 2))


def test_soundex_codes(spark):
    names = [("Robert", "Rupert", 1.0), ("Robert", "Rubin", 0.0), ("Ashcraft", "Ashcroft", 1.0), ("Tymczak", "Pfister", 0.0), (None, "a", None)]
    got = spark.createDataFrame([(a, b) for a, b, _ in names], "a string, b string").select(sm.sim_soundex(F.col("a"), F.col("b")).alias("s")).collect()
    assert [r["s"] for r in got] == [s for *_, s in names]


def test_categories_by_k_means(spark):
    rng = random.Random(4)
    centre = [[1.0, 0.1, 0.0], [0.0, 1.0, 0.1], [0.1, 0.0, 1.0]]
    v = spark.createDataFrame([(i, [x + rng.uniform(-0.05, 0.05) for x in centre[i % 3]]) for i in range(300)], "id long, v array<double>")
    c = en.learn_categories(v, 3)
    got = {r["id"]: r["category"] for r in en.assign_categories(v, c).collect()}
    assert len({(i % 3, k) for i, k in got.items()}) == 3
    pairs = spark.createDataFrame([(i, i + 3) for i in range(0, 290, 7)], "l long, r long")
    chosen = {r["k"]: (r["together"] == r["pairs"], r["chosen"]) for r in en.choose_k(v, pairs, (2, 3, 60)).collect()}
    assert chosen[3] == (True, True)
    assert not chosen[60][0]
    assert en.choose_k(v, pairs, (1, 3)).count() == 2


def test_categories_are_split_merged_and_added(spark):
    tight, wide = [[1.0, 0.01 * i, 0.0] for i in range(5)], [[0.0, 1.0, 0.0], [0.0, 0.0, 1.0]]
    rows = [(i, x) for i, x in enumerate(tight * 4 + wide * 10)]
    v = spark.createDataFrame(rows, "id long, v array<double>")
    two = spark.createDataFrame([(0, [1.0, 0.0, 0.0]), (1, [1.0, 0.02, 0.0]), (2, [0.0, 1.0, 1.0])], "category int, centroid array<double>")
    got = en.maintain_categories(v, two, split_factor=2.0, merge_below=0.05, far=0.9)
    assert got.count() == 3  # two near ones are one, the wide one is two
    assert en.radii(en.assign_categories(v, got)).agg(F.max("radius")).first()[0] < 0.01
    far = spark.createDataFrame([(0, [1.0, 0.0, 0.0])], "category int, centroid array<double>")
    assert en.maintain_categories(v.where("id < 21"), far, far=0.9, split_factor=100.0).count() == 2


def test_minhash_pairs_are_near_and_most_are_found(spark, sf_dir):
    q = catalogue.queries()
    exact = {(int(r["l"]), int(r["r"])) for r in q["similarity_join_docs"](spark, sf_dir).collect()}
    got = {(r["l"], r["r"]): r["dist"] for r in q["baseline_minhash_lsh"](spark, sf_dir).collect()}
    assert all(0 <= x <= 0.5 for x in got.values())
    assert len(exact & set(got)) >= 0.9 * len(exact)


def test_sketches_are_near_exact_aggregates(spark, sf_dir):
    got = {r["l_returnflag"]: r for r in catalogue.queries()["op_agg_approx"](spark, sf_dir).collect()}
    t = spark.read.parquet(f"{sf_dir}/lineitem.parquet").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("n"), F.percentile("l_extendedprice", 0.45).alias("lo"), F.percentile("l_extendedprice", 0.55).alias("hi"))
    for r in t.collect():
        assert abs(got[r["l_returnflag"]]["parts"] - r["n"]) <= 0.15 * r["n"]
        assert r["lo"] <= got[r["l_returnflag"]]["median_price"] <= r["hi"]


def test_clusters_with_bridges_differ_from_the_closure(spark):
    """Three cliques in a row: one bridge is no strength, many edges are."""
    a, b, c = range(4), range(4, 8), range(8, 12)
    inner = [p for g in (a, b, c) for p in itertools.combinations(g, 2)]
    bridges = [(3, 4)]
    dense = [(x, y) for x in b for y in c if (x + y) % 4]
    pairs = [*inner, *bridges, *dense]
    label = {r["record_id"]: r["cluster"] for r in en.strength_clusters(_nodes(spark, 12), _edges(spark, pairs), 0.5).collect()}
    groups = {}
    for k, v in label.items():
        groups.setdefault(v, set()).add(int(k[1:]))
    assert len(groups) >= 2
    for x, y in itertools.combinations(groups.values(), 2):
        assert sum((p in x) != (p in y) and (q in x) != (q in y) and (p in x) != (q in x) and {p, q} <= x | y for p, q in pairs) <= 0.5 * len(x) * len(y)
    low = {r["cluster"] for r in en.strength_clusters(_nodes(spark, 12), _edges(spark, pairs), 0.01).collect()}
    assert len(low) == 1


def test_record_clusters_leave_no_strength(spark, sf_dir):
    q = catalogue.queries()
    label = {r["record_id"]: r["cluster"] for r in q["record_clusters"](spark, sf_dir).collect()}
    size = Counter(label.values())
    edges = q["nb_posterior"](spark, sf_dir).where("posterior >= 0.5").collect()
    cross = Counter(tuple(sorted((label[r["l"]], label[r["r"]]))) for r in edges if label[r["l"]] != label[r["r"]])
    assert all(n <= 0.5 * size[a] * size[b] for (a, b), n in cross.items())


# ---------------------------------------------------------------- rules, candidates, learning


def test_back_off_to_common_rules(spark):
    rows = [(f"l{i}", f"r{i}", "x", i % 10, i % 2 == 0, 0 if i < 60 else 1) for i in range(70)]
    train = spark.createDataFrame(rows, "l string, r string, attr string, bin int, is_dup boolean, category int")
    dist = en.learn_distributions(train)
    cats = spark.createDataFrame([(0,), (1,), (2,)], "category int")
    got = {(r["category"], r["bin"]): (r["p_dup"], r["p_non"]) for r in en.back_off(train, dist, cats, least=20).collect()}
    common = {r["bin"]: (r["p_dup"], r["p_non"]) for r in dist.collect()}
    own = {r["bin"]: (r["p_dup"], r["p_non"]) for r in en.learn_distributions(train.where("category = 0")).collect()}
    assert len(got) == 36
    assert all(got[0, b] == own[b] and got[1, b] == common[b] == got[2, b] for b in common)


def test_useless_attributes_are_neglected(spark):
    rows = [(f"l{i}", f"r{i}", "good", 9 if i % 2 else 0, bool(i % 2)) for i in range(40)] + [(f"l{i}", f"r{i}", "same", i // 2 % 10, bool(i % 2)) for i in range(40)]
    dist = en.learn_distributions(spark.createDataFrame(rows, "l string, r string, attr string, bin int, is_dup boolean"))
    assert {r["attr"] for r in en.select_attributes(dist).collect()} == {"good"}


def test_cutoffs_keep_the_asked_recall(spark):
    rows = [(f"l{i}", f"r{i}", "x", 5 + i % 5, True) for i in range(50)] + [(f"m{i}", f"s{i}", "x", i % 6, False) for i in range(60)] + [("n", "t", "x", -2, True)]
    train = spark.createDataFrame(rows, "l string, r string, attr string, bin int, is_dup boolean")
    cut = lambda recall, leak: [(r["threshold"], r["recall"]) for r in en.learn_cutoffs(train, recall, leak).collect()]
    assert cut(1.0, 0.2) == [(0.5, 1.0)]
    assert cut(0.8, 0.2) == [(0.6, pytest.approx(0.8))]
    assert cut(1.0, 0.1) == []


def test_candidates_hold_the_duplicates(spark, sf_dir):
    r = catalogue.queries()["candidate_quality"](spark, sf_dir).first()
    assert r["duplicates"] >= 0.95 * r["all_duplicates"]
    assert r["candidates"] < 0.05 * r["all_pairs"]


def test_asking_pays(spark):
    """Names that recur are asked about once; what is known at the start is not asked at all."""
    names = [(f"s{i}.{n}", n, f"s{i}") for i in range(6) for n in ("name", "address", f"odd{i}")]
    n = spark.createDataFrame(names, "id string, name string, site string")
    truth = n.select("id", F.when(F.col("name").startswith("odd"), F.col("id")).otherwise(F.col("name")).alias("canon"))
    seeds = {"cold": n.select("id").limit(0), "known": n.where("site = 's0'").select("id")}
    got = {(r["mode"], r["site"]): r["questions"] for r in sc.train_by_asking(n, truth, [f"s{i}" for i in range(6)], seeds, 0.9).collect()}
    assert got["cold", "s0"] == 3
    assert all(got[m, f"s{i}"] == 1 for m in seeds for i in range(1, 6))
    assert ("known", "s0") not in got


def test_bottom_up_with_synonyms(spark):
    n = spark.createDataFrame([("a.price", "price", "a"), ("b.amount", "amount", "b"), ("b.name", "name", "b")], "id string, name string, site string")
    syn = spark.createDataFrame([("price", "amount")], "narrow string, broad string")
    plain = {r["id"]: r["canonical"] for r in sc.bottom_up(n, ["a", "b"], 0.9).collect()}
    wide = {r["id"]: r["canonical"] for r in sc.bottom_up(n, ["a", "b"], 0.9, syn).collect()}
    assert plain["b.amount"] == "b.amount"
    assert wide == {"a.price": "a.price", "b.amount": "a.price", "b.name": "b.name"}


def test_agreement_of_groupings_is_brute_force(spark):
    rng = random.Random(6)
    x, y = ({i: rng.randint(0, 4) for i in range(40)} for _ in range(2))
    df = lambda g: spark.createDataFrame([(i, str(k)) for i, k in g.items()], "id long, g string")
    r = sc.rand_agreement(df(x), df(y)).first()
    want = [sum(f(i, j) for i, j in itertools.combinations(range(40), 2)) for f in (lambda i, j: x[i] == x[j] and y[i] == y[j], lambda i, j: x[i] == x[j], lambda i, j: y[i] == y[j])]
    assert [r["both"], r["first"], r["second"]] == want


def test_cascade_scores_survivors_only(spark):
    left = spark.createDataFrame([("a", "1"), ("a", "2"), ("b", "1")], "id string, value string")
    right = spark.createDataFrame([("x", "1"), ("y", "2")], "id string, value string")
    every = {(r["left"], r["right"]): r["score"] for r in mt.value_jaccard(left, right).collect()}
    some = spark.createDataFrame([("a", "y"), ("b", "y")], "left string, right string")
    assert {(r["left"], r["right"]): r["score"] for r in mt.value_jaccard(left, right, some).collect()} == {("a", "y"): every["a", "y"]}


def test_registries_keep_every_version(spark, tmp_path):
    c = Catalog(spark, str(tmp_path))
    df = lambda *x: spark.createDataFrame(list(x), "narrow string, broad string")
    c.assign("ann", "curator")
    v1 = c.register("synonym", "money", df(("price", "amount"), ("cost", "amount")), "ann")
    c.register("synonym", "money", df(("price", "sum")), "ann")
    c.register("synonym", "place", df(("town", "city")), "ann")
    read = lambda v=None: {(r["name"], r["narrow"], r["broad"]) for r in c.registered("synonym", v).collect()}
    assert read() == {("money", "price", "sum"), ("place", "town", "city")}
    assert read(v1) == {("money", "price", "amount"), ("money", "cost", "amount")}
    with pytest.raises(ValueError, match="columns"):
        c.register("class", "party", df(("a", "b")), "ann")
    with pytest.raises(PermissionError):
        c.register("synonym", "x", df(), "bob")


def test_budgets_and_capacities(spark):
    tasks = spark.createDataFrame([(i, "en" if i < 6 else "de") for i in range(8)], "task_id long, domain string")
    plans = spark.createDataFrame([("en", 4)], "domain string, cost int")
    got = {r["task_id"]: r["funded"] for r in ex.allocate(tasks, plans, 13).collect()}
    assert got == {i: i < 3 for i in range(8)}
    rev = spark.createDataFrame([("en", 1, True), ("en", 2, True), ("en", 3, False), ("de", 1, False)], "domain string, reviewer_id long, available boolean")
    a = ex.assign_limited(tasks, rev, 2, 4).collect()
    load = Counter(r["reviewer_id"] for r in a if r["reviewer_id"] is not None)
    assert load == {1: 4, 2: 4}
    for t in range(4):
        assert {r["reviewer_id"] for r in a if r["task_id"] == t} == {1, 2}
    assert all(r["reviewer_id"] is None for r in a if r["task_id"] >= 4)


def test_mixed_panels_by_all_answers(spark):
    c = spark.createDataFrame([("en", 1, 3, 0.9, 8), ("en", 3, 3, 0.6, 2)], "domain string, class_no int, n long, min_rating double, price int")
    odds = lambda p: math.log(p / (1 - p))
    for r in ex.forecast_mixed(c, 2).collect():
        ratings, want = [0.9] * r["k1"] + [0.6] * r["k2"], 0.0
        for right in itertools.product((True, False), repeat=len(ratings)):
            p = math.prod(x if ok else 1 - x for x, ok in zip(ratings, right, strict=True))
            vote = round(sum(odds(x) if ok else -odds(x) for x, ok in zip(ratings, right, strict=True)), 9)
            want += p * (1.0 if vote > 0 else 0.5 if vote == 0 else 0.0)
        assert r["quality"] == pytest.approx(want)
        assert r["cost"] == 8 * r["k1"] + 2 * r["k2"]


def test_requirements(spark, sf_dir):
    """Mostly automatic; unharmed by missing values; told by tables, not code; a new source costs only its own pairs."""
    q = catalogue.queries()
    assert q["human_effort_saved"](spark, sf_dir).first()["saved"] >= 0.5
    assert q["candidate_quality"](spark, sf_dir).first()["duplicates"] > 0  # one name, phone and balance in eight are missing
    new = {(r["l"], r["r"]) for r in q["candidate_pairs_incremental"](spark, sf_dir).collect()}
    assert new <= {(r["l"], r["r"]) for r in q["candidate_pairs"](spark, sf_dir).collect()}


def _some_customers(spark, sf_dir, folder, cond):
    """The given tables with some customers only."""
    for t in ("customer", "supplier", "part", "orders", "lineitem", "events", "nation"):
        df = spark.read.parquet(f"{sf_dir}/{t}.parquet")
        (df.where(cond) if t == "customer" else df).write.parquet(f"{folder}/{t}.parquet")
    return str(folder)


def test_names_are_of_attributes_that_the_tables_hold(spark, sf_dir, tmp_path):
    """F26, F31, F32: a site without rows has no attributes."""
    q, d = catalogue.queries(), _some_customers(spark, sf_dir, tmp_path, "c_custkey % 8 <> 1")
    for name in ("match_name_trigram", "match_name_sharded"):
        assert any(r["left"].startswith("customer1.") for r in q[name](spark, sf_dir).collect())
        left = {r["left"] for r in q[name](spark, d).collect()}
        assert left and not any(x.startswith("customer1.") for x in left)
    assert q["grouping_agreement"](spark, d).first() != q["grouping_agreement"](spark, sf_dir).first()


def test_estimated_quality_follows_the_records(spark, sf_dir, tmp_path):
    """F25."""
    q, d = catalogue.queries()["estimated_quality"], _some_customers(spark, sf_dir, tmp_path, "c_custkey % 2 = 0")
    a, b = q(spark, sf_dir).first(), q(spark, d).first()
    assert a["total"] > b["total"] > 0


def test_key_value_source_reads_customers(spark, tmp_path):
    """blanks, nulls and a value with the mark in it."""
    rows = [(1, " Ada ", "x"), (2, None, "a = b"), (3, None, None)]
    spark.createDataFrame(rows, "c_custkey long, c_name string, c_mktsegment string").repartition(2).write.parquet(str(tmp_path / "customer.parquet"))
    got = sorted(tuple(r) for r in catalogue.queries()["op_datasource_kv"](spark, str(tmp_path)).collect())
    assert got == [("1", "name", "Ada"), ("1", "segment", "x"), ("2", "segment", "a = b")]


def test_gram_sets_are_brute_force(spark):
    names = ["", "a", "Ab-c_d", "aaaaaa", "x.y z", "Größe 🙂🙂 é", None, "lotmirlotmir"]
    got = spark.createDataFrame([(i, n) for i, n in enumerate(names)], "i int, n string").select("n", gram_set(F.col("n")).alias("g")).collect()
    for r in got:
        if r["n"] is None:
            assert r["g"] is None
            continue
        s = "  " + r["n"].lower().translate(str.maketrans("_-.", "   ")) + " "
        want = {ord(s[i]) | ord(s[i + 1]) << 21 | ord(s[i + 2]) << 42 for i in range(len(s) - 2)}
        assert len(r["g"]) == len(want)
        assert {x % 2**64 for x in r["g"]} == want


def test_grams_are_made_of_records_not_of_pairs(spark):
    """F3, F5 to F22: similarities of pairs are those of the values themselves, but grams are made below the join."""
    rows = [("a", "Lotmir-Vole", "12 345"), ("b", "lotmir  vole", "12-345"), ("c", None, "9"), ("d", "", None), ("e", "🙂 ok", "９")]
    r = spark.createDataFrame(rows, "record_id string, name string, phone string")
    pairs = r.select(F.col("record_id").alias("l")).crossJoin(r.select(F.col("record_id").alias("r"))).where("l < r")
    sims = {"name": sm.sim_trigram, "phone": sm.sim_exact}
    df = en.pair_similarities(pairs, r, sims)
    both = pairs.join(r.withColumnsRenamed({"record_id": "l", "name": "na", "phone": "pa"}), "l").join(r.withColumnsRenamed({"record_id": "r", "name": "nb", "phone": "pb"}), "r")
    want = {}
    for x in both.select("l", "r", F.round(sm.sim_trigram(F.col("na"), F.col("nb")), 9).alias("name"), sm.sim_exact(F.col("pa"), F.col("pb")).alias("phone"), "na", "nb", "pa", "pb").collect():
        for c, p, q in (("name", "na", "nb"), ("phone", "pa", "pb")):
            missing = (x[p] is None) + (x[q] is None)
            want[x["l"], x["r"], c] = (x[c], {1: -2, 2: -1}[missing] if missing else min(int(x[c] * 10), 9))
    assert {(x["l"], x["r"], x["attr"]): (x["sim"], x["bin"]) for x in df.collect()} == want
    compared = [x for x in df._jdf.queryExecution().executedPlan().toString().splitlines() if "array_intersect" in x]
    assert compared
    assert not [x for x in compared if "translate(" in x or "regexp_replace" in x]


def test_block_similarities_are_those_of_pairs(spark, sf_dir, monkeypatch):
    """records' features read from files by block: the same rows as the joins give, repeated pairs once; and no pair that can be shown is left out."""
    r = eq.records(spark, sf_dir).unionByName(spark.createDataFrame([("x1", 1, "s0", "", "🙂 ok", "9", 3, 0.0), ("x2", 2, "s0", "Abc-d", None, None, None, 0.0)], eq.records(spark, sf_dir).schema))
    ids = [x[0] for x in r.select("record_id").orderBy("record_id").collect()]
    rng = random.Random(8)
    rows = [tuple(sorted(rng.sample(ids, 2))) for _ in range(4000)] + [("x1", "x2"), ("a1", "x1"), ("a1", "no record")]
    pairs = spark.createDataFrame(rows + rows[:50], "l string, r string")
    want = en.pair_similarities(pairs.distinct(), r, eq.SIMS)
    key = lambda df: sorted((x["l"], x["r"], x["attr"], -1.0 if x["sim"] is None else x["sim"], x["bin"]) for x in df.collect())
    monkeypatch.setattr(en, "RECORDS", 30)
    features = state.saved(en.record_features(r, eq.SIMS, r.count()), "features")
    assert key(en.block_similarities(pairs, features, eq.SIMS)) == key(want)
    few = en.block_similarities(pairs, features, eq.SIMS, lowest=2, seed="b")
    assert few.count() < want.count()
    assert key(en.bootstrap_bins(few, 2, "b")) == key(en.bootstrap_bins(want, 2, "b"))


def test_halves_are_rounded_up_as_decimals(spark):
    from tessella.operators.pair_kernel import rounded

    x = [0.9999953125, 1 - 0.01 / 6400, 0.7, 2 / 3, 0.123456789499999, 0.0, 1.0, 1 - 3 * 0.01 / 6400]
    got = [v[0] for v in spark.createDataFrame([(i, v) for i, v in enumerate(x)], "i int, x double").orderBy("i").select(F.round("x", 9)).collect()]
    assert rounded(np.array(x)).tolist() == got


def test_joins_of_records_are_planned_one_by_one(spark, sf_dir, monkeypatch):
    """F3, F5 to F22: what is made of similar names and addresses reads them as tables: the driver never holds both joins and all that follows as one plan."""
    plans, real = {}, state._saved
    monkeypatch.setattr(state, "_saved", lambda df, label: (plans.update({label: df._jdf.queryExecution().executedPlan().toString()}), real(df, label))[1])
    state.forget()
    eq.candidates(spark, sf_dir)
    joins = {k: n for k, p in plans.items() if (n := len(re.findall(r"SortMergeJoin \[(?:cat#\w+, )?key#", p)))}
    assert {k for k, n in joins.items() if n == 1} >= {"similar-name", "similar-address"}
    assert not {"loose-sims", "train", "candidates"} & set(joins)


def test_answers_are_learned_from_once(spark, sf_dir):
    """the rules after the answers are a small table; their making was thrice in the plan of what uses them."""
    assert "is_dup" not in catalogue.queries()["learned_from_answers"](spark, sf_dir)._jdf.queryExecution().executedPlan().toString()

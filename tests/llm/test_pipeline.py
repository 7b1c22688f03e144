"""The stages of the pipeline against brute force, each on its predecessor's rows."""

import re

from pyspark.sql import functions as F

import corpus_pipeline as cp
from tessella.llm import mixing
from tests.llm.test_operators import brute_components, low, shingle_sets

WIDE = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
D = "/root/testdata/sf0.001"


def test_stages(spark):
    docs = spark.read.parquet(f"{D}/documents.parquet")
    names = [n for n, _ in cp.STAGES]
    assert names == ["quality", "near-duplicates", "benchmark-leaks", "source-mix", "token-files"]
    kept = {}
    for name, stage in cp.STAGES:
        out = cp.saved(stage(spark, docs, D), f"test-{name}")
        if name != "token-files":
            assert out.columns == docs.columns
        kept[name] = (docs, out)
        docs = out
    ids = lambda df: sorted(r["doc_id"] for r in df.select("doc_id").collect())
    before, after = kept["quality"]
    good = {r["doc_id"] for r in spark.read.parquet(f"{D}/labels.parquet").where("quality = 1").collect()}
    assert len(good - set(ids(after))) <= 0.05 * len(good)
    before, after = kept["near-duplicates"]
    comp = brute_components(shingle_sets({r["doc_id"]: r["text"] for r in before.collect()}))
    assert ids(after) == sorted(i for i, c in comp.items() if i == c)
    before, after = kept["benchmark-leaks"]
    win = set()
    for r in spark.read.parquet(f"{D}/benchmark.parquet").collect():
        w = WIDE.findall(low(r["text"]))
        n = min(10, len(w))
        win |= {tuple(w[a : a + n]) for a in range(len(w) - n + 1) if n}
    sizes = {len(x) for x in win}
    clean = []
    for r in before.collect():
        w = WIDE.findall(low(r["text"]))
        if not any(tuple(w[a : a + n]) in win for n in sizes for a in range(len(w) - n + 1)):
            clean.append(r["doc_id"])
    assert ids(after) == sorted(clean)
    before, after = kept["source-mix"]
    assert set(ids(after)) <= set(ids(before))
    assert max(ids(after).count(i) for i in set(ids(after))) <= 3
    before, after = kept["token-files"]
    assert ids(before) == ids(after)


def test_source_mix_keeps_each_sources_words(spark):
    size = F.size(F.expr("filter(split(text, '[ \\t-\\r]+'), w -> w <> '')"))
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    # a hot source below its size, some documents without source, and an id of two sources
    docs = docs.withColumn("source", F.when(F.col("doc_id") % 3 == 0, "hot").when(F.col("doc_id") % 50 == 1, None).otherwise(F.col("source")))
    docs = cp.saved(docs.union(docs.where("doc_id = 3").withColumn("source", F.lit("src1"))), "test-mix")
    key = F.coalesce("source", F.lit("~"))
    plan = mixing.mix_sources(docs.select(F.struct("doc_id", "source").alias("doc_id"), "source", "text"))
    want = {r["k"]: r["t"] for r in plan.groupBy(F.coalesce("doc_id.source", F.lit("~")).alias("k")).agg(F.first("target").alias("t")).collect()}
    got = {r["k"]: r for r in cp.mix(spark, docs, "").groupBy(key.alias("k")).agg(F.sum(size).alias("n")).collect()}
    longest = {r["k"]: r["n"] for r in docs.groupBy(key.alias("k")).agg(F.max(size).alias("n")).collect()}
    assert set(got) == set(want)
    for k, t in want.items():
        assert abs(got[k]["n"] - t) <= longest[k] + 128, k


def test_odd_rows_and_names(spark, tmp_path):
    """Nulls in any column, repeated ids and rows, empty and long texts, and columns named as the stages' own."""
    read = lambda t: spark.read.parquet(f"{D}/{t}.parquet")
    leak = " ".join(WIDE.findall(low(next(r["text"] for r in read("benchmark").collect() if len(WIDE.findall(r["text"] or "")) >= 10)))[:10])
    good = read("documents").join(read("labels").where("quality = 1 and toxic = 0").select("doc_id"), "doc_id", "left_semi").orderBy("doc_id").limit(6).collect()
    a, b, c, d = (r["text"] for r in good[:4])
    rows = [(10, a, "en", "s1"), (10, a, "en", "s1"), (9, a, "en", "s2"), (None, a, "en", "s1"), (8, b, None, None), (8, c, "en", "s1"), (None, d, "en", "s1"), (7, None, "en", "s1"), (6, "", "en", None), (5, f"{b} {leak}", "en", "s2"), (None, leak, "en", "s1"), (4, f"{c} " * 300, "en", "s1")]
    docs = spark.createDataFrame([(*r, len(r[1] or ""), "x", 1, "k", 2, 3.0, "t") for r in rows], "doc_id long, text string, lang string, source string, n_chars long, Score string, row int, `_key` string, copies int, predicted double, component_id string")
    docs = cp.saved(docs.union(docs.limit(0)), "test-odd")
    n = {}
    for name, stage in cp.STAGES:
        before, docs = docs, cp.saved(stage(spark, docs, D), f"test-odd-{name}")
        if name != "token-files":
            assert docs.columns == before.columns
        n[name] = docs.collect()
    kept = {(r["doc_id"], r["text"]) for r in n["quality"]}
    assert kept <= {(r[0], r[1]) for r in rows}
    assert {(10, a), (9, a), (None, a), (8, b), (8, c), (None, d)} <= kept
    assert sum(r["doc_id"] == 10 for r in n["quality"]) == 2
    once = [(r["doc_id"], r["text"]) for r in n["near-duplicates"]]
    assert [i for i, t in once if t == a] == [9]
    whole = sorted({(r["doc_id"] is None, r["doc_id"] or 0, r["text"]) for r in n["quality"]}, key=repr)
    comp = brute_components(shingle_sets({i: t for i, (*_, t) in enumerate(whole)}))
    for g in set(comp.values()):
        ids = [whole[i][:2] for i in comp if comp[i] == g]
        assert [(i is None, i or 0) for i, t in once if (i is None, i or 0, t) in {whole[j] for j in comp if comp[j] == g}] == [min(ids)]
    assert len(once) == len(set(once))
    clean = [(r["doc_id"], r["text"]) for r in n["benchmark-leaks"]]
    assert set(clean) == {(i, t) for i, t in once if leak not in " ".join(WIDE.findall(low(t or "")))}
    assert {(r["doc_id"], r["text"]) for r in n["source-mix"]} <= set(clean)
    assert any(r["doc_id"] is None for r in n["source-mix"])
    assert sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in n["token-files"]) == sorted((r["doc_id"] is None, r["doc_id"] or 0) for r in n["source-mix"])


def test_empty_table(spark):
    docs = cp.saved(spark.read.parquet(f"{D}/documents.parquet").limit(0), "test-empty")
    for name, stage in cp.STAGES:
        docs = cp.saved(stage(spark, docs, D), f"test-empty-{name}")
        assert docs.count() == 0

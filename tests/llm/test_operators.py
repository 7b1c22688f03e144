"""The ten operators against brute force, exact round trips or held-out accuracy, with odd rows in every table."""

import hashlib
import io
import math
import random
import re
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from tessella.llm import decontaminate, jaccard, licenses, media, mixing, ngram_trie, quality, token_files, toxicity, warc
from tessella.llm._graph import components
from tessella.llm._store import saved
from tessella.llm.elias_fano import EliasFano

SPACE = re.compile(r"[^\x20\x09-\x0D]+")
WIDE = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def low(t):
    return "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")


def texts(seed=1):
    """Copies, near copies, shared passages, nulls, empty, blank, one-word, very long and odd rows."""
    rng = random.Random(seed)
    word = lambda: "".join(rng.choice("abcdeé") for _ in range(rng.randint(1, 4)))
    base = [" ".join(word() for _ in range(rng.randint(1, 90))) for _ in range(40)]
    out = list(base)
    for t in base[:12]:
        w = t.split(" ")
        w[rng.randrange(len(w))] = "changed"
        out.append(" ".join(w))
        out.append(t.upper())
    passage = " ".join(word() for _ in range(30))
    out += [f"{t} {passage}" for t in base[20:26]]
    out += [None, "", " \t\n", "one", "ONE", "four words are here", " ".join(word() for _ in range(30_000)), "é x\x1cy <|endoftext|> 'll don't", passage]
    return out


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, None if i % 9 == 0 else f"s{i % 4}", "x", i) for i, t in enumerate(texts())]
    return spark.createDataFrame(rows, "doc_id long, text string, source string, score string, n long").repartition(3)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], "doc_id long, text string, source string")


def plain():
    return dict(enumerate(texts()))


def rows(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


# ---------------------------------------------------------------- 1


@pytest.mark.parametrize("gz", [True, False])
def test_warc_round_trip(spark, gz):
    inner = warc.warc_record(99, "http://in.side", b"inner", None)
    pages = {1: "a", 2: "b", 3: "a", 4: None, 5: "", 6: inner.decode(), 7: "x" * 200_000, 8: "a", 9: "é"}
    df = spark.createDataFrame([(k, f"http://h/{k}\nq", v, "z") for k, v in pages.items()], "page_id long, url string, html string, uri string")
    arch = warc.write_archives(df, gzip_members=gz, archive_bytes=100_000)
    cand = warc.candidate_records(arch, segment=5_000)
    got = rows(warc.verified_records(cand), "page_id")
    assert set(got) == set(pages)
    if not gz:
        assert cand.count() > len(pages)  # the magic in page 6
    last = {}
    for k, v in pages.items():
        last[v or ""] = max(k, last.get(v or "", 0))
    for k, v in pages.items():
        raw = (v or "").encode()
        r = got[k]
        assert (r["payload_bytes"], r["payload_digest"]) == (len(raw), warc.base32_sha1(raw))
        assert (r["record_type"], r["refers_to"]) == (("response", None) if last[v or ""] == k else ("revisit", last[v or ""]))


def test_warc_empty(spark):
    df = spark.createDataFrame([], "page_id long, url string, html string")
    assert warc.verified_records(warc.candidate_records(warc.write_archives(df))).count() == 0


@pytest.mark.parametrize("gz", [True, False])
def test_warc_null_ids(spark, gz):
    pages = [(1, "a"), (None, "b"), (2, "c"), (None, "a"), (None, None)]
    df = spark.createDataFrame([(k, "u", v) for k, v in pages], "page_id long, url string, html string").coalesce(1)
    got = warc.verified_records(warc.candidate_records(warc.write_archives(df, gzip_members=gz))).collect()
    want = [(k, "response", len(v or "")) for k, v in pages]
    assert sorted([(r["page_id"], r["record_type"], r["payload_bytes"]) for r in got], key=repr) == sorted(want, key=repr)


def foreign(kind, i, block, version=b"1.1", more=b"", content=b"application/http"):
    return b"WARC/%s\r\nwarc-type:%s\r\nWARC-Record-ID: <urn:uuid:%s>\r\nContent-Type: %s\r\n%sContent-Length: %d\r\n\r\n" % (version, kind, i, content, more, len(block)) + block + b"\r\n\r\n"


FOREIGN = [
    foreign(b"warcinfo", b"a-1", b"software: x\r\n", content=b"application/warc-fields"),
    foreign(b"request", b"a-2", b"GET / HTTP/1.1"),
    foreign(b"response", b"a-3", b"HTTP/1.1 200 OK\r\n\r\nbody WARC/1.0\r\n", more=b"WARC-Payload-Digest: sha256:%s\r\n" % hashlib.sha256(b"body WARC/1.0\r\n").hexdigest().encode()),
    foreign(b"revisit", b"a-4", b"", more=b"WARC-Refers-To:\r\n <urn:uuid:a-3>\r\n", version=b"1.0"),
    foreign(b"resource", b"a-5", bytes(300_000), content=b"image/x"),
]


def archive(spark, folder, records, gz, tail=b""):
    data = b"".join(warc._member(r) if gz else r for r in records) + tail
    path = folder / ("x.warc.gz" if gz else "x.warc")
    path.write_bytes(data)
    return warc.candidate_records(saved(spark.createDataFrame([(str(path), len(data))], "uri string, n_bytes long"), "test-warc"), segment=1_000)


@pytest.mark.parametrize("gz", [True, False])
def test_warc_of_another_writer(spark, gz, tmp_path):
    got = warc.verified_records(archive(spark, tmp_path, FOREIGN, gz)).orderBy("offset").collect()
    assert [(r["record_id"], r["page_id"], r["record_type"], r["payload_bytes"], r["intact"]) for r in got] == [
        ("urn:uuid:a-1", None, "warcinfo", 13, None), ("urn:uuid:a-2", None, "request", 0, None), ("urn:uuid:a-3", None, "response", 15, True), ("urn:uuid:a-4", None, "revisit", None, None), ("urn:uuid:a-5", None, "resource", 300_000, None)]
    assert got[3]["refers_to_id"] == "urn:uuid:a-3"


@pytest.mark.parametrize("gz", [True, False])
def test_warc_broken_chains_raise(spark, gz, tmp_path):
    bad = FOREIGN[1].replace(b"Content-Length", b"Content-Size")
    wrong = FOREIGN[2].replace(b"body", b"BODY")
    two = [FOREIGN[0] + FOREIGN[1]] if gz else [FOREIGN[0], FOREIGN[1][:-1]]
    for records, tail, says in [([FOREIGN[0], bad, FOREIGN[2]], b"", "records end"), ([bad, FOREIGN[0]], b"", "no record"), (FOREIGN, b"tail", "records end"), ([wrong], b"", "digest"), (two, b"", "no record" if gz else "records end")]:
        with pytest.raises(Exception, match=says):
            warc.verified_records(archive(spark, tmp_path, records, gz, tail)).collect()


def test_pointer_jumping():
    off, suc = np.array([0, 10, 15, 20, 30]), np.array([10, 20, 30, 30, 40])
    assert warc.reached(off, suc).tolist() == [True, True, False, True, True]
    assert not warc.reached(np.array([5]), np.array([9])).any()


# ---------------------------------------------------------------- 2


def brute_scores(texts_by_id, held):
    """(tokens, known, base, score) of each text and the counts, by dictionaries of words."""
    tok = {i: [*SPACE.findall(low(t)), None] for i, t in texts_by_id.items()}
    c = Counter(w for i, ws in tok.items() if not held(i) for w in ws)
    n, v, c2, c3 = sum(c.values()), len(c), Counter(), Counter()
    for i, ws in tok.items():
        if not held(i):
            p = ["<", "<", *ws]
            c2.update(zip(p[1:], p[2:], strict=False))
            c3.update(zip(p, p[1:], p[2:], strict=False))
    out = {}
    for i, ws in tok.items():
        p, score = ["<", "<", *ws], 0.0
        for a, b, w in zip(p, p[1:], p[2:], strict=False):
            p2 = (c2[(b, w)] + 8 * (c[w] + 1) / (n + v + 1)) / ((c[None] if b == "<" else c[b]) + 8)
            score += math.log10((c3[(a, b, w)] + 4 * p2) / ((c[None] if a == b == "<" else c2[(a, b)]) + 4))
        out[i] = len(ws), sum(c[w] > 0 for w in ws), sum(math.log10((c[w] + 1) / (n + v + 1)) for w in ws), score
    return out, n


def common_words():
    """Texts in which some words, pairs and triples occur thousands of times."""
    rng = random.Random(3)
    return {i: " ".join(rng.choice(["of the", "the", f"w{rng.randint(0, 300)}", "A b c"]) for _ in range(rng.randint(0, 400))) for i in range(120)}


@pytest.mark.parametrize(("which", "options"), [(plain, {}), (common_words, {}), (common_words, {"block_bytes": 9_000, "shard_input": 3_000, "fan": 4}), (plain, {"block_bytes": 2_000, "shard_input": 4_000, "fan": 3})])
def test_language_model(spark, which, options):
    ts = which()
    df = saved(spark.createDataFrame(list(ts.items()), "doc_id long, text string").repartition(3), "test-lm")  # its size is known: several shards
    got = rows(ngram_trie.lm_scores(df, F.crc32(F.col("doc_id").cast("string")) % 7 == 2, **options))
    held = lambda i: zlib.crc32(str(i).encode()) % 7 == 2
    want, n = brute_scores(ts, held)
    assert set(got) == set(want)
    for i, (tokens, known, base, score) in want.items():
        r = got[i]
        assert (r["held_out"], r["n_tokens"], r["train_tokens"], r["n_known"]) == (held(i), tokens, n, known)
        assert r["base_score"] == pytest.approx(base)
        assert abs(r["score"] - score) <= tokens * 3e-4  # codes of 1/4000 of a decade, two of which may add up


def test_language_model_odd_ids(spark):
    df = spark.createDataFrame([(None, "a b"), ("x", "a b"), ("x", "a b"), ("y", None)], "`my id` string, text string").withColumn("score", F.lit("z")).withColumn("block", F.lit(1))
    got = ngram_trie.lm_scores(df, F.crc32(F.col("my id")) % 7 == 100, id_col="my id").collect()
    assert sorted((r["my id"] or "", r["held_out"], r["n_tokens"], r["train_tokens"]) for r in got) == [("", True, 3, 7), ("x", False, 3, 7), ("x", False, 3, 7), ("y", False, 1, 7)]


def question(counts):
    """The added-up question of {(u, v): {w: count}}; a context's count is its successors' sum, u's that of its pairs."""
    keys = sorted(counts)
    place = np.array([(u << 32) | v for u, v in keys], np.uint64)
    total = {k: sum(counts[k].values()) for k in keys}
    cu = np.array([sum(n for (a, _), n in total.items() if a == u) for u, _ in keys])
    kids = [(i, w, c) for i, k in enumerate(keys) for w, c in sorted(counts[k].items())]
    of, w, c = (np.array(x) for x in zip(*kids, strict=True))
    return ngram_trie.Grams(place, np.zeros(len(keys), np.uint8), cu, np.array([total[k] for k in keys]), of, w.astype(np.uint64), c)


def test_trie_distributions_add_up():
    rng = random.Random(1)
    counts = {(u, v): {w: rng.randint(1, 5_000) for w in rng.sample(range(1, 400), rng.randint(1, 200))} for u in range(1, 12) for v in rng.sample(range(1, 400), 20)}
    q = question(counts)
    trie = ngram_trie.NgramTrie(np.frombuffer(ngram_trie.NgramTrie.build(q, 8, 4), np.uint8))
    g2, a2, g3, a3 = (ngram_trie.CODEBOOK[x] for x in trie.lookup(q))
    for sums, rest in ((np.bincount(q.ctx, a2), g2), (np.bincount(q.of, a3), g3)):
        assert (np.abs(sums + rest - 1) < 3e-4).all()  # the lower order adds up to 1 and is weighted by the rest
    assert (trie.level1.n, trie.level2.n, trie.level3.n) == (11, len(counts), sum(map(len, counts.values())))


def test_trie_lookup_is_relative_to_the_context():
    q = question({(1, 5): {3: 2, 8: 70}, (1, 9): {3: 1}, (7, 5): {4: 900}})
    trie = ngram_trie.NgramTrie(np.frombuffer(ngram_trie.NgramTrie.build(q, 8, 4), np.uint8))
    ask = question({(1, 5): {3: 1, 4: 1}, (1, 6): {3: 1}, (2, 5): {3: 1}, (7, 5): {3: 1, 4: 1}, (7, 9): {3: 1}})
    g2, a2, g3, a3 = (ngram_trie.CODEBOOK[x] for x in trie.lookup(ask))
    near = lambda x: pytest.approx(x, rel=4e-4)
    assert g2.tolist() == near([8 / 81, 0, 8 / 908])
    assert a2.tolist() == near([72 / 81, 0, 0, 900 / 908, 0])
    assert g3.tolist() == near([4 / 76, 0, 0, 4 / 904, 0])
    assert a3.tolist() == near([2 / 76, 0, 0, 0, 0, 900 / 904, 0])


def test_language_model_empty(spark, empty):
    assert ngram_trie.lm_scores(empty, F.lit(False)).count() == 0


@pytest.mark.parametrize("n", [0, 1, 5, 1000])
def test_elias_fano(n):
    rng = np.random.default_rng(n)
    x = np.sort(rng.integers(0, 1 << 45, n).astype(np.uint64))
    ef = EliasFano(EliasFano.encode(x))
    assert (ef.decode() == x).all()
    if n:
        i = rng.integers(0, n, 50)
        assert (ef.access(i) == x[i]).all()
        q = np.append(x[i], rng.integers(0, 1 << 45, 50).astype(np.uint64))
        zero = np.zeros(len(q), np.int64)
        assert (ef.successor(zero, zero + n, q) == np.searchsorted(x, q)).all()
        lo = rng.integers(0, n, len(q))
        hi = np.minimum(n, lo + rng.integers(0, 9, len(q)))
        assert (ef.successor(lo, hi, q) == np.clip(np.searchsorted(x, q), lo, hi)).all()
        assert (ef.find(zero, zero + n, q)[1] == np.isin(q, x)).all()


# ---------------------------------------------------------------- 3


def test_trees_learn_and_flatten():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(3000, 4)).astype(np.float32)
    y = ((x[:, 0] > 0.3) ^ (x[:, 1] < -0.2)).astype(float)
    m = quality.fit_trees(x[:2000], y[:2000])
    assert ((m.probability(x[2000:]) > 0.5) == y[2000:]).mean() > 0.93
    assert (quality.fit_trees(x[:0], y[:0]).probability(x[:3]) == 0.5).all()


def walk(m, row):
    """The score of one row, tree by tree and node by node."""
    z = m.base
    for feature, threshold, value in zip(m.feature.tolist(), m.threshold.tolist(), m.value.tolist(), strict=True):
        node = 0
        while node < len(feature):
            node = 2 * node + (2 if float(row[feature[node]]) > threshold[node] else 1)
        z += value[node - len(feature)]
    return 1 / (1 + math.exp(-z))


def test_quality_scores_are_those_of_a_tree_walk(spark):
    d = "/root/testdata/sf0.001"
    read = lambda t: spark.read.parquet(f"{d}/{t}.parquet")
    m = quality.fit_quality(read("documents"), read("labels"))
    got = rows(quality.op3_quality_trees(spark, d))
    texts_by_id = {r["doc_id"]: r["text"] for r in read("documents").collect()}
    assert set(got) == set(texts_by_id)
    for i, t in texts_by_id.items():
        want = walk(m, quality.statistics(pa.array([t], pa.string()))[0])
        assert got[i]["score"] == pytest.approx(want, abs=1e-12)
        assert got[i]["predicted"] == int(got[i]["score"] >= 0.3)
        assert got[i]["held_out"] == (zlib.crc32(str(i).encode()) % 5 == 0)


def test_quality_statistics_by_hand():
    text = "Ab cd, cd!\nAb cd, cd!\n| x 12"
    x = dict(zip(quality.STATISTICS, quality.statistics(pa.array([text, None]))[0].tolist(), strict=True))
    words, n = text.split(), len(text)
    assert x["share_upper"] == pytest.approx(2 / n)
    assert x["share_line"] == pytest.approx(2 / n)
    assert x["word_length"] == pytest.approx(sum(map(len, words)) / len(words))
    assert x["distinct_words"] == pytest.approx(len(set(map(low, words))) / len(words))
    assert x["top_word"] == pytest.approx(2 / len(words))
    assert x["distinct_lines"] == pytest.approx(2 / 3)
    shingled = [tuple(map(low, words[i : i + 3])) for i in range(len(words) - 2)]
    assert x["repeated_shingles"] == pytest.approx(1 - len(set(shingled)) / len(shingled))
    assert x["odd_word_ends"] == pytest.approx(3 / len(words))


def test_scorers_with_names_of_their_results(spark):
    df = spark.createDataFrame([(None, "a b c", "x", 1.5, "kept", "g"), (1, None, "y", 2.5, "kept", "h"), (1, None, "y", 2.5, "kept", "h")], "doc_id long, text string, Score string, predicted double, `odd, name` string, grade string")
    labels = spark.createDataFrame([(1, 1, 1), (2, 0, 0)], "doc_id long, quality int, toxic int")
    got = quality.classified(df, labels)
    assert got.columns == ["doc_id", "text", "odd, name", "grade", "score", "predicted"] or set(got.columns) == {"doc_id", "text", "odd, name", "grade", "score", "predicted"}
    assert [type(r["score"]) for r in got.collect()] == [float] * 3
    got = toxicity.score_toxicity(df, toxicity.fit_toxicity(df, labels))
    assert got.columns == ["doc_id", "text", "Score", "predicted", "odd, name", "severity", "p_toxic", "grade"]
    assert {r["odd, name"] for r in got.collect()} == {"kept"}
    assert [r[0] for r in df.select(quality.held_out()).collect()][0] is True


def test_quality_held_out(spark):
    d = "/root/testdata/sf0.01"
    read = lambda t: spark.read.parquet(f"{d}/{t}.parquet")
    got = quality.classified(read("documents"), read("labels")).join(read("labels").select("doc_id", "quality"), "doc_id").where(quality.held_out())
    r = got.select("score", "quality", "predicted").toPandas()
    assert (r.predicted[r.quality == 1] == 1).mean() > 0.95
    assert (r.predicted[r.quality == 0] == 0).mean() > 0.7


def test_quality_odd_rows(spark, docs, empty):
    labels = spark.createDataFrame([(0, 1), (1, 0), (1, 1), (2, None), (None, 1), (999, 0)], "doc_id long, quality int")
    got = rows(quality.score_quality(docs.drop("score"), quality.fit_quality(docs, labels)))
    assert len(got) == len(plain())
    assert all(0 <= r["score"] <= 1 for r in got.values())
    assert quality.score_quality(empty, quality.fit_quality(docs, labels.limit(0))).count() == 0


# ---------------------------------------------------------------- 4


@pytest.fixture(scope="module")
def vocabulary():
    return str(pytest.importorskip("tessella._tokenizer_assets").path("byte_bpe_50k.json"))


def test_token_files(spark, docs, vocabulary):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(vocabulary)
    man = token_files.write_token_files(docs, vocabulary, length=64, rows=4)
    got, start = rows(token_files.read_token_files(man)), 0
    for i, t in sorted(plain().items()):
        ids = np.array([*tok.encode(t or "", add_special_tokens=False).ids, 0], "<u4")
        r = got[i]
        assert (r["start"], r["n_tokens"], r["ids_crc32"]) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    s = token_files.TokenShard(man.orderBy(F.desc("n_ids")).first()["uri"])
    flat = s.ids(0, s.n_ids)
    assert (s.sequence(1) == flat[64:128]).all()
    assert s.stored_mask(0).to_pylist() == s.mask(0).tolist()


def test_token_files_empty(empty, vocabulary):
    assert token_files.token_file_rows(empty, vocabulary).count() == 0


def test_token_files_odd_rows(spark, vocabulary):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(vocabulary)
    odd = [(None, "no id"), (3, "a <|endoftext|> b"), (3, None), (1, "x, <|endoftext|>.y"), (2, "word " * 3_000), (1, "")]
    df = spark.createDataFrame([(k, t, "z", 0) for k, t in odd], "`my id` long, text string, shard string, begin int")
    df = saved(df, "test-tokens")  # its size is known: many shards
    got = token_files.read_token_files(token_files.write_token_files(df, vocabulary, "my id", length=32, rows=2, shard_input=100), id_col="my id").collect()
    want = [(k, len(ids := [*tok.encode(t or "", add_special_tokens=False).ids, 0]), zlib.crc32(np.array(ids, "<u4").tobytes())) for k, t in odd]
    assert sorted(((r["my id"], r["n_tokens"], r["ids_crc32"]) for r in got), key=repr) == sorted(want, key=repr)
    in_order = sorted(got, key=lambda r: r["start"])
    assert [r["my id"] for r in in_order] == [None, 1, 1, 2, 3, 3]
    assert [r["start"] for r in in_order] == np.cumsum([0, *(r["n_tokens"] for r in in_order[:-1])]).tolist()


@pytest.mark.parametrize("as_text", [False, True])
def test_chunks_encode_as_whole_texts(vocabulary, as_text):
    enc = token_files.PieceEncoder(vocabulary, most=500, special_as_text=as_text)
    rng = random.Random(5)
    signs = [*"ab  \n\t.,'sé 　 \u0085<|9 Ł\x1c\x00", "<|endoftext|>", "'ll ", " don't"]
    many = ["".join(rng.choice(signs) for _ in range(rng.randint(0, 30))) for _ in range(3000)]
    ids, n = enc.encode(pa.array(many))
    at = np.cumsum(n) - n
    for t, a, k in zip(many, at, n, strict=True):
        assert enc.tok.encode(t, add_special_tokens=False).ids == ids[a : a + k].tolist(), repr(t)


# ---------------------------------------------------------------- 5


def shingle_sets(ts):
    out = {}
    for i, t in ts.items():
        w = SPACE.findall(low(t))
        out[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else ({tuple(w)} if w else set())
    return out


def brute_components(sets, percent=80):
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for n, a in enumerate(ids):
        for b in ids[:n]:
            k = len(sets[a] & sets[b])
            if k and 100 * k >= percent * (len(sets[a]) + len(sets[b]) - k):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    return {i: root(i) for i in sets}


@pytest.mark.parametrize("block_docs", [512, 3])
def test_jaccard_join(docs, block_docs):
    sets = shingle_sets(plain())
    want, got = brute_components(sets), rows(jaccard.jaccard_join(docs, block_docs=block_docs))
    for i, s in sets.items():
        assert (got[i]["n_shingles"], got[i]["component_id"]) == (len(s), want[i])


def test_jaccard_join_of_a_hot_group(spark):
    base = [f"w{i}" for i in range(60)]
    ts = {i: " ".join(base[:i] + [f"x{i}"] + base[i + 1 :]) if i < 40 else " ".join(base) for i in range(90)}
    df = spark.createDataFrame(list(ts.items()), "doc_id long, text string").repartition(5)
    got = rows(jaccard.jaccard_join(df.union(df), block_docs=8, block_bytes=2_000))
    want = brute_components(shingle_sets(ts))
    assert {i: r["component_id"] for i, r in got.items()} == want


def test_jaccard_join_empty(empty):
    assert jaccard.jaccard_join(empty).count() == 0
    with pytest.raises(ValueError, match="percent"):
        jaccard.jaccard_join(empty, percent=10)


def test_components_of_paths_and_stars(spark):
    e = [(f"{i:02d}", f"{i + 1:02d}") for i in range(30)] + [("50", f"{i}") for i in range(60, 80)] + [("a", "a")]
    got = {r["node"]: r["label"] for r in components(spark.createDataFrame(e, "a string, b string")).collect()}
    assert {got[f"{i:02d}"] for i in range(31)} == {"00"}
    assert {got[f"{i}"] for i in range(60, 80)} == {"50"}
    assert "a" not in got


# ---------------------------------------------------------------- 6


def test_licenses(spark):
    ts = {1: "Hello. Released under the MIT License. Bye", 2: "LICENSED under the Apache License,\tVersion 2.0.\nYou may not use this file except in compliance with the License.\nYou may obtain a copy of the License at", 3: None, 4: "", 5: "licences are fun", 6: "You may obtain a copy of the License at. Licensed under CC BY-NC 4.0!"}
    df = spark.createDataFrame([(k, v, "z") for k, v in ts.items()], "doc_id long, text string, licenses string")
    got = rows(licenses.scan_licenses(df))
    assert got[1]["licenses"] == ["MIT"]
    assert got[2]["sentence_ids"][-1] == "apache2-copy"
    assert got[2]["licenses"] == ["Apache-2.0"]
    assert [got[k]["n_licenses"] for k in (3, 4, 5)] == [0, 0, 0]
    assert got[6]["licenses"] == ["CC-BY-NC-4.0"]


def test_license_order_matters(spark):
    df = spark.createDataFrame([(1, "as is. Without even the implied warranty of merchantability or fitness for a particular purpose. This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License")], "doc_id long, text string")
    assert licenses.scan_licenses(df).first()["licenses"] == []


MIT = """MIT License

Copyright (c) 2020 A

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR
IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY.
"""
BSD = """Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.

3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission.
"""
APACHE = """# Licensed under the Apache License, Version 2.0 (the "License");
# you may not use this file except in compliance with the License.
# You may obtain a copy of the License at
#
#     http://www.apache.org/licenses/LICENSE-2.0
#
# Unless required by applicable law or agreed to in writing, software
# distributed under the License is distributed on an "AS IS" BASIS,
"""
GPL = """    This program is free software: you can redistribute it and/or modify
    it under the terms of the GNU General Public License as published by
    the Free Software Foundation, either version 3 of the License, or
    (at your option) any later version.

    This program is distributed in the hope that it will be useful,
    but WITHOUT ANY WARRANTY; without even the implied warranty of
    MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the
    GNU General Public License for more details.
"""
MPL = """/* This Source Code Form is subject to the terms of the Mozilla Public
 * License, v. 2.0. If a copy of the MPL was not distributed with this file */"""


def test_licenses_of_whole_wrapped_texts(spark):
    halves = GPL.split("\n\n")
    ts = [MIT, BSD, APACHE, GPL, MPL, halves[1] + "\n" + halves[0], MIT.replace("\n", "\r\n"), "Released under the MIT.\n\nLicense"]
    got = rows(licenses.scan_licenses(spark.createDataFrame(list(enumerate(ts)), "doc_id long, text string")))
    assert got[0]["sentence_ids"] == ["mit-grant", "mit-notice", "as-is"]
    assert got[1]["sentence_ids"] == ["bsd-redistribute", "bsd-source", "bsd-endorse"]
    assert got[2]["sentence_ids"] == ["apache2-ref", "apache2-comply", "apache2-copy", "apache2-asis"]
    assert got[3]["sentence_ids"] == ["gpl-free", "gpl-warranty"]
    assert got[5]["sentence_ids"] == ["gpl-warranty", "gpl-free"]
    assert [got[k]["licenses"] for k in (0, 2, 3, 4, 5, 6, 7)] == [["MIT"], ["Apache-2.0"], ["GPL"], ["MPL-2.0"], [], ["MIT"], []]
    assert got[1]["licenses"] == ["BSD-3-Clause"]  # its rule claims the sentences of the two-clause one


def test_license_rules_are_ordered(spark):
    two = BSD.split("\n\n3.")[0]
    ts = {
        "This is under the MIT License and is also licensed under CC BY 4.0": ["CC-BY-4.0"], "Released under the MIT License and is also licensed under CC BY 4.0": ["CC-BY-4.0", "MIT"],
        two: ["BSD-2-Clause"], BSD: ["BSD-3-Clause"], "All rights reserved. Copyright A": [], "All rights reserved copyright": ["all-rights-reserved"], f"All rights reserved copyright.\n\n{two}": ["BSD-2-Clause"],
        "# SPDX-License-Identifier: Apache-2.0": ["Apache-2.0"], "// SPDX-License-Identifier: GPL-3.0-or-later": ["GPL-3.0"],
        "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies.": ["ISC"],
    }
    got = rows(licenses.scan_licenses(spark.createDataFrame(list(enumerate(ts)), "doc_id long, text string")))
    assert [got[i]["licenses"] for i in range(len(ts))] == list(ts.values())


def brute_licenses(text):
    """Sentence by sentence and rule by rule, by words."""
    norm = lambda x: " ".join(re.findall("[a-z0-9]+", x.lower()))
    ids = []
    for sentence in re.split(licenses.SPLIT, text or ""):
        words = f" {norm(sentence)} "
        hits = sorted((i, -len(v), k) for k, v in licenses.SENTENCES.items() for i in range(len(words)) if words.startswith(f" {v} ", i))
        ids += [k for _, _, k in hits]
    def shows(r):
        rest = iter(ids)
        return all(x in rest for x in r.sequence)
    on = [shows(r) for r in licenses.RULES]
    return sorted({r.licence for r, ok, by in zip(licenses.RULES, on, licenses.claimed(licenses.RULES), strict=True) if ok and not any(on[j] for j in by)})


def test_licenses_are_those_of_brute_force(spark):
    rng = random.Random(8)
    parts = [v.replace(" ", "  ").title() for v in licenses.SENTENCES.values()] + ["Nothing here", "1.", "\n\n", "Software", "see the license"]
    ts = {i: ". ".join(rng.choice(parts) for _ in range(rng.randint(0, 9))) for i in range(300)} | {300: None, 301: ""}
    got = rows(licenses.scan_licenses(spark.createDataFrame(list(ts.items()), "doc_id long, text string").withColumn("licenses", F.lit(1))))
    for i, t in ts.items():
        assert got[i]["licenses"] == brute_licenses(t), t


def test_all_sentences_of_one_place(spark):
    known = {"short": "some license text", "long": "some license text here", "tail": "text here and software"}
    df = spark.createDataFrame([(1, "Some license text here and software, some license text")], "doc_id long, text string")
    assert licenses.scan_licenses(df, sentences=known, rules=()).first()["sentence_ids"] == ["long", "short", "tail", "short"]


# ---------------------------------------------------------------- 7


@pytest.mark.parametrize("chunk", [20_000, 2])
def test_decontamination(spark, docs, chunk):
    ts = plain()
    items = {"a": ts[3], "b": ts[30], "c": "one", "d": None, "e": "", "f": ts[20].upper(), "10": " ".join((ts[5] or "").split(" ")[:12]), "g": "nothing like it in here at all my dear old friend"}
    bench = spark.createDataFrame(list(items.items()), "item_id string, text string")
    got = rows(decontaminate.contamination(docs, bench, chunk_items=chunk))
    windows = {}
    for k, t in items.items():
        w = WIDE.findall(low(t))
        n = min(10, len(w))
        for a in range(len(w) - n + 1) if n else ():
            windows.setdefault(tuple(w[a : a + n]), set()).add(k)
    for i, t in ts.items():
        w = WIDE.findall(low(t))
        hit, names = [False] * len(w), set()
        for x, ks in windows.items():
            for a in range(len(w) - len(x) + 1):
                if tuple(w[a : a + len(x)]) == x:
                    names |= ks
                    hit[a : a + len(x)] = [True] * len(x)
        r = got[i]
        assert (r["n_words"], r["n_hit"], r["n_items"], r["contaminated"]) == (len(w), sum(hit), len(names), any(hit))
        assert r["items_sha256"] == hashlib.sha256(",".join(sorted(names)).encode()).hexdigest()


def test_proximity(spark):
    df = spark.createDataFrame([(1, "a b c d e a"), (2, "c a")], "doc_id long, text string").coalesce(1)
    block = decontaminate.Block(decontaminate.positional_index(df).first().asDict())
    terms = lambda t: decontaminate.item_windows([t], 10)[0]
    assert block.near(terms("a c"), 3).tolist() == [0, 7]
    assert block.near(terms("a e"), 2).tolist() == [4]
    assert block.near(terms("z a"), 9).tolist() == []


@pytest.mark.parametrize("chunk", [20_000, 1])
def test_near_matches(spark, chunk):
    rng = random.Random(2)
    ts = {i: " ".join(rng.choice("abcdefgh") for _ in range(rng.randint(0, 60))) for i in range(30)} | {None: "a b c", 99: None}
    queries = [("q1", "a b c"), ("q2", "B h"), ("q3", "a a a"), (None, "c d e f"), ("q4", ""), ("q5", None), ("q6", "zz a")]
    df = spark.createDataFrame([(i, t, 0) for i, t in ts.items()], "doc_id long, text string, item_id int").repartition(3)
    index = decontaminate.positional_index(df, block_bytes=100)
    got = decontaminate.near_matches(index, spark.createDataFrame(queries, "item_id string, text string"), 5, chunk_items=chunk)
    want = []
    for i, t in ts.items():
        w = WIDE.findall(low(t))
        for name, q in queries:
            words = set(WIDE.findall(low(q)))
            want += [(i, name, a) for a in range(len(w)) if words and w[a] in words and words <= set(w[a : a + 5])]
    assert sorted(((r["doc_id"], r["item_id"], r["begin"]) for r in got.collect()), key=repr) == sorted(want, key=repr)


def test_decontamination_null_ids(spark):
    text = "one two three four five six seven eight nine ten eleven"
    df = spark.createDataFrame([(None, text), (None, "clean"), (1, f"so {text}"), (1, None)], "doc_id long, text string")
    bench = spark.createDataFrame([(None, text), ("b", "two three"), ("b", "clean"), ("a", "four five")], "item_id string, text string")
    sha = lambda x: hashlib.sha256(x.encode()).hexdigest()
    got = decontaminate.contamination(df, bench).collect()
    assert sorted(((r["doc_id"], r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"]) for r in got), key=repr) == sorted(
        [(None, 11, 11, 2, sha("a,b")), (None, 1, 1, 1, sha("b")), (1, 12, 11, 2, sha("a,b")), (1, 0, 0, 0, sha(""))], key=repr)
    none = decontaminate.contamination(df, bench.where("item_id is null")).collect()
    assert sorted((r["n_hit"], r["n_items"], r["contaminated"]) for r in none) == [(0, 0, False), (0, 0, False), (11, 0, True), (11, 0, True)]


def test_decontamination_empty(spark, docs, empty):
    none = spark.createDataFrame([], "item_id string, text string")
    assert decontaminate.contamination(empty, none).count() == 0
    assert decontaminate.contamination(docs, none).where("contaminated").count() == 0


# ---------------------------------------------------------------- 8


def test_mixing(docs):
    got = mixing.mix_sources(docs.drop("score", "n")).toPandas()
    sizes = {i: len(SPACE.findall(t or "")) for i, t in plain().items()}
    src = {i: None if i % 9 == 0 else f"s{i % 4}" for i in sizes}
    assert dict(zip(got.doc_id, got["size"], strict=True)) == sizes
    total, source = Counter(), {}
    for i, n in sizes.items():
        total[src[i]] += n
    order = sorted(total, key=lambda s: (s is None, s or ""))
    weight = {s: k % 3 + 1 for k, s in enumerate(order)}
    open_, target, left = set(order), {}, float(sum(total.values()))
    while True:
        share = left / sum(weight[s] for s in open_)
        over = {s for s in open_ if share * weight[s] > 3 * total[s]}
        if not over:
            break
        for s in over:
            target[s] = 3.0 * total[s]
            left -= target[s]
        open_ -= over
    for s in open_:
        target[s] = share * weight[s]
    taken = Counter()
    for r in got.itertuples():
        assert r.target == pytest.approx(target[src[r.doc_id]])
        assert r.source_size == total[src[r.doc_id]]
        assert 0 <= r.taken <= 3 * r.size
        taken[src[r.doc_id]] += r.taken
    for s in order:
        assert abs(taken[s] - target[s]) <= max(0.05 * target[s], 150)
    again = mixing.mix_sources(docs.repartition(7)).toPandas()
    assert dict(zip(got.doc_id, got.taken, strict=True)) == dict(zip(again.doc_id, again.taken, strict=True))


@pytest.mark.parametrize("few", [200_000, 0])
def test_mixing_of_small_sources(spark, monkeypatch, few):
    monkeypatch.setattr(mixing, "MOST_SENT", few)
    sizes = {"big": [50] * 200, "s1": [1], "s2": [4, 3], "s3": [10] * 3, "s4": [40], "s5": [95], "s6": [7] * 30, None: [2, 0, 1]}
    data, i = [], 0
    for source, each in sizes.items():
        for n in each:
            data.append((i, source, " ".join(["w"] * n)))
            i += 1
    got = mixing.mix_sources(spark.createDataFrame(data, "doc_id long, source string, text string")).toPandas()
    source = {i: s for i, s, _ in data}
    taken, target = Counter(), {}
    for r in got.itertuples():
        assert 0 <= r.taken <= 3 * r.size
        taken[source[r.doc_id]] += r.taken
        target[source[r.doc_id]] = r.target
    for s, t in target.items():
        assert abs(taken[s] - t) <= (128 if s == "big" else max(1, sum(sizes[s]) / 32 + 1)), s


def test_mixing_empty(empty, spark):
    assert mixing.mix_sources(empty).count() == 0
    blank = spark.createDataFrame([(1, None, None), (2, "s", "")], "doc_id long, source string, text string")
    assert [r["taken"] for r in mixing.mix_sources(blank).collect()] == [0, 0]


# ---------------------------------------------------------------- 9


def test_toxicity_held_out(spark):
    d = "/root/testdata/sf0.01"
    read = lambda t: spark.read.parquet(f"{d}/{t}.parquet")
    m = toxicity.fit_toxicity(read("documents"), read("labels"))
    assert (np.diff(m.thresholds) > 0).all()
    r = toxicity.score_toxicity(read("documents"), m).join(read("labels").select("doc_id", "toxic"), "doc_id").select("p_toxic", "toxic", "severity", "grade").toPandas()
    assert (r.p_toxic[r.toxic == 1] >= 0.5).mean() > 0.85
    assert (r.p_toxic[r.toxic == 0] >= 0.5).mean() < 0.03
    assert r.severity[r.toxic == 1].mean() > 10 * r.severity[r.toxic == 0].mean()


def ordinal_loss(w, cuts, x, grade, ridge=0.3):
    """The penalised negative log likelihood, grade by grade, from the definition."""
    total = 0.5 * ridge * sum(a * a for a in w)
    for row, g in zip(x, grade, strict=True):
        z = sum(a for a, on in zip(w, row, strict=True) if on)
        at_least = [1.0, *(1 / (1 + math.exp(c - z)) for c in cuts), 0.0]
        total -= math.log(max(at_least[g] - at_least[g + 1], 1e-9))
    return total


def test_ordinal_fit_is_the_least_of_its_loss():
    rng = np.random.default_rng(4)
    x = rng.random((200, 5)) < 0.4
    z = x @ np.array([2.0, 1.0, 0.0, -1.0, -2.0]) + rng.logistic(size=200)
    grade = np.searchsorted([0.5, 1.5, 2.5], z)
    row, col = np.nonzero(x)
    w, cuts = toxicity.fit_ordinal(row, col, grade, 5, steps=3_000, rate=0.02)
    assert (np.diff(cuts) > 0).all()
    best = ordinal_loss(w, cuts, x, grade)
    for k in range(5):
        for step in (-0.02, 0.02):
            assert ordinal_loss(w + step * (np.arange(5) == k), cuts, x, grade) > best - 1e-4
    for k in range(3):
        for step in (-0.02, 0.02):
            assert ordinal_loss(w, cuts + step * (np.arange(3) == k), x, grade) > best - 1e-4


def test_toxicity_scores_are_those_of_the_features(spark):
    d = "/root/testdata/sf0.001"
    read = lambda t: spark.read.parquet(f"{d}/{t}.parquet")
    m = toxicity.fit_toxicity(read("documents"), read("labels"))
    got = rows(toxicity.op9_toxicity_ordinal(spark, d))
    letters, top = re.compile(rb"[A-Za-z\x80-\xFF]+"), (1 << 64) - 1
    poly = lambda b: sum((x + 1) * pow(0x9E3779B97F4A7C15, i, 1 << 64) for i, x in enumerate(b)) & top

    def mixed(x):
        for factor in (0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53):
            x = (x ^ (x >> 33)) * factor & top
        return x ^ (x >> 33)

    for r in read("documents").collect():
        words = {w.lower() for w in letters.findall((r["text"] or "").encode())}
        places = {mixed((poly(w) + len(w) * 0xD6E8FEB86659FD93) & top) >> 44 for w in words}
        places |= {mixed(poly(w[:k]) + k & top) >> 44 for w in words for k in toxicity.PREFIXES if len(w) >= k}
        z = sum(float(m.weights[p]) for p in places)
        p = [1 / (1 + math.exp(float(b) - z)) for b in m.thresholds]
        assert got[r["doc_id"]]["severity"] == pytest.approx(sum(p), abs=1e-4)


def test_toxicity_odd_rows(spark, docs, empty):
    labels = spark.createDataFrame([(0, 0), (2, None), (None, 1)], "doc_id long, toxic int")
    m = toxicity.fit_toxicity(docs, labels)
    got = toxicity.score_toxicity(docs, m).toPandas()
    assert len(got) == len(plain())
    assert (got.p_toxic < 0.5).all()
    assert toxicity.score_toxicity(empty, m).count() == 0


# ---------------------------------------------------------------- 10


@pytest.mark.parametrize("form", ["pgm", "bmp"])
def test_media_round_trip(docs, empty, form):
    stored = media.text_media(docs, form=form)
    got, held = rows(media.media_digests(stored)), rows(stored)
    for i, t in plain().items():
        raw = (t or "").encode()
        pad = raw + bytes(max(64, -(-len(raw) // 64) * 64) - len(raw))
        img = np.frombuffer(pad, np.uint8).reshape(-1, 64)
        file = b"P5\n64 %d\n255\n" % (len(pad) // 64) + pad if form == "pgm" else media.encode_bmp(img)
        r = got[i]
        tile = np.load(held[i]["tile_uri"].removeprefix("file:"))[held[i]["tile_row"]]
        assert (tile == media.tile_of(img, 16)).all()
        assert r["feature"] == f"{media.difference_hash(img)}-{zlib.crc32(tile.tobytes()):08x}"
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(pad), hashlib.sha256(pad).hexdigest(), zlib.crc32(pad[-64:]))
        assert (r["media_bytes"], r["media_sha256"]) == (len(file), hashlib.sha256(file).hexdigest())
    assert media.media_digests(media.text_media(empty)).count() == 0


def test_decoders():
    assert media.decode_image(b"P2\n# note\n2 2\n10\n0 5\n10 10\n").tolist() == [[0, 127], [255, 255]]
    assert media.decode_image(b"P1\n2 1\n1 0\n").tolist() == [[0, 255]]
    assert media.decode_image(b"P4\n3 1\n\xa0").tolist() == [[0, 255, 0]]
    assert media.decode_image(b"P6 1 1 255 abc").tolist() == [[[97, 98, 99]]]
    bmp = b"BM" + (54 + 8).to_bytes(4, "little") + bytes(4) + (54).to_bytes(4, "little") + (40).to_bytes(4, "little") + (1).to_bytes(4, "little") + (2).to_bytes(4, "little") + (1).to_bytes(2, "little") + (24).to_bytes(2, "little") + bytes(24) + b"\x01\x02\x03\x00\x04\x05\x06\x00"
    assert media.decode_image(bmp).tolist() == [[[6, 5, 4]], [[3, 2, 1]]]
    img = np.arange(15, dtype=np.uint8).reshape(3, 5)
    assert (media.decode_image(media.encode_bmp(img)) == img).all()
    masked = b"BM" + bytes(8) + (66).to_bytes(4, "little") + (40).to_bytes(4, "little") + (1).to_bytes(4, "little") + (1).to_bytes(4, "little") + (1).to_bytes(2, "little") + (32).to_bytes(2, "little") + (3).to_bytes(4, "little") + bytes(20)
    masked += (0xFF).to_bytes(4, "little") + (0x1F00).to_bytes(4, "little") + (0xFF000000).to_bytes(4, "little") + (0x11001F22).to_bytes(4, "little")
    assert media.decode_image(masked).tolist() == [[[0x22, 255, 0x11]]]
    for bad in (b"", b"P5", b"GIF", b"P5\n9 9\n255\nx", b"P5\n1 1\n0\nx", b"P2\n1 1\n70000\n1\n"):
        with pytest.raises(ValueError):
            media.decode_image(bad)


def test_area_resize_and_hash(spark):
    img = np.arange(64, dtype=np.uint8).reshape(8, 8)
    assert media.area_resize(img, 2, 2).tolist() == [[img[:4, :4].mean(), img[:4, 4:].mean()], [img[4:, :4].mean(), img[4:, 4:].mean()]]
    assert media.area_resize(img, 3, 5).mean() == pytest.approx(img.mean())
    assert media.difference_hash(img) == "ff" * 8
    assert np.load(io.BytesIO(media.npy_tile(img, 4))).shape == (4, 4)
    df = spark.createDataFrame([(1, bytearray(media.encode_pgm(img)), "z"), (2, None, "z"), (3, bytearray(b"no"), "z")], "id int, media binary, x string")
    got = rows(media.image_features(df), "id")
    assert got[1]["dhash"] == "ff" * 8
    assert got[2]["tile"] is None
    assert got[3]["height"] is None
    stored = saved(media.store_tiles(df.withColumn("DHASH", F.lit(1)), side=4), "test-tiles")
    assert stored.columns == ["id", "media", "x", "height", "width", "dhash", "tile_uri", "tile_row"]
    tiles = rows(media.load_tiles(stored), "id")
    assert (np.load(io.BytesIO(tiles[1]["tile"])) == media.tile_of(img, 4)).all()
    assert (tiles[2]["tile"], tiles[3]["tile"], tiles[3]["tile_uri"]) == (None, None, None)

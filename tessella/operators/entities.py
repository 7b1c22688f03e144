"""Entity consolidation: candidate pairs, similarities, learned rules, Naive Bayes, clusters, golden records."""

from __future__ import annotations

import math

from pyspark.ml.clustering import KMeans
from pyspark.ml.functions import array_to_vector, vector_to_array
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import BooleanType, DoubleType, IntegerType, StringType, StructField, StructType

from tessella.functions.similarity import KERNELS, MADE_ONCE, similarity_bin
from tessella.operators.components import components
from tessella.operators.pair_kernel import pair_rows, put_features
from tessella.operators.set_kernel import SHARE, similar_sets
from tessella.sources.state import large, saved, state_dir

# ---------------------------------------------------------------- candidates


def set_classes(tokens: DataFrame, by: list[str]) -> DataFrame:
    """(id, class, .., toks, dfs, n, first): every id's set, rare tokens first; equal sets (and equal ``by``) are one class, named by
    its smallest id, which alone is ``first``."""
    df = tokens.groupBy(*[c for c in by if c == "cat"], "tok").agg(F.count(F.lit(1)).alias("df"))
    sets = tokens.join(large(df), [c for c in df.columns if c != "df"]).groupBy("id", *by).agg(F.sort_array(F.collect_list(F.struct("df", "tok"))).alias("s"))
    sets = sets.select("id", *by, F.transform("s", lambda x: x["tok"]).alias("toks"), F.transform("s", lambda x: x["df"]).alias("dfs"), F.size("s").alias("n"))
    key = F.to_json(F.struct(F.transform("toks", lambda x: x.cast("string")).alias("t"), *by))
    sets = saved(sets.withColumn("key", F.sha2(key, 256)), "sets")
    low = sets.groupBy("key").agg(F.min("id").alias("class"))
    return sets.join(large(low), "key").select("id", "class", *by, "toks", "dfs", "n", (F.col("id") == F.col("class")).alias("first"))


def _chosen(df: DataFrame, k: int) -> DataFrame:
    """Each row once for every ascending choice of ``k`` of the places ``skip`` .. ``size`` - 1, as columns p1 .. pk. A place is exploded after
    the other: arrays of all choices, made by nested functions of arrays, took most of the time of a join."""
    df = df.where(F.col("size") - F.col("skip") >= k)
    for i in range(1, k + 1):
        df = df.select("*", F.explode(F.sequence(F.col(f"p{i - 1}") + 1 if i > 1 else F.col("skip"), F.col("size") - k + i - 1)).alias(f"p{i}"))
    return df


#: Numbers of 64 bits of parity that a set takes along in a join on pairs of tokens, which unlike sets meet most.
BIT_PARTS = 4


def parity(toks: Column, part: int = 0, parts: int = 1) -> Column:
    """64 bits: whether an odd number of a set's tokens falls on each. Two sets differ in as many tokens at least as their bits do, all
    ``parts`` of 64 bits taken together: this is the one numbered ``part``."""
    at = lambda x: F.pmod(F.xxhash64(x), F.lit(64 * parts)).cast("int")
    bit = lambda x: F.call_function("shiftleft", F.lit(1).cast("long"), at(x) - 64 * part)
    return F.aggregate(toks, F.lit(0).cast("long"), lambda acc, x: F.when(F.floor(at(x) / 64) == part, acc.bitwiseXOR(bit(x))).otherwise(acc))


def set_join(tokens: DataFrame, threshold: float, new: str | None = None, measure: str = "jaccard", share: int = 1) -> DataFrame:
    """(l, r, common, nl, nr) of all ids whose token sets have Jaccard, or cosine, of at least ``threshold``, l < r.

    ``tokens``: (id, tok), distinct, optionally with a group column ``cat`` that both must share and a boolean column
    named by ``new``: then at least one side is new. Equal sets are compared once, as classes. Rare tokens come first in
    every set and only the prefix that a similar set must share is joined, a longer one of the larger set with a shorter one of
    the smaller, on ``share`` tokens at once: sets of few and common tokens (as letters of names) share one token with
    very many others, but three with few. Sets that must share fewer than ``share`` tokens, and those that may be
    similar to such, are joined on single tokens too. Sizes, parities (``parity``) and places are compared as soon as a pair is met,
    before pairs are dealt out and sets are compared: with its first ``share`` common tokens a pair shares no more than these and what
    is left of either set after the last of them. Of each pair the places of its first common tokens bound it once more.
    """
    if not 0 < threshold <= 1:
        raise ValueError("a threshold of 0 would pair everything")
    by = [c for c in ("cat",) if c in tokens.columns] + ([new] if new else [])
    cat, t = by[: "cat" in tokens.columns], threshold
    sets = saved(set_classes(tokens, by), "classes")
    # by a set's size n: least size of a similar set, least overlap with any that is no larger, and with any that is no smaller
    ratio = t if measure == "jaccard" else t * t
    floor = lambda x, f: F.greatest(F.lit(1), F.ceil(x * f - 1e-9)).cast("int")
    down, up = floor(F.col("n"), ratio), floor(F.col("n"), 2 * t / (1 + t) if measure == "jaccard" else t)
    need = lambda x, y: (x + y) * (t / (1 + t)) if measure == "jaccard" else t * F.sqrt(x * y)
    n = F.col("n")
    level = lambda k, least: F.struct(F.lit(k).alias("k"), F.least(n, n - least + k).alias("size"))
    # a set looks for smaller ones with the tokens that it must share some of, and is found by larger ones with fewer
    if share > 1:
        seeks = F.array(F.when(down >= share, level(share, down)).otherwise(level(1, down)))
        found = F.array_compact(F.array(F.when(n >= share, level(share, up)), F.when(down < share, level(1, up))))
    else:
        seeks, found = F.array(level(1, down)), F.array(level(1, up))
    parts = BIT_PARTS if share == 2 else 1
    firsts = sets.where("first").withColumn("skip", F.size(F.filter("dfs", lambda x: x == 1))).select("*", *[parity(F.col("toks"), i, parts).alias(f"bits{i}") for i in range(parts)])

    def keys(levels: Column, c: str) -> DataFrame:
        named = firsts.select("class", *by, "toks", "n", "skip", *[f"bits{i}" for i in range(parts)], F.explode(levels).alias("level"))  # rare tokens come first: those of one set only are skipped
        out = None
        for k in sorted({1, share}):
            pre = _chosen(named.where(F.col("level.k") == k).withColumn("size", F.col("level.size")).withColumn("toks", F.slice("toks", 1, F.col("size"))).drop("level"), k)
            key = F.xxhash64(*[F.col("toks")[F.col(f"p{i}")] for i in range(1, k + 1)])
            one = pre.select(*cat, key.alias("key"), F.col("class").alias(c), F.col("n").alias(f"n{c}"), *[F.col(f"bits{i}").alias(f"b{i}{c}") for i in range(parts)], F.col("p1").alias(f"a{c}"), (F.col("n") - F.col(f"p{k}") + k - 1).alias(f"most{c}"), *[F.col(f).alias(f"f{c}") for f in by[len(cat) :]])
            out = one if out is None else out.unionByName(one)
        return out

    j = large(keys(seeks, "l")).join(large(keys(found, "r")), [*cat, "key"])
    j = j.where((F.col("nr") >= F.col("nl") * ratio - 1e-9) & ((F.col("nr") < F.col("nl")) | ((F.col("nr") == F.col("nl")) & (F.col("r") < F.col("l")))))
    j = j.where(F.least("mostl", "mostr") >= need(F.col("nl"), F.col("nr")) - 1e-6)
    apart = sum((F.bit_count(F.col(f"b{i}l").bitwiseXOR(F.col(f"b{i}r"))) for i in range(parts)), F.lit(0))
    j = j.where(F.col("nl") + F.col("nr") - apart >= 2 * need(F.col("nl"), F.col("nr")) - 1e-6)
    pairs = (j.where("fl or fr") if new else j).groupBy("l", "r", "nl", "nr").agg(F.min("al").alias("al"), F.min("ar").alias("ar"))
    # what is left of both sets from the first common token on
    pairs = pairs.where(F.least(F.col("nl") - F.col("al"), F.col("nr") - F.col("ar")) >= need(F.col("nl"), F.col("nr")) - 1e-9).select("l", "r")
    whole = lambda c: sets.where("first").select(F.col("class").alias(c), F.col("toks").alias(f"t{c}"), F.col("n").alias(f"n{c}"))
    got = pairs.join(large(whole("l")), "l").join(large(whole("r")), "r").withColumn("common", F.size(F.array_intersect("tl", "tr")).cast("double"))
    alike = F.col("common") / (F.col("nl") + F.col("nr") - F.col("common")) if measure == "jaccard" else F.col("common") / F.sqrt(F.col("nl") * F.col("nr"))
    got = got.where(F.round(alike, 9) >= t).select("l", "r", F.col("common").cast("int").alias("common"), "nl", "nr")
    # classes back to ids: pairs of classes, then pairs within one
    member = sets.select("id", "class", "n", *by)
    across = got.join(large(member.select(F.col("id").alias("i"), F.col("class").alias("l"))), "l").join(large(member.select(F.col("id").alias("j"), F.col("class").alias("r"))), "r")
    across = across.select(F.least("i", "j").alias("l"), F.greatest("i", "j").alias("r"), "common", F.when(F.col("i") < F.col("j"), F.col("nl")).otherwise(F.col("nr")).alias("nl"), F.when(F.col("i") < F.col("j"), F.col("nr")).otherwise(F.col("nl")).alias("nr"))
    copies = member.where(F.col(new)) if new else member
    other = copies.select(F.col("id").alias("r"), "class")
    inside = copies.select(F.col("id").alias("l"), "class", "n").join(large(other), "class").where("l < r").select("l", "r", F.col("n").alias("common"), F.col("n").alias("nl"), F.col("n").alias("nr"))
    return across.unionByName(inside)


#: Sets of a token that are compared as one block at most, and ids of a class that go along with its set.
BLOCK, ALONG = 1 << 16, 16


def block_join(tokens: DataFrame, threshold: float, new: str | None = None, measure: str = "jaccard", block: int = BLOCK, along: int = ALONG) -> DataFrame:
    """(l, r, common, nl, nr) as ``set_join``, for sets of few and common tokens: of letters of names, of which very many pairs share some.

    A set is dealt out to the tokens of its prefix once, not to all choices of some of them; the sets of a token are compared
    in arrays (``similar_sets``) and only similar pairs leave the task, each once. A token of many sets is several blocks, that all meet.
    """
    if not 0 < threshold <= 1:
        raise ValueError("a threshold of 0 would pair everything")
    by = [c for c in ("cat",) if c in tokens.columns] + ([new] if new else [])
    cat, t, n = by[: "cat" in tokens.columns], threshold, F.col("n")
    sets = saved(set_classes(tokens, by), "classes")
    floor = lambda x, f: F.greatest(F.lit(1), F.ceil(x * f - 1e-9)).cast("int")
    down, up = floor(n, t if measure == "jaccard" else t * t), floor(n, 2 * t / (1 + t) if measure == "jaccard" else t)
    # tokens as half as many bytes, if that tells them all apart
    one = sets.select(F.explode("toks").alias("x")).agg(F.count_distinct("x").alias("n"), F.count_distinct(F.hash("x")).alias("h")).first()
    if one["n"] == one["h"]:
        sets = sets.withColumn("toks", F.transform("toks", lambda x: F.hash(x)))
    # ids of a class of some records go with its set; those of a class of many are joined to its pairs
    low = F.slice(F.sort_array(F.collect_list("id")), 1, along + 1)
    held = sets.groupBy("class").agg(low.alias("ids")).select("class", F.when(F.size("ids") <= along, F.col("ids")).otherwise(F.array("class")).alias("ids"), (F.size("ids") > along).alias("many"))
    held = held.withColumn("ids", F.when(F.size("ids") > 1, F.col("ids")))  # the class itself is the only id of most
    firsts = sets.where("first").join(large(held), "class")
    skip = F.size(F.filter("dfs", lambda x: x == 1))  # rare tokens come first: those of one set only are skipped
    places = firsts.withColumn("at", F.explode(F.filter(F.sequence(F.lit(0), n - down), lambda i: i >= skip)))
    places = places.withColumn("tok", F.col("toks")[F.col("at")]).withColumn("found", F.col("at") <= n - up)
    blocks = F.ceil(F.col("dfs")[F.col("at")] / block).cast("int")
    places = places.withColumn("blocks", blocks).withColumn("b", F.pmod(F.xxhash64("class"), F.col("blocks")).cast("int"))
    cell = lambda i, j, seeks, found: F.struct((i * F.col("blocks") + j).alias("cell"), seeks.alias("seeks"), found.alias("found"))
    other = F.filter(F.sequence(F.lit(0), F.col("blocks") - 1), lambda i: i != F.col("b"))
    cells = F.concat(F.array(cell(F.col("b"), F.col("b"), F.lit(True), F.col("found"))), F.transform(other, lambda j: cell(F.col("b"), j, F.lit(True), F.lit(False))), F.transform(F.when(F.col("found"), other).otherwise(F.array().cast("array<int>")), lambda i: cell(i, F.col("b"), F.lit(False), F.lit(True))))
    size = lambda least: F.least(n, n - least + SHARE)
    dealt = places.select(*cat, "tok", "class", "ids", "many", n, "at", (F.col(new) if new else F.lit(None).cast("boolean")).alias("fresh"), size(down).alias("seek_size"), size(up).alias("found_size"), down.alias("least"), "toks", F.explode(cells).alias("c")).select("*", "c.*").drop("c")
    of = sets.schema["id"].dataType
    kind = StructType([StructField("l", of), StructField("r", of), StructField("many_l", BooleanType()), StructField("many_r", BooleanType()), StructField("common", IntegerType()), StructField("nl", IntegerType()), StructField("nr", IntegerType())])
    schema = to_arrow_schema(kind)
    got = dealt.groupBy(*cat, "tok", "cell").applyInArrow(lambda x: similar_sets(x, t, measure, schema), kind)
    alike = F.col("common") / (F.col("nl") + F.col("nr") - F.col("common")) if measure == "jaccard" else F.col("common") / F.sqrt(F.col("nl") * F.col("nr"))
    got = saved(got.where(F.round(alike, 9) >= t), "alike")
    # classes of many back to ids, then pairs within a class
    member = sets.join(large(held.where("many").select("class")), "class", "left_semi")
    for c in "lr":
        ids = large(member.select(F.col("id").alias("i"), F.col("class").alias(c)))
        got = got.where(~F.col(f"many_{c}")).unionByName(got.where(f"many_{c}").join(ids, c).withColumn(c, F.col("i")).drop("i"))
    swap = lambda a, b: F.when(F.col("l") < F.col("r"), F.col(a)).otherwise(F.col(b))
    across = got.select(F.least("l", "r").alias("l"), F.greatest("l", "r").alias("r"), "common", swap("nl", "nr").alias("nl"), swap("nr", "nl").alias("nr"))
    copies = (sets.where(F.col(new)) if new else sets).withColumnRenamed("class", "key")
    inside = copies.select(F.col("id").alias("l"), "key", "n").join(large(copies.select(F.col("id").alias("r"), "key")), "key").where("l < r").select("l", "r", n.alias("common"), n.alias("nl"), n.alias("nr"))
    return across.unionByName(inside)


def key_join(records: DataFrame, key: Column, new: str | None = None) -> DataFrame:
    """(l, r) of records with the same non-null key; with at least one side that the column ``new`` marks, where given."""
    k = records.where(key.isNotNull()).select("record_id", *([F.col(new).alias("n")] if new else []), key.alias("k"))
    l, r = k.withColumnRenamed("record_id", "l"), k.withColumnRenamed("record_id", "r")
    if not new:
        return l.join(large(r), "k").where("l < r").select("l", "r")
    j = l.where("n").drop("n").join(large(r.withColumnRenamed("n", "rn")), "k").where("l < r or (l > r and not rn)")
    return j.select(F.least("l", "r").alias("l"), F.greatest("l", "r").alias("r"))


def band_join(records: DataFrame, value: Column, closeness: float, cat: str | None = None, new: str | None = None) -> DataFrame:
    """(l, r) whose positive numbers differ by at most the factor ``closeness``: logarithmic buckets and their neighbours;
    within a column ``cat``, and with at least one side that the column ``new`` marks, where given."""
    by = [cat] if cat else []
    v = records.where(value > 0).select("record_id", *by, F.col(new).alias("n") if new else F.lit(True).alias("n"), value.alias("v")).withColumn("b", F.floor(F.ln("v") / F.lit(-1.0) / F.ln(F.lit(closeness))))
    a = v.where("n").select(F.col("record_id").alias("l"), *by, F.col("v").alias("vl"), F.explode(F.array(*[F.col("b") + i for i in (-1, 0, 1)])).alias("b"))
    j = a.join(large(v.select(F.col("record_id").alias("r"), *by, F.col("v").alias("vr"), F.col("n").alias("rn"), "b")), ["b", *by])
    j = j.where((F.least("vl", "vr") >= F.greatest("vl", "vr") * closeness) & F.expr("l < r or (l > r and not rn)"))
    return j.select(F.least("l", "r").alias("l"), F.greatest("l", "r").alias("r"))


def pair_similarities(pairs: DataFrame, records: DataFrame, sims: dict[str, tuple], bins: int = 10) -> DataFrame:
    """(l, r, attr, sim, bin) of the given pairs; ``sims``: attribute -> similarity function of two columns."""
    cols = list(sims)
    # grams and the like are made of each record before pairs are: of each pair they would be made anew
    made = {c: MADE_ONCE.get(f, (lambda x: x, f)) for c, f in sims.items()}
    side = lambda n, p: records.select(F.col("record_id").alias(n), *[of(F.col(c)).alias(f"{p}_{c}") for c, (of, _) in made.items()])
    j = pairs.select("l", "r").join(large(side("l", "a")), "l").join(large(side("r", "b")), "r")
    # a similarity is a column before it is put in bins and rows: inside of what explodes it would be found anew at each mention
    j = j.select("l", "r", *[F.col(f"{p}_{c}") for c in cols for p in "ab"], *[F.round(f(F.col(f"a_{c}"), F.col(f"b_{c}")), 9).alias(f"s_{c}") for c, (_, f) in made.items()])
    each = [F.struct(F.lit(c).alias("attr"), F.col(f"s_{c}").alias("sim"), similarity_bin(F.col(f"a_{c}"), F.col(f"b_{c}"), F.col(f"s_{c}"), bins).alias("bin")) for c in cols]
    return j.select("l", "r", F.inline(F.array(*each)))


#: Records of a block, and the least number of blocks (its square is the number of tasks that pairs are dealt out to).
RECORDS, BLOCKS = 40_000, 4


def record_features(records: DataFrame, sims: dict[str, tuple], n: int, along: str | None = None) -> DataFrame:
    """(base, blocks, rows), one row: where the features of ``n`` records lie, a file a block: what is made of each record (grams and the
    like) for ``sims``, and a column ``along`` of whole numbers where given."""
    base, blocks = state_dir(records.sparkSession, "features"), max(BLOCKS, -(-n // RECORDS))
    made = records.select(F.pmod(F.xxhash64("record_id"), F.lit(blocks)).cast("int").alias("block"), F.col("record_id").alias("id"), *[KERNELS[f][0](F.col(c)).alias(c) for c, f in sims.items()], *([along] if along else []))
    put = made.groupBy("block").applyInArrow(lambda t: put_features(base, t), "block int, rows long")
    return put.agg(F.lit(base).alias("base"), F.lit(blocks).alias("blocks"), F.sum("rows").alias("rows"))


def block_similarities(pairs: DataFrame, features: DataFrame, sims: dict[str, tuple], bins: int = 10, lowest: int | None = None, seed: str = "", along: str | None = None) -> DataFrame:
    """(l, r, attr, sim, bin) as ``pair_similarities`` gives of the distinct pairs, for similarities that are in ``KERNELS``; ``features``:
    a table that was made by ``record_features`` and written. Pairs are dealt out by the blocks of both records and carry ids alone: features
    are read where pairs of their block are, and not dealt out with every pair.

    ``along``: a column of the features that l's record has, to go with the rows. ``lowest``, with ``seed``: the rows only that
    ``bootstrap_bins`` can show, which are few of each task's."""
    at = features.first()
    base, block = at["base"], lambda c: F.pmod(F.xxhash64(c), F.lit(at["blocks"])).cast("int")
    kind = StructType([StructField("l", StringType()), StructField("r", StringType()), StructField("attr", StringType()), StructField("sim", DoubleType()), StructField("bin", IntegerType()), *([StructField(along, IntegerType())] if along else [])])
    schema, names = to_arrow_schema(kind), {c: KERNELS[f][1] for c, f in sims.items()}
    cells = pairs.select("l", "r", block("l").alias("lb"), block("r").alias("rb"))
    return cells.groupBy("lb", "rb").applyInArrow(lambda t: pair_rows(t, base, names, bins, lowest, seed, schema), kind)


# ---------------------------------------------------------------- bootstrap


def distinctive(stats: DataFrame, min_ratio: float = 0.5) -> DataFrame:
    """Attributes (attr, n, ndv) with many different values among those that are there."""
    return stats.where((F.col("n") > 0) & (F.col("ndv") / F.col("n") >= min_ratio))


def bootstrap_bins(sims: DataFrame, per_bin: int, seed: str) -> DataFrame:
    """Of each attribute and similarity bin the ``per_bin`` pairs lowest in md5, to be shown to reviewers."""
    order = F.md5(F.concat(F.col("l"), F.lit("|"), F.col("r"), F.lit(seed)))
    r = F.row_number().over(Window.partitionBy("attr", "bin").orderBy(order, "l", "r"))
    return sims.where("bin >= 0").withColumn("_r", r).where(F.col("_r") <= per_bin).drop("_r")


def label_until(sample: DataFrame, truth: Column, stop_after: int) -> DataFrame:
    """Pairs of each attribute in descending similarity until ``stop_after`` are no duplicates; the rest count as none."""
    w = Window.partitionBy("attr").orderBy(F.desc("sim"), "l", "r").rowsBetween(Window.unboundedPreceding, -1)
    misses = F.coalesce(F.sum((~truth).cast("int")).over(w), F.lit(0))
    return sample.withColumn("asked", misses < stop_after).withColumn("label", F.col("asked") & truth)


def random_negatives(records: DataFrame, seed: str, digits: int = 1) -> DataFrame:
    """Pairs of neighbours in md5 order, one per record but the last of each of 16^``digits`` ranges of digests: random pairs, made in as many
    tasks. Too similar ones are to be taken out (``unlike``)."""
    h = records.select("record_id", F.md5(F.concat("record_id", F.lit(seed))).alias("h"))
    w = Window.partitionBy(F.substring("h", 1, digits)).orderBy("h", "record_id")
    return h.withColumn("other", F.lead("record_id").over(w)).where("other is not null").select(F.least("record_id", "other").alias("l"), F.greatest("record_id", "other").alias("r"))


def digest_digits(records: int, a_range: int = 5_000) -> int:
    """Hex digits that make ranges of about ``a_range`` records."""
    return max(1, math.ceil(math.log(max(records, 1) / a_range, 16)))


def unlike(sims: DataFrame, attrs: tuple[str, ...], max_sim: float) -> DataFrame:
    """(l, r) of pairs that are at most ``max_sim`` alike in each of the attributes: what reviewers need not filter out."""
    high = F.max(F.when(F.col("attr").isin(*attrs), F.col("sim")))
    return sims.groupBy("l", "r").agg(high.alias("m")).where(F.coalesce(F.col("m") <= max_sim, F.lit(True))).select("l", "r")


# ---------------------------------------------------------------- categories


def learn_categories(vectors: DataFrame, k: int, seed: int = 7, max_sample: int = 100_000) -> DataFrame:
    """(category, centroid) of k means over at most ``max_sample`` vectors (lowest md5 of the id), by cosine."""
    sample = vectors.orderBy(F.md5(F.col("id").cast("string")), "id").limit(max_sample).select(F.col("v").cast("array<double>").alias("v"))
    if k == 1:
        mean = sample.select(F.posexplode("v").alias("i", "x")).groupBy("i").agg(F.avg("x").alias("x"))
        return mean.agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "x"))), lambda e: e["x"]).alias("centroid")).select(F.lit(0).alias("category"), "centroid")
    s = sample.select(array_to_vector("v").alias("features"))
    model = KMeans(k=k, seed=seed, distanceMeasure="cosine").fit(s)
    rows = [(i, [float(x) for x in c]) for i, c in enumerate(model.clusterCenters())]
    return vectors.sparkSession.createDataFrame(rows, "category int, centroid array<double>")


def cosine_distance(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p.cast("double") * q), F.lit(0.0), lambda s, t: s + t)
    return 1 - dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def assign_categories(vectors: DataFrame, centroids: DataFrame) -> DataFrame:
    """(id, category, dist): the nearest centroid, ties to the lowest. Centroids are k rows and go to every task."""
    j = vectors.join(F.broadcast(centroids), F.lit(True)).select("id", "category", F.round(cosine_distance(F.col("v"), F.col("centroid")), 6).alias("dist"))
    return j.groupBy("id").agg(F.min(F.struct("dist", "category")).alias("m")).select("id", F.col("m.category").alias("category"), F.col("m.dist").alias("dist"))


def radii(assigned: DataFrame) -> DataFrame:
    return assigned.groupBy("category").agg(F.max("dist").alias("radius"), F.count(F.lit(1)).alias("n"))


def split_candidates(r: DataFrame, factor: float = 2.0) -> DataFrame:
    """Categories whose radius is above ``factor`` times the median radius."""
    return r.crossJoin(r.agg(F.median("radius").alias("mid"))).where(F.col("radius") > factor * F.col("mid")).drop("mid")


def merge_candidates(centroids: DataFrame, bound: float) -> DataFrame:
    """Pairs of categories whose centroids are nearer than ``bound``: k rows against k rows."""
    b = centroids.select(F.col("category").alias("other"), F.col("centroid").alias("c2"))
    return centroids.join(F.broadcast(b), F.col("category") < F.col("other")).where(cosine_distance(F.col("centroid"), F.col("c2")) < bound).select("category", "other")


def cohesion(pairs: DataFrame, assigned: DataFrame) -> DataFrame:
    """(pairs, together): known duplicates (l, r), and how many of them are of one category."""
    c = lambda n, k: assigned.select(F.col("id").alias(n), F.col("category").alias(k))
    j = pairs.join(large(c("l", "cl")), "l").join(large(c("r", "cr")), "r")
    return j.agg(F.count(F.lit(1)).alias("pairs"), F.count_if(F.col("cl") == F.col("cr")).alias("together"))


def choose_k(vectors: DataFrame, pairs: DataFrame, ks: tuple[int, ...], least: float = 0.99, seed: int = 7, max_sample: int = 100_000) -> DataFrame:
    """(k, pairs, together, chosen): the largest number of categories with a share of at least ``least`` of the known duplicates in one
    category, else the smallest. One fit on the sample and one look at the duplicates' records for each k."""
    ends = pairs.select(F.col("l").alias("id")).unionAll(pairs.select(F.col("r").alias("id"))).distinct()
    known = saved(vectors.join(large(ends), "id"), "known")
    rows = []
    for k in ks:
        got = cohesion(pairs, assign_categories(known, learn_categories(vectors, k, seed, max_sample))).first()
        rows.append((k, got["pairs"], got["together"]))
    good = [k for k, n, t in rows if t >= least * n]
    best = max(good) if good else min(ks)
    return vectors.sparkSession.createDataFrame([(*r, r[0] == best) for r in rows], "k int, pairs long, together long, chosen boolean")


def maintain_categories(vectors: DataFrame, centroids: DataFrame, split_factor: float = 2.0, merge_below: float = 0.05, far: float = 0.5, seed: int = 7, max_sample: int = 10_000) -> DataFrame:
    """(category, centroid) after upkeep: categories wider than ``split_factor`` times the median radius are split in two, centroids
    nearer than ``merge_below`` become one, and vectors farther than ``far`` from all found a category of their own.

    Categories are few; their centroids are kept on the driver, each split is learned from at most ``max_sample`` vectors."""
    spark = vectors.sparkSession
    at = assign_categories(vectors, centroids)
    wide = {r["category"] for r in split_candidates(radii(at), split_factor).collect()}
    out = [r["centroid"] for r in centroids.orderBy("category").collect() if r["category"] not in wide]
    for c in sorted(wide):
        part = vectors.join(at.where(F.col("category") == c).select("id"), "id")
        out += [r["centroid"] for r in learn_categories(part, 2, seed, max_sample).orderBy("category").collect()]
    off = vectors.join(at.where(F.col("dist") > far).select("id"), "id")
    if not off.isEmpty():
        out += [r["centroid"] for r in learn_categories(off, 1, seed, max_sample).collect()]
    schema = "category int, centroid array<double>"
    near = [(r["category"], r["other"]) for r in merge_candidates(spark.createDataFrame(list(enumerate(out)), schema), merge_below).collect()]
    group = list(range(len(out)))
    for a, b in near:  # those linked by near pairs are one
        low, high = sorted((group[a], group[b]))
        group = [low if g == high else g for g in group]
    mean = lambda g: [sum(x) / len(x) for x in zip(*[v for v, h in zip(out, group, strict=True) if h == g], strict=True)]
    return spark.createDataFrame([(i, mean(g)) for i, g in enumerate(sorted(set(group)))], schema)


# ---------------------------------------------------------------- rules


def learn_distributions(train: DataFrame, bins: int = 10, alpha: float = 1.0, by: tuple[str, ...] = ()) -> DataFrame:
    """train(l, r, attr, bin, is_dup) to (by.., attr, bin, p_dup, p_non), missing bins included, Laplace smoothed."""
    spark = train.sparkSession
    grid = spark.range(-2, bins).select(F.col("id").cast("int").alias("bin"))
    c = train.groupBy(*by, "attr", "bin").agg(F.count_if("is_dup").alias("d"), F.count_if(~F.col("is_dup")).alias("o"))
    t = train.groupBy(*by, "attr").agg(F.count_if("is_dup").alias("nd"), F.count_if(~F.col("is_dup")).alias("no"))
    full = t.join(F.broadcast(grid), F.lit(True)).join(c, [*by, "attr", "bin"], "left").fillna(0, ["d", "o"])  # bins + 2 rows a group
    p = lambda x, n: (F.col(x) + alpha) / (F.col(n) + alpha * (bins + 2))
    return full.select(*by, "attr", "bin", p("d", "nd").alias("p_dup"), p("o", "no").alias("p_non"))


def attribute_information(dist: DataFrame) -> DataFrame:
    """Jensen-Shannon divergence of the two distributions, by attribute; useless ones are near 0."""
    m = (F.col("p_dup") + F.col("p_non")) / 2
    kl = lambda p: F.col(p) * F.ln(F.col(p) / m)
    return dist.groupBy("attr").agg(((F.sum(kl("p_dup")) + F.sum(kl("p_non"))) / 2).alias("js"))


def learn_cutoffs(train: DataFrame, target_recall: float = 0.98, max_fp: float = 0.1, bins: int = 10) -> DataFrame:
    """(attr, threshold, recall, leak): the highest bin edge that keeps ``target_recall`` of the duplicates that have the attribute
    on both sides; attributes where more than ``max_fp`` of the others pass too have none: they would pair strangers."""
    w = Window.partitionBy("attr").orderBy(F.desc("bin"))  # at most ``bins`` rows
    here = train.where("bin >= 0")
    c = here.groupBy("attr", "bin").agg(F.count_if("is_dup").alias("d"), F.count_if(~F.col("is_dup")).alias("o"))
    t = here.groupBy("attr").agg(F.count_if("is_dup").alias("nd"), F.count_if(~F.col("is_dup")).alias("no"))
    run = c.join(t, "attr").withColumn("recall", F.sum("d").over(w) / F.greatest("nd", F.lit(1))).withColumn("leak", F.sum("o").over(w) / F.greatest("no", F.lit(1)))
    best = run.where(F.col("recall") >= target_recall).groupBy("attr").agg(F.max(F.struct("bin", "recall", "leak")).alias("m"))
    return best.select("attr", (F.col("m.bin") / bins).alias("threshold"), "m.recall", "m.leak").where((F.col("leak") <= max_fp) & (F.col("threshold") > 0))


def select_attributes(dist: DataFrame, min_info: float = 0.02) -> DataFrame:
    """The distributions of attributes that tell duplicates from others; the rest are neglected."""
    return dist.join(F.broadcast(attribute_information(dist).where(F.col("js") >= min_info).select("attr")), "attr")  # a row an attribute


def back_off(train: DataFrame, dist: DataFrame, categories: DataFrame, least: int = 20, bins: int = 10) -> DataFrame:
    """(category, attr, bin, p_dup, p_non): a category's own distribution where it has ``least`` duplicates and as many others
    for the attribute, else the common one. ``train`` has category; ``categories`` lists all."""
    own = learn_distributions(train, bins, by=("category",)).withColumnsRenamed({"p_dup": "own_dup", "p_non": "own_non"})
    n = train.groupBy("category", "attr").agg(F.count_if("is_dup").alias("nd"), F.count_if(~F.col("is_dup")).alias("no"))
    enough = own.join(n, ["category", "attr"]).where((F.col("nd") >= least) & (F.col("no") >= least)).drop("nd", "no")
    every = dist.join(F.broadcast(categories.select("category").distinct()), F.lit(True))  # bins of a few attributes by categories
    j = every.join(enough, ["category", "attr", "bin"], "left")
    return j.select("category", "attr", "bin", F.coalesce("own_dup", "p_dup").alias("p_dup"), F.coalesce("own_non", "p_non").alias("p_non"))


def classify(sims: DataFrame, dist: DataFrame, prior: float) -> DataFrame:
    """(l, r, score, posterior) by Naive Bayes with independent attributes; the rules are a small table, by category
    where ``dist`` has one (then so has ``sims``)."""
    llr = F.ln(F.col("p_dup") / F.col("p_non"))
    keys = [c for c in ("category",) if c in dist.columns] + ["attr", "bin"]
    s = sims.join(F.broadcast(dist), keys).groupBy("l", "r").agg(F.sum(F.round(llr, 9)).alias("s"))
    score = F.col("s") + F.ln(F.lit(prior / (1 - prior)))
    return s.select("l", "r", score.alias("score"), (1 / (1 + F.exp(-score))).alias("posterior"))


def affected_pairs(sims: DataFrame, old: DataFrame, new: DataFrame, eps: float = 1e-9) -> DataFrame:
    """Pairs with a bin whose log ratio has changed: the only ones to classify again."""
    keys = [c for c in ("category",) if c in old.columns] + ["attr", "bin"]
    d = lambda t, n: t.select(*keys, F.ln(F.col("p_dup") / F.col("p_non")).alias(n))
    changed = d(old, "a").join(d(new, "b"), keys, "full").where(F.coalesce(F.abs(F.col("a") - F.col("b")) > eps, F.lit(True))).select(*keys)
    return sims.join(F.broadcast(changed), keys, "left_semi").select("l", "r").distinct()


def reclassify(posteriors: DataFrame, sims: DataFrame, old: DataFrame, new: DataFrame, prior: float) -> DataFrame:
    """(l, r, posterior) after a change of rules: affected pairs are classified again, all others keep what they have."""
    hit = affected_pairs(sims, old, new)
    again = classify(sims.join(large(hit), ["l", "r"], "left_semi"), new, prior).select("l", "r", "posterior")
    return posteriors.join(large(hit), ["l", "r"], "left_anti").select("l", "r", "posterior").unionByName(again)


# ---------------------------------------------------------------- clusters


def strength_clusters(nodes: DataFrame, edges: DataFrame, theta: float, seed: str = "c") -> DataFrame:
    """(record_id, cluster): random merges of clusters while two have strength above ``theta``.

    Strength is the number of edges between two clusters over the product of their sizes. A round lets every cluster
    name its partner of the highest md5 priority; those that name each other merge. Disjoint merges do not change each
    other's strengths, so a round stands for a sequence of single ones. Only counts per pair of clusters are carried.
    """
    e = edges.select("l", "r").distinct()
    label = saved(nodes.select("record_id", F.col("record_id").alias("cluster")), "clusters")
    count = saved(e.groupBy(F.col("l").alias("a"), F.col("r").alias("b")).agg(F.count(F.lit(1)).alias("c")), "strength")
    i = -1
    while True:  # every round merges two clusters at least
        i += 1
        size = label.groupBy("cluster").agg(F.count(F.lit(1)).alias("m"))
        s = count.join(large(size.select(F.col("cluster").alias("a"), F.col("m").alias("ma"))), "a").join(large(size.select(F.col("cluster").alias("b"), F.col("m").alias("mb"))), "b")
        live = s.where(F.col("c") > theta * F.col("ma") * F.col("mb")).select("a", "b", F.md5(F.concat_ws("|", F.lit(seed), F.lit(str(i)), "a", "b")).alias("p"))
        both = live.unionAll(live.select(F.col("b").alias("a"), F.col("a").alias("b"), "p"))
        pick = both.groupBy("a").agg(F.max(F.struct("p", "b")).alias("x")).select("a", F.col("x.b").alias("b"))
        merged = saved(pick.join(large(pick.select(F.col("a").alias("b"), F.col("b").alias("a2"))), "b").where("a2 = a and a < b").select("b", "a"), "merges")
        if merged.isEmpty():
            return label
        to = lambda df, c: df.join(large(merged.select(F.col("b").alias(c), F.col("a").alias("_to"))), c, "left").withColumn(c, F.coalesce("_to", c)).drop("_to")
        label = saved(to(label, "cluster"), "clusters")
        moved = to(to(count, "a"), "b").where("a <> b").groupBy(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).agg(F.sum("c").alias("c"))
        count = saved(moved, "strength")


def recluster(label: DataFrame, edges: DataFrame, changed: DataFrame, theta: float, seed: str = "c") -> DataFrame:
    """Clusters after a change of edges: those that a changed edge (l, r) touches are taken apart and merged anew,
    among their records and with the clusters that they have edges to; all others keep their cluster."""
    ends = changed.select(F.col("l").alias("record_id")).unionAll(changed.select(F.col("r").alias("record_id"))).distinct()
    touched = label.join(ends, "record_id").select("cluster").distinct()
    fresh = saved(label.join(touched, "cluster").select("record_id"), "fresh")
    near = edges.join(fresh.withColumnRenamed("record_id", "l"), "l", "left_semi").select(F.col("r").alias("record_id")).unionAll(edges.join(fresh.withColumnRenamed("record_id", "r"), "r", "left_semi").select(F.col("l").alias("record_id"))).distinct()
    reach = label.join(near, "record_id").select("cluster").distinct()
    part = saved(label.join(reach, "cluster").select("record_id").unionAll(fresh).distinct(), "part")
    inner = edges.join(part.withColumnRenamed("record_id", "l"), "l", "left_semi").join(part.withColumnRenamed("record_id", "r"), "r", "left_semi")
    return label.join(part, "record_id", "left_anti").select("record_id", "cluster").unionByName(strength_clusters(part, inner, theta, seed).select("record_id", "cluster"))


def intransitive(edges: DataFrame) -> DataFrame:
    """(a, b, c): edges a-b and b-c without a-c."""
    e = edges.select("l", "r").distinct()
    both = e.unionAll(e.select(F.col("r").alias("l"), F.col("l").alias("r")))
    two = both.select(F.col("l").alias("b"), F.col("r").alias("a")).join(both.select(F.col("l").alias("b"), F.col("r").alias("c")), "b").where("a < c")
    return two.join(e.select(F.col("l").alias("a"), F.col("r").alias("c")), ["a", "c"], "left_anti")


def transitive_closure(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """The contrast: (record_id, cluster) by connected components."""
    c = components(edges.select(F.col("l").alias("a"), F.col("r").alias("b")))
    return nodes.join(large(c.withColumnRenamed("node", "record_id")), "record_id", "left").select("record_id", F.coalesce("label", "record_id").alias("cluster"))


# ---------------------------------------------------------------- golden records

#: Ways to make one value of a cluster's values; nulls are dropped first.
POLICIES = {
    "most_frequent": lambda c: F.mode(c, deterministic=True),
    "average": lambda c: F.avg(c),
    "median": lambda c: F.median(c),
    "longest": lambda c: F.max_by(c, F.struct(F.length(c), c)),
    "min": lambda c: F.min(c),
    "max": lambda c: F.max(c),
    "all": lambda c: F.array_join(F.array_sort(F.collect_set(c)), "; "),
}


def consolidate(clusters: DataFrame, records: DataFrame, policy: dict[str, str]) -> DataFrame:
    """One row per cluster, each attribute by its policy: one shuffle on the cluster."""
    j = clusters.join(large(records), "record_id")
    return j.groupBy("cluster").agg(*[POLICIES[p](F.col(c)).alias(c) for c, p in policy.items()])


def first_by_priority(clusters: DataFrame, records: DataFrame, attr: str, priority: dict[str, int]) -> DataFrame:
    """The value from the best source that has one."""
    rank = F.coalesce(*[F.when(F.col("site") == s, F.lit(p)) for s, p in priority.items()], F.lit(1 << 20))
    j = clusters.join(records.where(F.col(attr).isNotNull()), "record_id")
    return j.groupBy("cluster").agg(F.min_by(attr, F.struct(rank, F.col("record_id"))).alias(attr))


# ---------------------------------------------------------------- measures of pairs and clusters


def pair_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """tp, fp, fn, precision, recall, f1 of pairs (l, r)."""
    f, t = found.select("l", "r").distinct().withColumn("f", F.lit(True)), truth.select("l", "r").distinct().withColumn("t", F.lit(True))
    c = f.join(large(t), ["l", "r"], "full").agg(F.count_if(F.col("f") & F.col("t")).alias("tp"), F.count_if(F.col("f") & F.col("t").isNull()).alias("fp"), F.count_if(F.col("f").isNull() & F.col("t")).alias("fn"))
    return with_f1(c)


def with_f1(c: DataFrame) -> DataFrame:
    p, r = F.col("tp") / F.nullif(F.col("tp") + F.col("fp"), F.lit(0)), F.col("tp") / F.nullif(F.col("tp") + F.col("fn"), F.lit(0))
    return c.withColumn("precision", F.round(p, 6)).withColumn("recall", F.round(r, 6)).withColumn("f1", F.round(2 * p * r / F.nullif(p + r, F.lit(0.0)), 6))


def cluster_quality(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Pair counts of two groupings (record_id, cluster) from the sizes of their meets: pairs are never made."""
    j = found.join(large(truth.withColumnRenamed("cluster", "t")), "record_id")
    p = lambda *c: j.groupBy(*c).agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(F.expr("n * (n - 1) div 2")), F.lit(0)).alias("p"))
    one = p("cluster", "t").select(F.col("p").alias("tp")).crossJoin(p("cluster").select(F.col("p").alias("f"))).crossJoin(p("t").select(F.col("p").alias("t")))  # three single rows
    return with_f1(one.select("tp", (F.col("f") - F.col("tp")).alias("fp"), (F.col("t") - F.col("tp")).alias("fn")))


def vectors_of(df: DataFrame, col: str) -> DataFrame:
    """MLlib vectors as arrays."""
    return df.withColumn(col, vector_to_array(col))

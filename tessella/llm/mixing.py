"""Mixing sources to target weights by Sainte-Lague apportionment, in DataFrame functions only.

Targets: source sizes in words; weights 1, 2, 3, repeating in code-point order of the sources (null last); a source's
target stops at ``max_epochs`` times its size and the excess goes to the others by weight until none is above. That is
the level L with sum(min(epochs*size, L*weight)) = total, found with running sums over the sources in the order of
their cap per weight.

Blocks: documents are dealt by a hash to shards of about ``shard_words`` words; in a shard they form one line of words
in seeded order, cut into equal blocks of about ``block_words`` words. A source of fewer than ``16 * block_words`` words is cut
into 16 blocks (of a word each where it has fewer), of which it plays as many as come nearest to its target, so that small
sources reach it too. For all others highest quotients t/(2k+1) give the integer number
of blocks, first to sources by target, then within a source to its shards by size. Only the last few seats are ranked:
round(t/x) seats with x just above the mean quotient never exceed the total and fall short of it by no more than the
number of parties, so that many quotients are enough. A shard plays all its blocks quota // n times and a seeded
choice of quota % n once more, so that no document is taken more often than ``max_epochs``.

A hot source has many shards, so no window holds more than a shard's documents or the list of shards of a source; the
windows over all sources see a row per source.
Nulls in text have size 0, null sources are a source; sizes of 0 take nothing. Repeated rows count each. An empty table
gives no rows. Equal rows of one id share the line in any order, with the same result for the pair.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from tessella.llm._store import saved

#: The plan is sent to all tasks up to so many sources; beyond, it is joined by source and salt.
MOST_SENT = 200_000
#: Into how many parts the join by shuffle deals each source.
SALTS = 64
#: A source of fewer blocks than this is cut into so many of its own.
OWN_BLOCKS = 16
#: Fixed value: a prime, so that strides through blocks are coprime with any smaller number of blocks.
PRIME = 2_147_483_647


def words_of(text: Column) -> Column:
    """Number of words ``[^\\x20\\x09-\\x0D]+``: places where one begins."""
    spaces = " \t\n\x0b\x0c\r"
    flat = F.translate(F.coalesce(text, F.lit("")), spaces, " " * len(spaces))
    return F.regexp_count(flat, F.lit("[^ ]+")).cast("long")


def _h(x: Column) -> Column:
    """A non-negative 60-bit number from md5, the same in other engines."""
    return F.conv(F.substring(F.md5(x), 1, 15), 16, 10).cast("long")


def source_targets(sizes: DataFrame, max_epochs: int = 3) -> DataFrame:
    """sizes(source, source_size) to (source, source_size, weight, target)."""
    by_name = Window.orderBy(F.col("source").isNull(), F.col("source").cast("binary"))
    w = sizes.withColumn("weight", ((F.row_number().over(by_name) - 1) % 3 + 1).cast("double"))
    w = w.withColumn("cap", F.col("source_size") * F.lit(float(max_epochs)))
    order = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").isNull(), F.col("source").cast("binary"))
    every = Window.partitionBy()
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    w = w.withColumn("total", F.sum("source_size").over(every).cast("double"))
    w = w.withColumn("level", (F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
    # the first source, in this order, whose cap is not below the level of those left: it and all after it share that level
    w = w.withColumn("_i", F.row_number().over(order))
    w = w.withColumn("level", F.min(F.when(F.col("cap") / F.col("weight") >= F.col("level"), F.struct("_i", "level"))).over(every)["level"])
    return w.select("source", "source_size", "weight", F.least("cap", F.coalesce("level", F.lit(float("inf"))) * F.col("weight")).alias("target"))


def sainte_lague(parties: DataFrame, weight: str, seats: str, group: list[str], key: str, cap: str) -> DataFrame:
    """Adds ``quota``: ``seats`` (one number per ``group``) dealt by highest quotients weight/(2k+1), none above ``cap``."""
    g = Window.partitionBy(*group)
    n, total = F.count(F.lit(1)).over(g), F.sum(F.col(weight)).over(g)
    p = parties.withColumn("_n", n).withColumn("_t", total)
    safe = F.when(F.col("_t") > 0, F.col("_t")).otherwise(F.lit(1.0))
    share = F.col(weight) * F.greatest(F.col(seats) - F.col("_n") / 2, F.lit(0.0)) / safe
    p = p.withColumn("_a", F.least(F.floor(share + 0.5), F.col(cap)).cast("long"))
    p = p.withColumn("_left", F.col(seats) - F.sum("_a").over(g))
    most = F.least(F.col(cap) - F.col("_a"), F.ceil(F.col(weight) / safe * F.col("_n")) + 2, F.greatest(F.col("_left"), F.lit(0))).cast("long")
    more = p.where(most > 0).select(*group, key, "_left", F.explode(F.sequence(F.lit(0).cast("long"), most - 1)).alias("_k"), weight, "_a")
    rank = F.row_number().over(Window.partitionBy(*group).orderBy(F.desc(F.col(weight) / (2 * (F.col("_a") + F.col("_k")) + 1)), key, "_k"))
    won = more.withColumn("_r", rank).where("_r <= _left").groupBy(*group, key).agg(F.count(F.lit(1)).alias("_more"))
    return p.join(won, [*group, key], "left").select(*parties.columns, (F.col("_a") + F.coalesce("_more", F.lit(0))).alias("quota"))


def source_key(source: Column) -> Column:
    """A key without nulls."""
    return F.coalesce(F.concat(F.lit("s"), source), F.lit("~"))


def _shares(docs: DataFrame, max_epochs: int, block_words: int, shard_words: int, seed: str, id_col: str) -> DataFrame:
    """One row per row of ``docs``: _id, _key, shard, size, source_size, target, taken."""
    # texts are read once; what is kept of them is three narrow columns
    sized = saved(docs.select(F.col(id_col).alias("_id"), "source", words_of(F.col("text")).alias("size")), "sizes")
    sizes = saved(sized.groupBy("source").agg(F.sum("size").alias("source_size")), "sources")
    few = sizes.count() <= MOST_SENT  # rows of about 50 bytes
    plan = source_targets(sizes, max_epochs).withColumn("n_shards", F.greatest(F.lit(1), F.ceil(F.col("source_size") / shard_words)).cast("long"))
    plan = plan.withColumn("_all", F.lit(0)).withColumn("blocks", F.greatest(F.lit(1), F.round(F.sum("target").over(Window.partitionBy()) / block_words)).cast("long"))
    plan = plan.withColumn("_cap", F.greatest(F.lit(1), F.ceil(F.col("source_size") * max_epochs / block_words)).cast("long")).withColumn("_key", source_key(F.col("source")))
    plan = sainte_lague(plan, "target", "blocks", ["_all"], "_key", "_cap").withColumnRenamed("quota", "source_blocks").select("_key", "source_size", "target", "n_shards", "source_blocks")
    line = sized.select("_id", source_key(F.col("source")).alias("_key"), F.col("size"), F.md5(F.concat(F.coalesce(F.col("_id").cast("string"), F.lit("")), F.lit(seed))).alias("_o"))
    # a hot source stays where it is, or is dealt by salt, and goes to its shards next
    if few:
        line = line.join(F.broadcast(plan), "_key")
    else:
        salted = plan.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        line = line.withColumn("_salt", F.conv(F.substring("_o", 1, 4), 16, 10).cast("int") % SALTS).join(salted, ["_key", "_salt"]).drop("_salt")
    line = line.withColumn("shard", _h(F.concat(F.lit(seed), F.coalesce(F.col("_id").cast("string"), F.lit("")))) % F.col("n_shards"))
    shard = line.groupBy("_key", "shard").agg(F.sum("size").alias("s"), F.first("source_blocks").alias("source_blocks"), F.first("target").alias("target"), F.first("source_size").alias("source_size"))
    small = F.col("source_size") < OWN_BLOCKS * block_words
    blocks = F.when(small, F.least(F.col("s"), F.lit(OWN_BLOCKS))).otherwise(F.round(F.col("s") / block_words))
    shard = shard.withColumn("n", F.greatest(F.lit(1), blocks).cast("long")).withColumn("w", F.col("s").cast("double")).withColumn("_cap", F.col("n") * max_epochs)
    quota = sainte_lague(shard, "w", "source_blocks", ["_key"], "shard", "_cap")
    own = F.least(F.floor(F.col("target") * F.col("n") / F.greatest(F.col("s"), F.lit(1)) + 0.5).cast("long"), F.col("_cap"))
    quota = quota.select("_key", "shard", F.col("s").alias("shard_words"), "n", F.when(small, own).otherwise(F.col("quota")).alias("quota"))
    at = line.withColumn("o", F.sum("size").over(Window.partitionBy("_key", "shard").orderBy("_o", "size").rowsBetween(Window.unboundedPreceding, 0)) - F.col("size"))
    j = at.join(quota, ["_key", "shard"])
    o, e, s, n = F.col("o"), F.col("o") + F.col("size"), F.col("shard_words"), F.col("n")
    extra, start = F.col("quota") % n, _h(F.concat(F.lit(seed), F.col("_key"), F.col("shard").cast("string"))) % n
    lo = F.greatest(F.lit(0), F.floor(o * n / s) - 1).cast("long")
    hi = F.least(n - 1, F.floor(e * n / s) + 1).cast("long")
    won = lambda b: (b * (F.lit(PRIME) % n) + start) % n < extra
    part = lambda b: F.greatest(F.lit(0).cast("long"), F.least(e, F.floor((b + 1) * s / n).cast("long")) - F.greatest(o, F.floor(b * s / n).cast("long")))
    once = F.aggregate(F.sequence(lo, hi), F.lit(0).cast("long"), lambda a, b: a + F.when(won(b), part(b)).otherwise(F.lit(0).cast("long")))
    taken = F.when(F.col("size") > 0, F.floor(F.col("quota") / n).cast("long") * F.col("size") + once).otherwise(F.lit(0).cast("long"))
    return j.select("_id", "_key", "shard", "size", "source_size", "target", taken.alias("taken"))


def mix_sources(docs: DataFrame, max_epochs: int = 3, block_words: int = 64, shard_words: int = 1 << 18, seed: str = "mix", id_col: str = "doc_id") -> DataFrame:
    """One row per row of ``docs``: id, size, source_size, target, taken."""
    return _shares(docs, max_epochs, block_words, shard_words, seed, id_col).select(F.col("_id").alias(id_col), "size", "source_size", "target", "taken")


def whole_copies(docs: DataFrame, max_epochs: int = 3, block_words: int = 64, shard_words: int = 1 << 18, seed: str = "mix", id_col: str = "doc_id") -> DataFrame:
    """(id, _key, copies) per id and source with copies: how often the mix plays it as a whole; _key is ``source_key``.

    taken/size is rounded down, and the rests of a shard, in order of size, are summed from a seeded start: where the sum
    passes a whole number there is one copy more. So each id has taken/size copies on average, and the words of a shard
    differ from those taken by no more than its longest document, as neighbours in the order are of like size.
    """
    shares = _shares(docs, max_epochs, block_words, shard_words, seed, id_col)
    one = shares.groupBy("_key", "shard", "_id").agg(F.sum("size").alias("size"), F.sum("taken").alias("taken")).where("taken > 0")
    # whole numbers, so that the sums do not depend on the order of adding
    rest = F.floor((F.col("taken") % F.col("size")) * F.lit(1 << 30) / F.col("size")).cast("long")
    order = Window.partitionBy("_key", "shard").orderBy("size", F.md5(F.concat(F.coalesce(F.col("_id").cast("string"), F.lit("")), F.lit(seed))))
    start = _h(F.concat(F.lit(seed), F.col("_key"), F.col("shard").cast("string"), F.lit("copies"))) % F.lit(1 << 30)
    upto = F.sum("_rest").over(order.rowsBetween(Window.unboundedPreceding, 0)) + start
    step = one.withColumn("_rest", rest).withColumn("_upto", upto)
    more = F.floor(F.col("_upto") / (1 << 30)) - F.floor((F.col("_upto") - F.col("_rest")) / (1 << 30))
    copies = F.floor(F.col("taken") / F.col("size")) + more
    return step.select(F.col("_id").alias(id_col), "_key", copies.cast("int").alias("copies")).where("copies > 0")


def op8_source_mix(spark, sf_dir: str) -> DataFrame:
    return mix_sources(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text"))


OP8_SQL = r"""
WITH sized AS (SELECT doc_id, source, coalesce('s' || source, '~') AS k, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
sizes AS (SELECT source, k, CAST(sum(size) AS BIGINT) AS source_size FROM sized GROUP BY ALL),
weighted AS (SELECT *, CAST((row_number() OVER (ORDER BY source IS NULL, encode(source)) - 1) % 3 + 1 AS DOUBLE) AS weight, 3.0::DOUBLE * source_size AS cap FROM sizes),
levels AS (SELECT *, row_number() OVER o AS i, (sum(source_size) OVER ()::DOUBLE - coalesce(sum(cap) OVER o, 0)) / (sum(weight) OVER () - coalesce(sum(weight) OVER o, 0)) AS lv
  FROM weighted WINDOW o AS (ORDER BY cap / weight, source IS NULL, encode(source) ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
targets AS (SELECT k, source_size, least(cap, coalesce((SELECT arg_min(lv, i) FROM levels WHERE cap / weight >= lv), 'inf'::DOUBLE) * weight) AS target FROM levels),
plan0 AS (SELECT *, greatest(1, CAST(ceil(source_size / 262144) AS BIGINT)) AS n_shards, greatest(1, CAST(round(sum(target) OVER () / 64) AS BIGINT)) AS blocks, greatest(1, CAST(ceil(source_size * 3 / 64) AS BIGINT)) AS cap, count(*) OVER () AS np, sum(target) OVER () AS tt FROM targets),
plan1 AS (SELECT *, least(CAST(floor(target * greatest(blocks - np / 2, 0) / (CASE WHEN tt > 0 THEN tt ELSE 1 END) + 0.5) AS BIGINT), cap) AS a FROM plan0),
plan2 AS (SELECT *, blocks - CAST(sum(a) OVER () AS BIGINT) AS lft FROM plan1),
cand AS (SELECT k, lft, target / (2 * (a + unnest(range(0, greatest(0, least(cap - a, CAST(ceil(target / (CASE WHEN tt > 0 THEN tt ELSE 1 END) * np) AS BIGINT) + 2, lft))))) + 1) AS quo FROM plan2),
won AS (SELECT k, count(*) AS more FROM (SELECT *, row_number() OVER (ORDER BY quo DESC, k) AS r FROM cand) WHERE r <= lft GROUP BY k),
plan AS (SELECT p.*, a + coalesce(more, 0) AS source_blocks FROM plan2 p LEFT JOIN won USING (k)),
line AS (SELECT doc_id, k, size, md5(doc_id::VARCHAR || 'mix') AS o, ('0x' || substr(md5('mix' || doc_id::VARCHAR), 1, 15))::BIGINT % n_shards AS shard, source_blocks, source_size, target FROM sized JOIN plan USING (k)),
sh0 AS (SELECT k, shard, CAST(sum(size) AS BIGINT) AS s, first(source_blocks) AS sb, first(source_size) AS ss, first(target) AS tg FROM line GROUP BY ALL),
sh1 AS (SELECT *, greatest(1, CASE WHEN ss < 1024 THEN least(s, 16) ELSE CAST(round(s / 64) AS BIGINT) END) AS n, CAST(count(*) OVER (PARTITION BY k) AS BIGINT) AS np, CAST(sum(s) OVER (PARTITION BY k) AS DOUBLE) AS tt FROM sh0),
sh2 AS (SELECT *, least(CAST(floor(s::DOUBLE * greatest(sb - np / 2, 0) / (CASE WHEN tt > 0 THEN tt ELSE 1 END) + 0.5) AS BIGINT), 3 * n) AS a FROM sh1),
sh3 AS (SELECT *, sb - CAST(sum(a) OVER (PARTITION BY k) AS BIGINT) AS lft FROM sh2),
shc AS (SELECT k, shard, lft, s::DOUBLE / (2 * (a + unnest(range(0, greatest(0, least(3 * n - a, CAST(ceil(s / (CASE WHEN tt > 0 THEN tt ELSE 1 END) * np) AS BIGINT) + 2, lft))))) + 1) AS quo FROM sh3),
shw AS (SELECT k, shard, count(*) AS more FROM (SELECT *, row_number() OVER (PARTITION BY k ORDER BY quo DESC, shard) AS r FROM shc) WHERE r <= lft GROUP BY ALL),
quota AS (SELECT h.k, h.shard, s, n, CASE WHEN ss < 1024 THEN least(CAST(floor(tg * n / greatest(s, 1) + 0.5) AS BIGINT), 3 * n) ELSE a + coalesce(more, 0) END AS quota, ('0x' || substr(md5('mix' || h.k || h.shard::VARCHAR), 1, 15))::BIGINT % n AS st FROM sh3 h LEFT JOIN shw w ON h.k = w.k AND h.shard = w.shard),
pos AS (SELECT *, CAST(sum(size) OVER (PARTITION BY k, shard ORDER BY o, size ROWS UNBOUNDED PRECEDING) AS BIGINT) - size AS b0 FROM line),
j AS (SELECT doc_id, size, source_size, target, b0, b0 + size AS e, s, n, quota, st, quota % n AS extra FROM pos JOIN quota USING (k, shard))
SELECT doc_id, size, source_size, target, CASE WHEN size > 0 THEN (quota // n) * size + CAST(coalesce(list_sum(list_transform(range(greatest(0, CAST(floor(b0 * n / s) AS BIGINT) - 1), least(n - 1, CAST(floor(e * n / s) AS BIGINT) + 1) + 1),
  lambda b: CASE WHEN (b * (2147483647 % n) + st) % n < extra THEN greatest(0, least(e, CAST(floor((b + 1) * s / n) AS BIGINT)) - greatest(b0, CAST(floor(b * s / n) AS BIGINT))) ELSE 0 END)), 0) AS BIGINT) ELSE 0 END AS taken
FROM j
"""

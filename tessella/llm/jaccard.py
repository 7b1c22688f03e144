"""N-gram Jaccard join by blocked sparse matrix products of the document by n-gram incidence.

1. Rows with the same set of shingles are one class (128-bit fingerprint of the set); all that follows is on classes.
2. In how many classes a shingle occurs is counted by exchange (``_exchange``): each block of documents asks the shards of
   its distinct shingles and gets one byte for each back. A class of n shingles of which fewer than ``threshold`` * n occur elsewhere
   cannot link with anything (size-derived bound) and is done.
3. Of the rest, the rarest n - ceil(threshold * n) + 1 shingles are the prefix: linked classes share one of them.
   Connected candidates are cut into blocks of about ``block_docs`` classes of like size; two blocks meet when
   they share a prefix shingle and their sizes are near enough.
4. For two blocks, overlaps are accumulated over column chunks of the incidence product, and pairs that can no longer
   reach the overlap that their sizes ask for are discarded. Only a spanning forest of the links leaves the task, with
   each class's number of links; pairs within a group never do, however large the group.
5. Components of the forest give component_id, the smallest id of its rows.

No candidate is capped or dropped. A hot group of copies is one class; a hot group of near copies is many blocks.
Null, empty and blank texts have no shingles and link with nothing; a text of fewer than k words has its whole sequence
as one; repeated ids are rows of their own; an empty table gives no rows; further columns stay out. Ids are integers; a row
without id takes part, but names no component (null, where no other row of its component has an id).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessella.llm._blocks import counted, get_block, put_block
from tessella.llm._exchange import ASKED_DDL, FAN, KeyCounts, Radix, ask_rows, exchange
from tessella.llm._graph import components
from tessella.llm._store import SMALL_BATCHES, parts_for, saved, shared_dir
from tessella.llm._words import NON_SPACE, Words, gathered, mix, shingles, trim

_U = np.uint64


class ShingleSets:
    """Distinct shingles of the rows of a table: ``row`` and ``hash`` sorted by both, ``n`` per row, ``key`` (hex) per row."""

    def __init__(self, texts: pa.Array, k: int):
        w = Words(texts, NON_SPACE)
        row, h = shingles(w, k)
        order = np.argsort(h).astype(np.int32)  # by hash, then by row: a stable sort of 16 bits is by radix
        order = order[np.argsort(row[order].astype(np.uint16 if w.n_docs <= 1 << 16 else np.int64), kind="stable")]
        row, h = row[order], h[order]
        new = np.append(True, (row[1:] != row[:-1]) | (h[1:] != h[:-1])) if len(h) else np.zeros(0, bool)
        self.row, self.hash = row[new], h[new]
        self.n = np.bincount(self.row, minlength=w.n_docs)
        self.first = np.append(0, np.cumsum(self.n))
        sums = []
        for salt in (0x13198A2E03707344, 0xA4093822299F31D0):
            run = np.append(_U(0), np.cumsum(mix(self.hash ^ _U(salt)), dtype=_U))
            sums.append(mix((run[self.first[1:]] - run[self.first[:-1]]) + self.n.astype(_U) * _U(salt | 1)))
        self.key = np.stack(sums, 1).astype(">u8")

    def names(self) -> list[str]:
        return [x.tobytes().hex() for x in self.key]


def prefix_size(n: np.ndarray, percent: int) -> np.ndarray:
    """n - ceil(percent/100 * n) + 1 in integers."""
    return n - -(-percent * n // 100) + 1


def _code(df: np.ndarray) -> np.ndarray:
    """A byte that grows with the count: 0 for 1, exact to 17, then by powers."""
    d = np.maximum(df, 1)
    return np.where(d <= 17, d - 1, np.minimum(255, 17 + np.log(np.maximum(d, 17) / 17) * 12)).astype(np.uint8)


class ShingleCounts(KeyCounts):
    """Answers a shingle with the code of its count."""

    kinds = (np.uint8,)

    def values(self, keys: np.ndarray, total: np.ndarray, dest: int) -> tuple[list[np.ndarray], tuple[int, int, int]]:
        return [_code(total)], (0, 0, 0)


def link_forest(n: np.ndarray, first: np.ndarray, hashes: np.ndarray, left: np.ndarray, percent: int, chunk: int = 2048) -> tuple[np.ndarray, np.ndarray]:
    """(parent, links) of rows by the blocked product; ``left`` marks the rows of the first block; pairs are first by
    second, or all where there is one block only."""
    m = len(n)
    row = np.repeat(np.arange(m), n)
    cols, inverse, count = np.unique(hashes, return_inverse=True, return_counts=True)
    shared = count[inverse] > 1
    row, col = row[shared], inverse[shared]
    _, col = np.unique(col, return_inverse=True)
    a, b = (np.flatnonzero(left), np.flatnonzero(~left)) if not left.all() else (np.arange(m), np.arange(m))
    need = -(-percent * (n[a][:, None] + n[b][None, :]) // (100 + percent))  # least overlap o with 100 o >= percent (x + y - o)
    got = np.zeros((len(a), len(b)), np.int64)
    rest = np.bincount(row, minlength=m)
    order = np.argsort(col, kind="stable")
    row, col = row[order], col[order]
    width = int(col[-1]) + 1 if len(col) else 0
    live_a, live_b = np.arange(len(a)), np.arange(len(b))
    for c in range(0, width, chunk):
        lo, hi = np.searchsorted(col, [c, c + chunk])
        x = np.zeros((m, min(chunk, width - c)), np.float32)
        x[row[lo:hi], col[lo:hi] - c] = 1
        got[np.ix_(live_a, live_b)] += np.rint(x[a[live_a]] @ x[b[live_b]].T).astype(np.int64)
        rest -= np.bincount(row[lo:hi], minlength=m)
        can = got + np.minimum(rest[a][:, None], rest[b][None, :]) >= need
        live_a, live_b = np.flatnonzero(can.any(1)), np.flatnonzero(can.any(0))
        if not len(live_a):
            break
    link = np.zeros((m, m), bool)
    link[np.ix_(a, b)] = got >= need
    link |= link.T
    np.fill_diagonal(link, False)
    parent, seen = np.arange(m), np.zeros(m, bool)
    for root in range(m):
        if seen[root] or not link[root].any():
            continue
        seen[root], front = True, [root]
        while front:
            i = front.pop()
            new = np.flatnonzero(link[i] & ~seen)
            parent[new], seen[new] = i, True
            front.extend(new.tolist())
    return parent, link.sum(1)


def jaccard_join(docs: DataFrame, k: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text", block_docs: int = 512, block_grams: int = 1 << 20, block_bytes: int = 4 << 20, shard_input: int = 2 << 20, fan: int = FAN) -> DataFrame:
    """One row per row of ``docs``: id, n_shingles, class_id (hex), component_id, n_links (other sets that it links with)."""
    if not 50 <= percent <= 100:
        raise ValueError("percent must be 50 to 100")
    spark, base = docs.sparkSession, shared_dir(docs.sparkSession, "shingle-blocks")
    radix, counts = Radix(parts_for(docs, shard_input), fan), ShingleCounts()
    plain = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for seq, t in enumerate(gathered(batches, "text", block_bytes)):
            sets = ShingleSets(t["text"], k)
            uri = put_block(base, t, f"{TaskContext.get().partitionId()}-{seq}-")
            once = np.zeros(len(sets.n), bool)
            once[np.unique(sets.key, axis=0, return_index=True)[1]] = True  # one copy of a set in a block counts
            yield from ask_rows(uri, 0, counts.split(counted(sets.hash[once[sets.row]]), radix, 0))
        trim()

    answers = exchange(plain.mapInArrow(ask, ASKED_DDL), counts, radix, base).select("block", "dest", "blob")
    held = pa.schema([("id", pa.int64()), ("class", pa.string()), ("n", pa.int64()), ("prefix", pa.list_(pa.int64())), ("grams", pa.binary())])

    def candidates(group: pa.Table) -> pa.Table:
        trim()
        block = get_block(group["block"][0].as_py())
        sets = ShingleSets(block["text"], k)
        _, once = np.unique(sets.key, axis=0, return_index=True)
        keys, _ = counted(sets.hash)
        (code,) = counts.collect((keys,), radix, 0, zip(group["dest"].to_pylist(), group["blob"].to_pylist(), strict=True))
        df = code[np.searchsorted(keys, sets.hash)]
        shared = np.bincount(sets.row, df > 0, len(sets.n))
        keep = [i for i in once.tolist() if sets.n[i] and 100 * shared[i] >= percent * sets.n[i]]
        size = prefix_size(sets.n, percent)
        names, prefix, grams = sets.names(), [], []
        for i in keep:
            h, d = sets.hash[sets.first[i] : sets.first[i + 1]], df[sets.first[i] : sets.first[i + 1]]
            head = np.lexsort((h, d))[: size[i]]
            prefix.append(h[head][d[head] > 0].view(np.int64))
            grams.append(h.tobytes())
        every = pa.table([block["id"], pa.array(names, pa.string()), pa.array(sets.n, pa.int64()), pa.nulls(len(names), pa.list_(pa.int64())), pa.nulls(len(names), pa.binary())], schema=held)
        some = pa.table([pa.nulls(len(keep), pa.int64()), pa.array([names[i] for i in keep], pa.string()), pa.array(sets.n[keep], pa.int64()), pa.array(prefix, pa.list_(pa.int64())), pa.array(grams, pa.binary())], schema=held)
        return pa.concat_tables([every, some])

    # a row per document without grams, and a row per block and candidate class with them
    found = saved(answers.repartition(max(8, radix.shards // 4), "block").groupBy("block").applyInArrow(candidates, "id long, class string, n long, prefix array<long>, grams binary"), "shingle-classes", SMALL_BATCHES)
    rows = found.where("grams is null").select("id", "n", "class")
    kept = saved(found.where("grams is not null").groupBy("class").agg(F.first("n").alias("n"), F.first("prefix").alias("prefix"), F.first("grams").alias("grams")), "candidates")

    grams = kept.select("class", F.explode("prefix").alias("g"))
    # grouped by another form of the key, so that the join deals both sides itself and may split a hot shingle
    lead = grams.groupBy(F.struct("g").alias("k")).agg(F.min("class").alias("b"), F.count(F.lit(1)).alias("c")).where("c > 1").select("k.g", "b")
    group = components(grams.join(lead, "g").where("class <> b").select(F.col("class").alias("a"), "b"))
    group = group.withColumnRenamed("node", "class").withColumnRenamed("label", "group")
    sizes = group.groupBy("group").agg(F.count(F.lit(1)).alias("m"))
    level = F.floor(F.log("n") / F.log(F.lit(100 / percent)) + 1e-9).cast("long")
    placed = kept.select("class", "n").join(group, "class").join(sizes, "group").withColumn("level", level)
    some = F.greatest(F.lit(8), F.least(F.lit(block_docs), F.floor(F.lit(block_grams) / F.pow(F.lit(100 / percent), F.col("level")))))
    part = F.pmod(F.xxhash64("class"), F.ceil(F.col("m") / some))
    placed = saved(placed.select("class", "group", "level", F.concat_ws("/", "group", "level", part).alias("cell")), "cells")
    cells = placed.groupBy("group").agg(F.countDistinct("cell").alias("cells")).where("cells > 1")
    meet = grams.join(placed.join(cells, "group", "left_semi"), "class").select("g", "cell", "level").distinct()
    pairs = meet.alias("x").join(meet.alias("y"), "g").where("x.cell < y.cell and abs(x.level - y.level) <= 1").select(F.col("x.cell").alias("p"), F.col("y.cell").alias("q")).distinct()
    pairs = pairs.unionAll(placed.select(F.col("cell").alias("p"), F.col("cell").alias("q")).distinct())
    sides = pairs.select("p", "q", F.explode(F.array_distinct(F.array("p", "q"))).alias("cell"))
    work = sides.join(placed.select("class", "cell"), "cell").join(kept.select("class", "n", "grams"), "class").select("p", "q", "class", (F.col("cell") == F.col("p")).alias("left"), "n", "grams")

    def product(t: pa.Table) -> pa.Table:
        n = t["n"].to_numpy()
        parent, links = link_forest(n, np.append(0, np.cumsum(n)), np.frombuffer(b"".join(t["grams"].to_pylist()), _U), t["left"].to_numpy(), percent)
        names = t["class"].combine_chunks()
        return pa.table({"a": names, "b": names.take(pa.array(parent)), "links": pa.array(links, pa.int64())})

    forest = saved(work.groupBy("p", "q").applyInArrow(product, "a string, b string, links long"), "links")
    comp = components(forest.select("a", "b"))
    links = forest.groupBy(F.col("a").alias("class")).agg(F.sum("links").alias("n_links")).where("n_links > 0")
    classes = rows.where("n > 0").groupBy("class").agg(F.min("id").alias("low"), F.count(F.lit(1)).alias("copies"))
    linked = classes.join(comp.withColumnRenamed("node", "class"), "class").join(links, "class", "left")
    lowest = linked.groupBy("label").agg(F.min("low").alias("component_id"))
    linked = linked.join(lowest, "label").select("class", "component_id", F.coalesce("n_links", F.lit(0)).alias("n_links"))
    copies = classes.where("copies > 1").join(linked, "class", "left_anti").select("class", F.col("low").alias("component_id"), F.lit(0).cast("long").alias("n_links"))
    known = linked.unionAll(copies)
    out = rows.where("n > 0").join(known, "class", "left").unionAll(rows.where("n = 0").select("class", "id", "n", F.lit(None).cast("long"), F.lit(None).cast("long")))
    return out.select(F.col("id").alias(id_col), F.col("n").alias("n_shingles"), F.col("class").alias("class_id"), F.coalesce("component_id", "id").alias("component_id"), F.coalesce("n_links", F.lit(0)).alias("n_links"))


def op5_ngram_jaccard(spark, sf_dir: str) -> DataFrame:
    got = jaccard_join(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
    return got.select("doc_id", "n_shingles", "component_id", "n_links")

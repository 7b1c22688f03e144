"""Benchmark decontamination with a distributed positional inverted index.

Documents are indexed in blocks: an index row holds, for one block of documents, its distinct terms (64-bit hashes,
sorted), the lists of their positions, and where the documents begin. Positions run through the block with a gap
between documents, so nothing matches across two of them. The index is a table in the shared folder; any number of
query sets can be run against it.

A phrase is looked up from its rarest term in the block: that term's list, less the term's offset, gives the places
where the phrase could begin; each further list, less its own offset, is intersected with what is left. All phrases of
a query set are run together as arrays (``phrase_hits``). ``near_matches`` returns the proximity matches of a corpus: the
places from which on all words of an item occur within a span, in any order, found from the item's rarest term.

The query set is sent to the tasks in chunks of at most ``chunk_items`` items, and the item texts of a chunk have at most
``chunk_bytes`` bytes (or are one item), whatever the size of the benchmark; the driver holds two chunks at a time, and the
answers to each but a single one are a table. Hot passages cost their postings only: no pair of documents is ever made.

Words are ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+`` after lower-casing A-Z. Null or empty texts have no words; items without
words match nothing; repeated documents are rows of their own; an empty table of documents gives no rows, one of items
no hits; further columns stay out. Ids of documents are integers or null. Ids of items are compared as strings, and
rows of one id are one item; the words of an item without id hit, but it is named by no id.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessella.llm._blocks import pack, unpack
from tessella.llm._store import SMALL_BATCHES, saved
from tessella.llm._words import ALNUM_WIDE, Words, gathered

_INDEX = "block string, ids array<long>, n_words binary, first binary, terms binary, counts binary, positions binary"


def positional_index(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 4 << 20) -> DataFrame:
    """The index of ``docs``, one row per block, written to the shared folder. Ids must be integers."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for seq, t in enumerate(gathered(batches, "text", block_bytes)):
            w = Words(t["text"], ALNUM_WIDE)
            pos = (np.arange(len(w.hash)) + w.doc).astype(np.int32)  # a gap of one after each document
            order = np.argsort(w.hash, kind="stable")
            h = w.hash[order]
            new = np.flatnonzero(np.append(True, h[1:] != h[:-1])) if len(h) else np.zeros(0, np.int64)
            counts = np.diff(np.append(new, len(h)))
            step = np.diff(pos[order], prepend=np.int32(0)).astype(np.int32)
            name = f"{TaskContext.get().partitionId()}-{seq}"
            ids = pa.ListArray.from_arrays(pa.array([0, t.num_rows], pa.int32()), t["id"].combine_chunks())
            row = [pack(np.diff(w.first).astype(np.int32)), pack((w.first[:-1] + np.arange(w.n_docs)).astype(np.int32)), h[new].tobytes(), pack(counts.astype(np.int32)), pack(step)]
            yield pa.RecordBatch.from_arrays([pa.array([name]), ids, *(pa.array([x], pa.binary()) for x in row)], [c.split()[0] for c in _INDEX.split(", ")])

    return saved(docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text")).mapInArrow(run, _INDEX), "positional-index", SMALL_BATCHES)


class Block:
    """One index row, opened."""

    def __init__(self, row: dict):
        self.ids, self.n_words, self.first = pa.array(row["ids"], pa.int64()), unpack(row["n_words"], np.int32), unpack(row["first"], np.int32)
        self.terms, counts = np.frombuffer(row["terms"], np.uint64), unpack(row["counts"], np.int32)
        self.begin = np.append(0, np.cumsum(counts, dtype=np.int64))
        self.positions = np.cumsum(unpack(row["positions"], np.int32), dtype=np.int32)

    def rank(self, terms: np.ndarray) -> np.ndarray:
        """Numbers of the terms' lists, -1 for a term that does not occur."""
        if not len(self.terms):
            return np.full(len(terms), -1)
        at = np.minimum(np.searchsorted(self.terms, terms), len(self.terms) - 1)
        return np.where(self.terms[at] == terms, at, -1)

    def phrases(self, terms: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(phrase number, position where it begins) of all exact matches; phrase p has the next sizes[p] terms."""
        rank, begin = self.rank(terms), np.append(0, np.cumsum(sizes))[:-1]
        df = np.where(rank >= 0, self.begin[rank + 1] - self.begin[rank], 0)
        whole = np.flatnonzero((np.minimum.reduceat(df, begin) if len(df) else df) > 0)
        if not len(whole):
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        most = int(sizes[whole].max())
        col = np.arange(most)
        at = begin[whole][:, None] + np.minimum(col, sizes[whole][:, None] - 1)
        live = col < sizes[whole][:, None]
        order = np.argsort(np.where(live, df[at], np.iinfo(np.int64).max), axis=1, kind="stable")  # rarest term first
        lists = rank[np.take_along_axis(at, order, 1)]
        n = df[np.take_along_axis(at, order[:, :1], 1)][:, 0]
        which = np.repeat(np.arange(len(whole)), n)
        inner = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        start = self.positions[self.begin[lists[which, 0]] + inner].astype(np.int64) - order[which, 0]
        # (list, position) as one number: sorted within the lists of this query set
        used = np.unique(lists[live[:, : lists.shape[1]]])
        length = self.begin[used + 1] - self.begin[used]
        span = int(self.positions.max()) + most + 2
        key = np.repeat(np.arange(len(used)) * span, length) + self.positions[np.repeat(self.begin[used], length) + np.arange(length.sum()) - np.repeat(np.cumsum(length) - length, length)]
        small = np.searchsorted(used, lists)
        for k in range(1, most):
            todo = sizes[whole][which] > k
            want = small[which, k] * span + start + order[which, k]
            at_key = np.minimum(np.searchsorted(key, want), len(key) - 1)
            keep = (~todo | (key[at_key] == want)) & (start >= 0)
            which, start = which[keep], start[keep]
        return whole[which], start

    def near(self, terms: np.ndarray, span: int) -> np.ndarray:
        """Positions p such that all ``terms`` occur in p .. p+span-1 and one of them at p, from the rarest list."""
        rank = self.rank(np.unique(terms))
        if not len(rank) or rank.min() < 0:
            return np.zeros(0, np.int64)
        lists = sorted((self.positions[self.begin[r] : self.begin[r + 1]].astype(np.int64) for r in rank), key=len)
        begin = np.unique(np.concatenate(lists))
        low = np.searchsorted(lists[0], begin)
        begin = begin[(low < len(lists[0])) & (lists[0][np.minimum(low, len(lists[0]) - 1)] < begin + span)]
        for other in lists[1:]:
            at = np.searchsorted(other, begin)
            begin = begin[(at < len(other)) & (other[np.minimum(at, len(other) - 1)] < begin + span)]
        doc = lambda p: np.searchsorted(self.first, p, "right")
        last = np.zeros(len(begin), np.int64)
        for other in lists:
            last = np.maximum(last, other[np.minimum(np.searchsorted(other, begin), len(other) - 1)]) if len(begin) else last
        return begin[doc(begin) == doc(last)]


def item_windows(texts: list[str], window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(terms, sizes, item number) of all windows of the items."""
    w = Words(pa.array(texts, pa.string()), ALNUM_WIDE)
    n = np.diff(w.first)
    size = np.minimum(n, window)
    many = np.where(n > 0, n - size + 1, 0)
    owner = np.repeat(np.arange(len(n)), many)
    begin = w.first[:-1][owner] + np.arange(len(owner)) - np.repeat(np.cumsum(many) - many, many)
    sizes = size[owner]
    at = np.repeat(begin - (np.cumsum(sizes) - sizes), sizes) + np.arange(sizes.sum())
    return w.hash[at], sizes, owner


def _chunks(benchmark: DataFrame, id_col: str, text_col: str, chunk_items: int, chunk_bytes: int) -> Iterator[tuple[list[str | None], list[str]]]:
    """(ids, texts) of the query set in bounded chunks, through an iterator that holds one partition on the driver at a time."""
    ids, texts, size = [], [], 0
    for r in benchmark.select(F.col(id_col).cast("string"), F.col(text_col)).where(F.col(text_col).isNotNull()).toLocalIterator():
        n = len(r[1].encode())
        if ids and (len(ids) >= chunk_items or size + n > chunk_bytes):
            yield ids, texts
            ids, texts, size = [], [], 0
        ids.append(r[0])
        texts.append(r[1])
        size += n
    yield ids, texts


def _asked(index: DataFrame, chunks: Iterator[tuple[list[str | None], list[str]]], prepare: Callable, answer: Callable, schema: str) -> list[DataFrame]:
    """``answer(block row, opened block, prepare(ids, texts))`` on each index row, for each chunk; a single chunk's is not run yet."""
    sc, outs, chunk = index.sparkSession.sparkContext, [], next(chunks)
    while chunk is not None:
        sent = sc.broadcast(prepare(*chunk))

        def run(batches: Iterator[pa.RecordBatch], sent=sent) -> Iterator[pa.RecordBatch]:
            for b in batches:
                for i in range(b.num_rows):
                    row = b.slice(i, 1).to_pylist()[0]
                    yield answer(row, Block(row), sent.value)

        out, chunk = index.mapInArrow(run, schema), next(chunks, None)
        if outs or chunk is not None:
            out = saved(out, "index-answers", 8)
            sent.destroy()
        outs.append(out)
    return outs


def phrase_hits(index: DataFrame, benchmark: DataFrame, window: int = 10, id_col: str = "item_id", text_col: str = "text", chunk_items: int = 20_000, chunk_bytes: int = 16 << 20) -> DataFrame:
    """Per document: doc_id, n_words, hits (begin and end words of what is hit), items (sorted ids of items with a match).

    Several chunks are run one after another over the index and their answers joined by block and row.
    """

    def answer(row: dict, block: Block, sent: tuple) -> pa.RecordBatch:
        ids, terms, sizes, owner = sent
        p, at = block.phrases(terms, sizes)
        doc = np.searchsorted(block.first, at, "right") - 1
        order = np.lexsort((at, doc))
        p, at, doc = p[order], at[order], doc[order]
        cut = np.searchsorted(doc, np.arange(len(block.ids) + 1))
        hits, names = [], []
        for d in range(len(block.ids)):
            a, z = cut[d], cut[d + 1]
            begin = at[a:z] - block.first[d]
            hits.append(np.stack([begin, begin + sizes[p[a:z]]], 1).ravel().tolist() if z > a else [])
            names.append(sorted({ids[i] for i in np.unique(owner[p[a:z]]).tolist()} - {None}) if z > a else [])
        n = len(block.ids)
        cols = [pa.array([row["block"]] * n, pa.string()), pa.array(range(n), pa.int64()), block.ids, pa.array(block.n_words, pa.int64()), pa.array(hits, pa.list_(pa.int64())), pa.array(names, pa.list_(pa.string()))]
        return pa.RecordBatch.from_arrays(cols, ["block", "row", "doc_id", "n_words", "hits", "items"])

    outs = _asked(index, _chunks(benchmark, id_col, text_col, chunk_items, chunk_bytes), lambda ids, texts: (ids, *item_windows(texts, window)), answer, "block string, row long, doc_id long, n_words long, hits array<long>, items array<string>")
    if len(outs) == 1:
        return outs[0].drop("block", "row")
    out = reduce(DataFrame.unionAll, outs).groupBy("block", "row", "doc_id", "n_words")
    return out.agg(F.flatten(F.collect_list("hits")).alias("hits"), F.array_sort(F.array_distinct(F.flatten(F.collect_list("items")))).alias("items")).drop("block", "row")


def near_matches(index: DataFrame, queries: DataFrame, span: int, id_col: str = "item_id", text_col: str = "text", chunk_items: int = 20_000, chunk_bytes: int = 16 << 20) -> DataFrame:
    """Proximity matches, one row each: doc_id, item_id (as string), begin.

    From word ``begin`` of the document on, all distinct words of the item occur within ``span`` words, in any order, and one
    of them is at ``begin``. Items without words match nothing.
    """

    def prepare(ids: list[str | None], texts: list[str]) -> tuple:
        w = Words(pa.array(texts, pa.string()), ALNUM_WIDE)
        return ids, [np.unique(w.hash[a:z]) for a, z in zip(w.first[:-1], w.first[1:], strict=True)]

    def answer(row: dict, block: Block, sent: tuple) -> pa.RecordBatch:
        found, names = [np.zeros(0, np.int64)], []
        for name, terms in zip(*sent, strict=True):
            found.append(block.near(terms, span))
            names += [name] * len(found[-1])
        at = np.concatenate(found)
        doc = np.searchsorted(block.first, at, "right") - 1
        return pa.RecordBatch.from_arrays([block.ids.take(pa.array(doc)), pa.array(names, pa.string()), pa.array(at - block.first[doc], pa.int64())], ["doc_id", "item_id", "begin"])

    return reduce(DataFrame.unionAll, _asked(index, _chunks(queries, id_col, text_col, chunk_items, chunk_bytes), prepare, answer, "doc_id long, item_id string, begin long"))


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = 10, **options) -> DataFrame:
    """Per row of ``docs``: doc_id, n_words, n_hit (words inside an occurrence of a window), n_items, items_sha256, contaminated."""
    found = phrase_hits(positional_index(docs), benchmark, window, **options)
    # begin and end words in pairs, in order; words between are counted once
    at = F.transform(F.sequence(F.lit(0), (F.size("hits") / 2).cast("int") - 1), lambda i: F.struct(F.get("hits", (2 * i).cast("int")).alias("a"), F.get("hits", (2 * i + 1).cast("int")).alias("z")))
    none = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).cast("long").alias("reach"))
    more = lambda s, x: F.struct((s["n"] + F.greatest(F.lit(0), x["z"] - F.greatest(x["a"], s["reach"]))).alias("n"), F.greatest(s["reach"], x["z"]).alias("reach"))
    n_hit = F.when(F.size("hits") > 0, F.aggregate(F.array_sort(at), none, more)["n"]).otherwise(F.lit(0)).cast("long")
    sha = F.sha2(F.array_join("items", ","), 256)
    return found.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), sha.alias("items_sha256"), (F.size("hits") > 0).alias("contaminated"))


def op7_benchmark_index(spark, sf_dir: str) -> DataFrame:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    return contamination(read("documents").select("doc_id", "text"), read("benchmark").select("item_id", "text"))

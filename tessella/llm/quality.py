"""Quality classifier: histogram gradient-boosted trees over document statistics.

Statistics of a text (shares of byte classes, word and line shapes, repetition) are computed for whole batches as arrays.
Trees are grown level by level on binned statistics, from histograms of gradients, and then flattened into arrays:
one array each for the split statistic, its threshold and the leaf values, nodes of a tree in heap order, so that a
batch goes down all trees with a few numpy gathers per level.

Learning uses at most ``max_train_rows`` labelled rows, those lowest in md5 order of the id: a bounded, documented
sample that grows no further with the input. Rows whose crc32(id) mod 5 is 0 are held out. Labels, language, source and
id never are inputs of a score. Everything else covers all rows and whole texts.

Null and empty texts get the statistics of an empty text and so a score; rows without a label only get a score; null
labels teach nothing; of repeated labels of an id the highest counts; with no labels at all every score is 0.5. Rows without
id are scored and never learned from (held out). Repeated rows get equal scores. An empty table gives no rows. Columns of
the result's names, in any case, give way to it; all others are kept.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField

from tessella.llm._rows import with_columns
from tessella.llm._words import NON_SPACE, Words, mix, pieces, shingles, text_buffers


def _class(*chars: int | range) -> np.ndarray:
    table = np.zeros(256, bool)
    for c in chars:
        table[c] = True
    return table


def _ranges(*spans: tuple[int, int]) -> np.ndarray:
    table = np.zeros(256, bool)
    for a, b in spans:
        table[a : b + 1] = True
    return table


#: Byte classes whose shares are statistics.
CLASSES: dict[str, np.ndarray] = {
    "upper": _ranges((65, 90)),
    "lower": _ranges((97, 122)),
    "digit": _ranges((48, 57)),
    "wide": _ranges((128, 255)),
    "blank": _ranges((9, 13), (32, 32)),
    "line": _class(10),
    "stop": _class(46, 63),
    "comma": _class(44, 59, 58),
    "shout": _class(33),
    "bar": _class(124),
    "symbol": _class(35, 36, 37, 38, 42, 64, 94, 126, 43, 61),
    "bracket": _class(40, 41, 60, 62, 91, 93, 123, 125),
    "slash": _class(47, 92, 95),
}
STATISTICS = [f"share_{c}" for c in CLASSES] + ["log_bytes", "log_words", "word_length", "word_spread", "longest_word", "distinct_words", "top_word", "line_length", "distinct_lines", "repeated_shingles", "words_a_stop", "odd_word_ends"]
#: Text bytes whose statistics are made at once: the arrays are some ten times as large.
PIECE = 2 << 20
_LINES = np.ones(256, bool)
_LINES[10] = False


def _top(doc: np.ndarray, h: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Per row: number of distinct values and count of the most frequent."""
    key = np.sort((doc.astype(np.uint64) << np.uint64(44)) | (h >> np.uint64(20)))
    new = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
    row = (key[new] >> np.uint64(44)).astype(np.int64)
    top = np.zeros(n, np.int64)
    np.maximum.at(top, row, np.diff(np.append(new, len(key))))
    return np.bincount(row, minlength=n), top


def statistics(arr: pa.Array) -> np.ndarray:
    """float32 (rows, statistics) of an array of texts."""
    raw, off = text_buffers(arr)
    n, size = len(off) - 1, np.diff(off)
    some = np.maximum(size, 1)
    run = np.zeros(len(raw) + 1, np.int64)

    def count(mask: np.ndarray) -> np.ndarray:
        np.cumsum(mask, out=run[1:])
        return run[off[1:]] - run[off[:-1]]

    shares = {c: count(t[raw]) for c, t in CLASSES.items()}
    w = Words(arr, NON_SPACE)
    length = (w.ends - w.starts).astype(np.float64)
    words = np.diff(w.first)
    nw = np.maximum(words, 1)
    total = lambda x: np.bincount(w.doc, x, n)
    mean = total(length) / nw
    longest = np.zeros(n)
    np.maximum.at(longest, w.doc, length)
    distinct, top = _top(w.doc, w.hash, n)
    lines = Words(arr, _LINES)
    n_lines = np.diff(lines.first)
    d_lines, _ = _top(lines.doc, lines.hash, n)
    row, h = shingles(w, 3)
    d_sh, _ = _top(row, mix(h), n)
    n_sh = np.bincount(row, minlength=n)
    odd = CLASSES["symbol"] | CLASSES["shout"] | CLASSES["bar"]
    odd_ends = total(odd[raw[w.ends - 1]].astype(np.float64)) if len(w.ends) else np.zeros(n)
    out = [shares[c] / some for c in CLASSES]
    out += [np.log1p(size), np.log1p(words), mean, np.sqrt(np.maximum(total(length**2) / nw - mean**2, 0)), longest, distinct / nw, top / nw, size / np.maximum(n_lines, 1), d_lines / np.maximum(n_lines, 1), 1 - d_sh / np.maximum(n_sh, 1), words / np.maximum(shares["stop"], 1), odd_ends / nw]
    return np.stack(out, 1).astype(np.float32) if n else np.zeros((0, len(STATISTICS)), np.float32)


@dataclass
class FlatTrees:
    """Trees of one depth in heap order: feature, threshold (trees, inner nodes), value (trees, leaves), base."""

    feature: np.ndarray
    threshold: np.ndarray
    value: np.ndarray
    base: float

    def raw(self, x: np.ndarray) -> np.ndarray:
        trees, depth = len(self.feature), int(np.log2(self.value.shape[1])) if len(self.feature) else 0
        node = np.zeros((len(x), trees), np.int64)
        t, r = np.arange(trees), np.arange(len(x))[:, None]
        for _ in range(depth):
            node = 2 * node + 1 + (x[r, self.feature[t, node]] > self.threshold[t, node])
        return self.base + self.value[t, node - (2**depth - 1)].sum(1) if trees else np.full(len(x), self.base)

    def probability(self, x: np.ndarray) -> np.ndarray:
        return 1 / (1 + np.exp(-self.raw(x)))


def fit_trees(x: np.ndarray, y: np.ndarray, trees: int = 80, depth: int = 4, rate: float = 0.15, bins: int = 48, ridge: float = 2.0, least: int = 5) -> FlatTrees:
    """Boosted logistic trees from histograms of first and second derivatives."""
    n, m = x.shape
    if not n or y.min() == y.max():
        base = 0.0 if not n else float(np.log((y.sum() + 0.5) / (n - y.sum() + 0.5)))
        return FlatTrees(np.zeros((0, 1), int), np.zeros((0, 1), np.float32), np.zeros((0, 1)), base)
    edges = [np.unique(np.quantile(x[:, j], np.linspace(0, 1, bins + 1)[1:-1]).astype(np.float32)) for j in range(m)]
    code = np.stack([np.searchsorted(edges[j], x[:, j], "left") for j in range(m)], 1)
    flat = code + np.arange(m) * bins
    base = float(np.log(y.mean() / (1 - y.mean())))
    score, inner = np.full(n, base), 2**depth - 1
    F_, T_, V_ = np.zeros((trees, inner), np.int64), np.full((trees, inner), np.inf, np.float32), np.zeros((trees, 2**depth))
    for k in range(trees):
        p = 1 / (1 + np.exp(-score))
        g, h = p - y, np.maximum(p * (1 - p), 1e-6)
        node = np.zeros(n, np.int64)
        for d in range(depth):
            first, width = 2**d - 1, 2**d
            local = node - first
            cell = (local[:, None] * (m * bins) + flat).ravel()
            hist = [np.bincount(cell, np.repeat(v, m), width * m * bins).reshape(width, m, bins) for v in (g, h, np.ones(n))]
            left = [a.cumsum(2)[:, :, :-1] for a in hist]
            whole = [a.sum(2, keepdims=True) for a in hist]
            right = [w - a for w, a in zip(whole, left, strict=True)]
            gain = left[0] ** 2 / (left[1] + ridge) + right[0] ** 2 / (right[1] + ridge) - whole[0] ** 2 / (whole[1] + ridge)
            gain[(left[2] < least) | (right[2] < least)] = -1
            best = gain.reshape(width, -1).argmax(1)
            j, b = np.divmod(best, bins - 1)
            for i in range(width):
                if gain[i, j[i], b[i]] > 1e-9 and b[i] < len(edges[j[i]]):
                    F_[k, first + i], T_[k, first + i] = j[i], edges[j[i]][b[i]]
            node = 2 * node + 1 + (x[np.arange(n), F_[k, node]] > T_[k, node])
        leaf = node - inner
        V_[k] = -rate * np.bincount(leaf, g, 2**depth) / (np.bincount(leaf, h, 2**depth) + ridge)
        score = score + V_[k, leaf]
    return FlatTrees(F_, T_, V_, base)


def held_out(id_col: str = "doc_id"):
    """Whether a row is held out of learning; a row without id is."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string")) % 5 == 0, F.lit(True))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, max_train_rows: int, id_col: str = "doc_id") -> DataFrame:
    """(text, y) of the bounded sample; the sample is chosen on the labels alone, so its rows can be sent to all tasks."""
    some = labels.where(F.col(label).isNotNull() & F.col(id_col).isNotNull() & ~held_out(id_col)).groupBy(F.col(id_col).alias("_id")).agg(F.max(label).cast("int").alias("y"))
    some = some.orderBy(F.md5(F.col("_id").cast("string")), "_id").limit(max_train_rows)
    return docs.select(F.col(id_col).alias("_id"), "text").join(F.broadcast(some), "_id").select("text", "y")


def fit_quality(docs: DataFrame, labels: DataFrame, max_train_rows: int = 20_000, id_col: str = "doc_id", **options) -> FlatTrees:
    """Trees learned on the driver from the statistics of the bounded sample."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in pieces(batches, most=PIECE):
            x = statistics(b.column("text"))
            yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in x], pa.binary()), b.column("y")], ["x", "y"])

    got = training_rows(docs, labels, "quality", max_train_rows, id_col).mapInArrow(run, "x binary, y int").toArrow()
    x = np.frombuffer(b"".join(got["x"].to_pylist()), np.float32).reshape(-1, len(STATISTICS))
    y = got["y"].to_numpy().astype(np.float64)
    order = np.lexsort((*x.T, y))  # the same trees whatever order the rows come in
    return fit_trees(x[order], y[order], **options)


def score_quality(docs: DataFrame, model: FlatTrees, text_col: str = "text", score: str = "score") -> DataFrame:
    """``docs`` with the column ``score``; all other columns are kept."""
    sent = docs.sparkSession.sparkContext.broadcast(model)
    return with_columns(docs, text_col, [StructField(score, DoubleType())], PIECE, lambda x: [pa.array(sent.value.probability(statistics(x)), pa.float64())])


def classified(docs: DataFrame, labels: DataFrame, threshold: float = 0.3, score: str = "score", predicted: str = "predicted", **options) -> DataFrame:
    """``docs`` with the columns ``score`` and ``predicted`` (1 at ``threshold`` or more)."""
    scored = score_quality(docs, fit_quality(docs, labels, **options), score=score)
    return scored.withColumn(predicted, (F.col(score) >= threshold).cast("int"))


def op3_quality_trees(spark, sf_dir: str) -> DataFrame:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    got = classified(read("documents").select("doc_id", "text"), read("labels").select("doc_id", "quality"))
    return got.select("doc_id", held_out().alias("held_out"), "score", "predicted")

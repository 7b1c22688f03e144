"""Toxicity: cumulative-link ordinal regression of severity grades from sparse text features.

P(grade >= k) = sigmoid(w.x - b_k) with one weight vector for all grades and ordered thresholds b_1 < b_2 < b_3 (their
differences are exponentials, so any fit is ordered). Features are the presence of words and of word beginnings of 4
to 7 bytes, hashed to 2^20 places. The result is the expected severity, sum of P(grade >= k).

Labels say toxic or not. Severity grades for learning are made from them: 0 where the label is 0; toxic rows are graded
1 to 3 by terciles of how many toxic-leaning features they hold (log-odds of the label within the sample).

Learning uses at most ``max_train_rows`` labelled rows (lowest md5 of the id; crc32(id) mod 5 = 0 is held out). The size
of the model is ``max_features``: the features of the sample with the strongest log-odds have weights, all of them with
None; scoring covers all rows, whole texts and every feature that has a weight. Null and empty texts have no features;
null labels teach nothing; without both labels all scores are those of the prior. Rows without id are scored and never
learned from (held out). Repeated rows get equal scores. An empty table gives no rows. Columns of the result's names, in
any case, give way to it; all others are kept.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, StructField

from tessella.llm._blocks import counted
from tessella.llm._rows import with_columns
from tessella.llm._words import _LOWER, Words, byte_class, mix, pieces, span_hashes, text_buffers
from tessella.llm.quality import PIECE, held_out, training_rows

DIMS = 1 << 20
PREFIXES = (4, 5, 6, 7)
#: Fixed value: words are runs of ASCII letters and of bytes from 0x80 on.
LETTERS = byte_class([(0, 0x40), (0x5B, 0x60), (0x7B, 0x7F)])


def features(arr: pa.Array, keep: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(row, place) of the distinct features, sorted; only places where ``keep`` is not 0 if given."""
    w = Words(arr, LETTERS)
    raw, _ = text_buffers(arr)
    raw = _LOWER[raw]
    place, row = [w.hash >> np.uint64(44)], [w.doc]
    for k in PREFIXES:
        ok = np.flatnonzero(w.ends - w.starts >= k)
        s = w.starts[ok]
        place.append(mix(span_hashes(raw, s, s + k) + np.uint64(k)) >> np.uint64(44))
        row.append(w.doc[ok])
    p, r = np.concatenate(place), np.concatenate(row).astype(np.uint64)
    if keep is not None:
        on = keep[p] != 0
        p, r = p[on], r[on]
    key, _ = counted((r << np.uint64(20)) | p)
    return (key >> np.uint64(20)).astype(np.int64), (key & np.uint64(DIMS - 1)).astype(np.int64)


@dataclass
class Ordinal:
    """Dense weights by place and the ordered thresholds."""

    weights: np.ndarray
    thresholds: np.ndarray

    def at_least(self, arr: pa.Array) -> np.ndarray:
        """P(grade >= k), rows by grades 1 to 3."""
        row, place = features(arr, self.weights)
        z = np.bincount(row, self.weights[place], len(arr))
        return 1 / (1 + np.exp(self.thresholds[None, :] - z[:, None]))


def fit_ordinal(row: np.ndarray, col: np.ndarray, grade: np.ndarray, dims: int, steps: int = 300, ridge: float = 0.3, rate: float = 0.1) -> tuple[np.ndarray, np.ndarray]:
    """Weights and thresholds by Adam on the penalised likelihood of the grades; ``row`` and ``col`` are the ones of a sparse 0/1 matrix."""
    n, most = len(grade), 3
    share = np.array([(grade >= k).mean() for k in range(1, most + 1)])
    share = np.clip(np.minimum.accumulate(share), 1e-4, 1 - 1e-4)
    b = np.log((1 - share) / share)
    theta = np.concatenate([np.zeros(dims), b[:1], np.log(np.maximum(np.diff(b), 0.05))])
    m, v = np.zeros_like(theta), np.zeros_like(theta)
    at = np.arange(n)
    for t in range(1, steps + 1):
        w = theta[:dims]
        cut = np.cumsum(np.append(theta[dims], np.exp(theta[dims + 1 :])))
        z = np.bincount(row, w[col], n)
        s = np.ones((n, most + 2))
        s[:, 1:-1] = 1 / (1 + np.exp(cut[None, :] - z[:, None]))
        s[:, -1] = 0
        ds = s * (1 - s)
        p = np.maximum(s[at, grade] - s[at, grade + 1], 1e-9)
        dz = (ds[at, grade] - ds[at, grade + 1]) / p
        dcut = np.zeros(most)
        for k in range(1, most + 1):
            dcut[k - 1] = (-(ds[:, k] / p)[grade == k]).sum() + ((ds[:, k] / p)[grade == k - 1]).sum()
        grad = np.concatenate([np.bincount(col, dz[row], dims) - ridge * w, [dcut.sum()], [dcut[i:].sum() * np.exp(theta[dims + i]) for i in range(1, most)]]) / n
        m, v = 0.9 * m + 0.1 * grad, 0.999 * v + 0.001 * grad**2
        theta = theta + rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return theta[:dims], np.cumsum(np.append(theta[dims], np.exp(theta[dims + 1 :])))


def fit_toxicity(docs: DataFrame, labels: DataFrame, max_train_rows: int = 8_000, max_features: int | None = 4_096, id_col: str = "doc_id") -> Ordinal:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in pieces(batches, most=PIECE):
            row, place = features(b.column("text"))
            cut = np.searchsorted(row, np.arange(b.num_rows + 1))
            yield pa.RecordBatch.from_arrays([pa.array([place[a:z].astype(np.uint32).tobytes() for a, z in zip(cut[:-1], cut[1:], strict=True)], pa.binary()), b.column("y")], ["x", "y"])

    got = training_rows(docs, labels, "toxic", max_train_rows, id_col).mapInArrow(run, "x binary, y int").toArrow()
    xs, y = [np.frombuffer(x, np.uint32) for x in got["x"].to_pylist()], got["y"].to_numpy().astype(np.int64)
    if not len(y) or y.min() == y.max():
        return Ordinal(np.zeros(DIMS, np.float32), np.array([3.0, 4.0, 5.0]) if not len(y) or not y[0] else np.array([-3.0, -2.0, -1.0]))
    order = sorted(range(len(xs)), key=lambda i: (y[i], xs[i].tobytes()))
    xs, y = [xs[i] for i in order], y[order]
    row, col = np.repeat(np.arange(len(xs)), [len(x) for x in xs]), np.concatenate(xs).astype(np.int64)
    pos = np.bincount(col, y[row], DIMS)
    all_ = np.bincount(col, minlength=DIMS)
    odds = np.log((pos + 0.5) / (y.sum() + 1)) - np.log((all_ - pos + 0.5) / (len(y) - y.sum() + 1))
    strength = np.where(all_ >= 2, np.abs(odds) * np.sqrt(all_), 0)
    used = np.sort(np.argsort(-strength, kind="stable")[:max_features])
    used = used[strength[used] > 0]
    small = np.full(DIMS, -1)
    small[used] = np.arange(len(used))
    on = small[col] >= 0
    row, col = row[on], small[col[on]]
    leaning = np.bincount(row, (odds[used] > 2)[col], len(y))
    cuts = np.quantile(leaning[y == 1], [1 / 3, 2 / 3])
    grade = np.where(y == 1, 1 + np.searchsorted(cuts, leaning, "left"), 0)
    w, b = fit_ordinal(row, col, grade, len(used))
    dense = np.zeros(DIMS, np.float32)
    dense[used] = w
    return Ordinal(dense, b)


def score_toxicity(docs: DataFrame, model: Ordinal, text_col: str = "text") -> DataFrame:
    """``docs`` with severity (expected grade, 0 to 3), p_toxic (P(grade >= 1)) and grade (the likeliest)."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def score(x: pa.Array) -> list[pa.Array]:
        p = sent.value.at_least(x)
        each = -np.diff(np.concatenate([np.ones((len(p), 1)), p, np.zeros((len(p), 1))], 1), axis=1)
        return [pa.array(p.sum(1)), pa.array(p[:, 0]), pa.array(each.argmax(1), pa.int32())]

    return with_columns(docs, text_col, [StructField("severity", DoubleType()), StructField("p_toxic", DoubleType()), StructField("grade", IntegerType())], PIECE, score)


def op9_toxicity_ordinal(spark, sf_dir: str) -> DataFrame:
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    docs = read("documents").select("doc_id", "text")
    model = fit_toxicity(docs, read("labels").select("doc_id", "toxic"))
    return score_toxicity(docs, model).select("doc_id", held_out().alias("held_out"), "severity", "p_toxic", "grade", (F.col("p_toxic") >= 0.5).alias("toxic"))

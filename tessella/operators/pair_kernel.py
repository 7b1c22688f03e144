"""Similarities of pairs of records, in arrays: pairs are dealt out by the blocks of both records and carry ids alone; what is made of
each record lies in a file a block in the folder that the cluster shares."""

from __future__ import annotations

import hashlib
import uuid
from decimal import ROUND_HALF_UP, Decimal
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyarrow.fs as pafs

#: Pairs whose sets are compared at once.
_BATCH = 1 << 13


def put_features(base: str, t: pa.Table) -> pa.Table:
    """Writes a block (block, id, a column an attribute) as one file, moved to its name when whole; (block, rows)."""
    block = t["block"][0].as_py()
    fs, folder = pafs.FileSystem.from_uri(base)
    fs.create_dir(folder)
    part = f"{folder}/{uuid.uuid4().hex}.part"
    t = t.drop_columns("block").combine_chunks()
    with fs.open_output_stream(part) as out, pa.ipc.new_file(out, t.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
        w.write_table(t)
    fs.move(part, f"{folder}/{block}.arrow")
    return pa.table({"block": pa.array([block], pa.int32()), "rows": pa.array([len(t)], pa.int64())})


@lru_cache(maxsize=4)
def get_features(base: str, block: int) -> pa.Table | None:
    """None of a block without records."""
    fs, folder = pafs.FileSystem.from_uri(base)
    path = f"{folder}/{block}.arrow"
    if fs.get_file_info(path).type == pafs.FileType.NotFound:
        return None
    with fs.open_input_file(path) as f:
        return pa.ipc.open_file(f).read_all()


def rounded(x: np.ndarray) -> np.ndarray:
    """To nine places, halves up as decimal digits have them: what Spark's round gives."""
    y = x * 1e9
    out = np.floor(y + 0.5) / 1e9
    for i in np.flatnonzero(np.abs(y - np.floor(y) - 0.5) < 1e-4).tolist():
        out[i] = float(Decimal(repr(float(x[i]))).quantize(Decimal("1e-9"), ROUND_HALF_UP))
    return out


def _lists(a: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    a = a.combine_chunks() if isinstance(a, pa.ChunkedArray) else a
    first = a.offsets.to_numpy()
    return a.values.to_numpy(), first[:-1].astype(np.int64), np.diff(first).astype(np.int64)


def common_tokens(x: tuple, y: tuple, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """How many tokens set i of ``x`` shares with set j of ``y``: both sorted as one row, in which a shared token stands twice."""
    (tx, fx, nx), (ty, fy, ny) = x, y
    out = np.zeros(len(i), np.int64)
    order = np.argsort(np.maximum(nx[i], ny[j]), kind="stable")  # rows of like length
    at = 0
    while at < len(order):
        k = order[at : at + _BATCH]
        a, b = i[k], j[k]
        wide = int(max(nx[a].max(), ny[b].max(), 1))
        if wide > 256:  # long sets: fewer at once
            k = k[: max(1, _BATCH * 256 // wide)]
            a, b = i[k], j[k]
        at += len(k)
        rows = []
        for t, f, n, c, pad in ((tx, fx, nx, a, -1), (ty, fy, ny, b, -2)):
            w = np.arange(int(max(n[c].max(), 1)))
            here = w < n[c][:, None]
            got = np.full(here.shape, 0, np.int64)
            if len(t):
                got = t[np.minimum(f[c][:, None] + w, len(t) - 1)]
            rows.append(np.where(here, got, pad - 2 * w))
        both = np.sort(np.concatenate(rows, 1), 1)
        out[k] = (both[:, 1:] == both[:, :-1]).sum(1)
    return out


def similarity(kind: str, a: pa.ChunkedArray, b: pa.ChunkedArray, i: np.ndarray, j: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(sim, missing) of values a[i] and b[j]; missing: 0, 1 (one) or 2 (both). ``kind``: grams (cosine of sets), same or number."""
    na, nb = a.is_null().to_numpy()[i], b.is_null().to_numpy()[j]
    missing, sim = na.astype(np.int8) + nb, np.zeros(len(i))
    k = np.flatnonzero(missing == 0)
    i, j = i[k], j[k]
    if kind == "grams":
        x, y = _lists(a), _lists(b)
        s = common_tokens(x, y, i, j) / np.sqrt((x[2][i] * y[2][j]).astype(np.float64))
    elif kind == "same":
        s = pc.equal(a.take(pa.array(i)), b.take(pa.array(j))).to_numpy().astype(np.float64)
    else:
        x, y = a.to_numpy()[i], b.to_numpy()[j]
        most = np.maximum(np.abs(x), np.abs(y))
        s = np.where(most > 0, np.maximum(0.0, 1 - np.abs(x - y) / np.where(most > 0, most, 1)), 1.0)
    sim[k] = rounded(s)
    return sim, missing


def pair_rows(t: pa.Table, base: str, kinds: dict[str, str], bins: int, lowest: int | None, seed: str, schema: pa.Schema) -> pa.Table:
    """(l, r, attr, sim, bin, and what ``schema`` has more of l's record) of the distinct pairs (l, r, lb, rb) of two blocks. ``lowest``: of each attribute and bin of values that are
    there, those only that may be among so many lowest in md5 of all pairs: as many of this cell, with their equals."""
    left, right = get_features(base, t["lb"][0].as_py()), get_features(base, t["rb"][0].as_py())
    if left is None or right is None:
        return schema.empty_table()
    where = lambda c, of: pc.index_in(t[c], value_set=of["id"].combine_chunks()).combine_chunks()
    i, j = where("l", left), where("r", right)
    known = pc.and_(i.is_valid(), j.is_valid())
    i, j = (x.filter(known).to_numpy().astype(np.int64) for x in (i, j))
    key = np.unique(i * len(right) + j)
    i, j = key // max(len(right), 1), key % max(len(right), 1)
    l, r = left["id"].take(pa.array(i)).combine_chunks(), right["id"].take(pa.array(j)).combine_chunks()
    digest = None
    if lowest is not None:
        digest = np.frombuffer(b"".join([hashlib.md5(f"{x}|{y}{seed}".encode()).digest()[:8] for x, y in zip(l.to_pylist(), r.to_pylist(), strict=True)]), ">u8").astype(np.uint64)
    out, more = [], [left[c].take(pa.array(i)) for c in schema.names[5:]]
    for attr, kind in kinds.items():
        sim, missing = similarity(kind, left[attr], right[attr], i, j)
        at = np.where(missing == 2, -1, np.where(missing == 1, -2, np.minimum(np.floor(sim * bins), bins - 1))).astype(np.int32)
        keep = np.arange(len(i))
        if digest is not None:
            some = []
            for b in range(bins):
                x = np.flatnonzero(at == b)
                some.append(x if len(x) <= lowest else x[digest[x] <= np.partition(digest[x], lowest - 1)[lowest - 1]])
            keep = np.concatenate(some)
        k = pa.array(keep)
        out.append(pa.table([l.take(k), r.take(k), pa.repeat(attr, len(keep)), pa.array(sim[keep], mask=missing[keep] > 0), pa.array(at[keep]), *[c.take(k) for c in more]], schema=schema))
    return pa.concat_tables(out)

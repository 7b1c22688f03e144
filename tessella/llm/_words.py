"""Vectorised words of Arrow text columns: whole batches as numpy arrays, no Python string per word."""

from __future__ import annotations

import ctypes
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

_U = np.uint64
_MASK = (1 << 64) - 1
_BASE = 0x9E3779B97F4A7C15
_BASE_INV = pow(_BASE, -1, 1 << 64)
_powers = [np.ones(1, _U), np.ones(1, _U)]


def byte_class(excluded: list[tuple[int, int]]) -> np.ndarray:
    """Table of the bytes that are in words: all but the given ranges."""
    table = np.ones(256, bool)
    for lo, hi in excluded:
        table[lo : hi + 1] = False
    return table


#: Fixed values: [^\x20\x09-\x0D]+ and [^\x00-\x2F\x3A-\x60\x7B-\x7F]+ over UTF-8 bytes.
NON_SPACE = byte_class([(0x20, 0x20), (0x09, 0x0D)])
ALNUM_WIDE = byte_class([(0x00, 0x2F), (0x3A, 0x60), (0x7B, 0x7F)])
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply)."""
    x = x ^ (x >> _U(33))
    x = x * _U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> _U(33))
    x = x * _U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> _U(33))


def _table(n: int) -> list[np.ndarray]:
    global _powers
    if len(_powers[0]) < n:
        n = 1 << (n - 1).bit_length()
        out = []
        for base in (_BASE, _BASE_INV):
            x = np.full(n, base, _U)
            x[0] = 1
            out.append(np.cumprod(x, dtype=_U))
        _powers = out
    return _powers


def text_buffers(arr: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string array; null counts as empty."""
    if isinstance(arr, pa.ChunkedArray):
        arr = arr.combine_chunks()
    if pa.types.is_null(arr.type):
        arr = arr.cast(pa.string())
    if arr.null_count:
        arr = arr.fill_null("")
    wide = pa.types.is_large_string(arr.type) or pa.types.is_large_binary(arr.type)
    _, off, data = arr.buffers()
    off = np.frombuffer(off, np.int64 if wide else np.int32)[arr.offset : arr.offset + len(arr) + 1].astype(np.int64) if len(arr) else np.zeros(1, np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[off[0] : off[-1]], off - off[0]


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, step: int = 1 << 19) -> np.ndarray:
    """Polynomial hashes (before mixing) of the byte spans, which are sorted by start; runs of about ``step`` bytes at a
    time, so that the arrays stay in cache and the table of powers stays small."""
    out = np.zeros(len(starts), _U)
    if not len(starts):
        return out
    cut = np.unique(np.append(np.searchsorted(starts, np.arange(0, int(starts[-1]) + 1, step)), len(starts)))
    for a, z in zip(cut[:-1], cut[1:], strict=True):
        lo, hi = int(starts[a]), int(ends[a:z].max())
        up, down = _table(hi - lo + 1)
        run = np.zeros(hi - lo + 1, _U)
        np.cumsum((raw[lo:hi].astype(_U) + _U(1)) * up[: hi - lo], dtype=_U, out=run[1:])
        s = starts[a:z] - lo
        out[a:z] = (run[ends[a:z] - lo] - run[s]) * down[s]
    return out


class Words:
    """The words of one array of texts.

    ``hash`` uint64 per word, ``doc`` row number per word, ``first`` the index of each row's first word (n+1 values).
    """

    def __init__(self, arr: pa.Array, table: np.ndarray, lower: bool = True):
        raw, off = text_buffers(arr)
        self.n_docs = len(off) - 1
        n = len(raw)
        if lower:
            raw = _LOWER[raw]
        inside = np.zeros(n + 2, bool)
        inside[1:-1] = table[raw]
        begin = inside[1:-1] & ~inside[:-2]
        stop = inside[1:-1] & ~inside[2:]
        edge = off[(off > 0) & (off < n)]
        begin[edge] = inside[edge + 1]
        stop[edge - 1] = inside[edge]
        starts, ends = np.flatnonzero(begin), np.flatnonzero(stop) + 1
        self.hash = mix(span_hashes(raw, starts, ends) + (ends - starts).astype(_U) * _U(0xD6E8FEB86659FD93))
        self.first = np.searchsorted(starts, off, "left")
        self.doc = np.repeat(np.arange(self.n_docs), np.diff(self.first))
        self.starts, self.ends = starts, ends


def trim() -> None:
    """Hands freed memory back: workers live on after their task, and allocators would keep it for them."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass


def pieces(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about ``most`` text bytes: bounded memory whatever the rows' lengths."""
    for batch in batches:
        if not batch.num_rows:
            continue
        size = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False), dtype=np.int64)
        at = 0
        while at < batch.num_rows:
            base = size[at - 1] if at else 0
            to = max(at + 1, int(np.searchsorted(size, base + most, "right")))
            yield batch.slice(at, to - at)
            at = to
    trim()


def gathered(batches: Iterator[pa.RecordBatch], column: str = "text", most: int = 16 << 20) -> Iterator[pa.Table]:
    """Rows of a task in tables of about ``most`` text bytes each."""
    held, size = [], 0
    for b in pieces(batches, column, most):
        n = pc.sum(pc.binary_length(b.column(column))).as_py() or 0
        if held and size + n > most:
            yield pa.Table.from_batches(held).combine_chunks()
            held, size = [], 0
        held.append(b)
        size += n
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def shingles(words: Words, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """(row, hash) of every k-word shingle, in order; a row with fewer words but some has its whole sequence as one."""
    n = np.diff(words.first)
    made = np.where(n >= k, n - k + 1, (n > 0).astype(np.int64))
    row = np.repeat(np.arange(len(n)), made)
    at = words.first[:-1][row] + np.arange(len(row)) - np.repeat(np.cumsum(made) - made, made)
    end = words.first[1:][row]
    h = np.full(len(row), _U(0x243F6A8885A308D3))
    for i in range(k):
        there = at + i < end
        w = words.hash[np.minimum(at + i, max(len(words.hash) - 1, 0))] if len(words.hash) else h
        h = np.where(there, mix(h * _U(0x9FB21C651E98DF25) + w), h)
    return row, h

"""Blocks of documents as files in the shared folder, so that a second pass finds the very blocks of the first."""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa

from tessella.llm._store import put, whole


def put_block(base: str, table: pa.Table, prefix: str = "") -> str:
    """Writes the rows as a compressed Arrow file named by ``prefix`` and their digest: repeated attempts write the same file."""
    out = pa.BufferOutputStream()
    with pa.ipc.new_file(out, table.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
        w.write_table(table)
    data = out.getvalue().to_pybytes()
    return put(f"{base}/{prefix}{hashlib.sha1(data).hexdigest()}.arrow", data)


def get_block(uri: str) -> pa.Table:
    return pa.ipc.open_file(whole(uri)).read_all().combine_chunks()


def pack(x: np.ndarray) -> bytes:
    raw = np.ascontiguousarray(x).tobytes()
    return len(raw).to_bytes(8, "little") + (pa.compress(raw, "zstd", asbytes=True) if raw else b"")


def unpack(b: bytes, kind) -> np.ndarray:
    n = int.from_bytes(b[:8], "little")
    return np.frombuffer(pa.decompress(b[8:], n, "zstd", asbytes=True) if n else b"", kind)


def counted(keys: np.ndarray, weight: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, sorted, and how often each occurs, or the sum of its weights."""
    if not len(keys):
        return keys, np.zeros(0, np.int64)
    if weight is None:
        keys = np.sort(keys)
        new = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
        return keys[new], np.diff(np.append(new, len(keys)))  # by sorting: faster than np.unique's hashing here
    order = np.argsort(keys)
    keys = keys[order]
    new = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    return keys[new], np.add.reduceat(weight[order], new)


def pack_sorted(x: np.ndarray) -> bytes:
    """Sorted integers as differences with their bytes in planes, which leaves the high planes to compression."""
    step = np.diff(x, prepend=x.dtype.type(0))
    return pack(step.view(np.uint8).reshape(-1, x.dtype.itemsize).T)


def unpack_sorted(b: bytes, kind) -> np.ndarray:
    size = np.dtype(kind).itemsize
    planes = unpack(b, np.uint8).reshape(size, -1)
    return np.cumsum(np.ascontiguousarray(planes.T).view(kind).ravel(), dtype=kind)

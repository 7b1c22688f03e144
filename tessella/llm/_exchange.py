"""Questions of many blocks to many shards and the answers back, with rows in proportion to the blocks at any size.

A block of documents asks about its distinct keys, a shard owns a part of all keys, adds up what the blocks bring and
answers each of them. A row is what one block asks one shard. With one level, rows are blocks times shards; beyond
``fan`` shards the exchange goes by levels: a block asks ``fan`` groups of shards, relays of a group merge what about
``fan`` blocks ask and ask on as blocks themselves, and hand the answers back. So there are blocks times ``fan`` rows per
level and log(shards) / log(fan) levels. What a relay merged is a file in the shared folder, named by its digest:
repeated attempts write and name the same.

``Kind`` says what questions are; ``KeyCounts`` asks about 64-bit keys with counts.
"""

from __future__ import annotations

import hashlib
import math
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessella.llm._blocks import counted, pack, pack_sorted, unpack, unpack_sorted
from tessella.llm._store import put, whole
from tessella.llm._words import trim

_U = np.uint64
#: Shards of one level.
FAN = 1024
ASKED = pa.schema([("dest", pa.int64()), ("block", pa.string()), ("blob", pa.binary())])
_ANSWERED = pa.schema([("block", pa.string()), ("dest", pa.int64()), ("blob", pa.binary()), ("n1", pa.int64()), ("n2", pa.int64()), ("n3", pa.int64())])
ASKED_DDL, _ANSWERED_DDL = "dest long, block string, blob binary", "block string, dest long, blob binary, n1 long, n2 long, n3 long"


def framed(parts: Iterable[bytes]) -> bytes:
    parts = list(parts)
    return np.array([len(parts), *map(len, parts)], np.int64).tobytes() + b"".join(parts)


def unframed(blob: bytes) -> list[bytes]:
    n = int.from_bytes(blob[:8], "little")
    cut = np.append(0, np.cumsum(np.frombuffer(blob[8 : 8 + 8 * n], np.int64))) + 8 + 8 * n
    return [blob[a:z] for a, z in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]


def pack_small(x: np.ndarray) -> bytes:
    """Whole numbers from 0 on, in as few bytes each as the largest needs, by planes."""
    top = int(x.max(initial=0))
    kind = np.dtype(np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.uint32 if top < 1 << 32 else np.uint64)
    return bytes([kind.itemsize]) + pack(x.astype(kind).view(np.uint8).reshape(-1, kind.itemsize).T)


def unpack_small(b: bytes, kind=np.int64) -> np.ndarray:
    planes = unpack(b[1:], np.uint8).reshape(b[0], -1)
    return np.ascontiguousarray(planes.T).view(f"u{b[0]}").ravel().astype(kind)


class Radix:
    """The shards as digits of a mixed base: a key's digits say at each level where it goes."""

    def __init__(self, shards: int, fan: int = FAN):
        self.fans = [min(shards, fan)]
        while math.prod(self.fans) < shards:
            self.fans.append(min(fan, -(-shards // math.prod(self.fans))))
        self.shards = math.prod(self.fans)

    def digit(self, h: np.ndarray, level: int) -> np.ndarray:
        return ((h // _U(math.prod(self.fans[:level]))) % _U(self.fans[level])).astype(np.int64)

    def dealt(self, h: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
        """(order by digit, where each digit begins in it)."""
        d = self.digit(h, level)
        order = np.argsort(d.astype(np.uint16 if self.fans[level] < 1 << 16 else np.int64), kind="stable")
        return order, np.searchsorted(d[order], np.arange(self.fans[level] + 1))


class KeyCounts:
    """Questions are (sorted distinct keys, counts); a key's answer is made from the sum of its counts by ``values``."""

    #: Types of the answer's arrays.
    kinds: tuple = (np.int64,)

    def values(self, keys: np.ndarray, total: np.ndarray, dest: int) -> tuple[list[np.ndarray], tuple[int, int, int]]:
        """Answers aligned with the sorted ``keys`` and up to three numbers that are added up over all shards."""
        return [total], (0, 0, 0)

    def parse(self, blob: bytes) -> tuple[np.ndarray, np.ndarray]:
        keys, counts = unframed(blob)
        return unpack_sorted(keys, _U), unpack_small(counts)

    def merge(self, blobs: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
        qs = [self.parse(b) for b in blobs]
        return counted(np.concatenate([k for k, _ in qs]), np.concatenate([c for _, c in qs]))

    def split(self, q: tuple[np.ndarray, np.ndarray], radix: Radix, level: int) -> Iterator[tuple[int, bytes]]:
        order, cut = radix.dealt(q[0], level)
        for s in range(radix.fans[level]):
            at = order[cut[s] : cut[s + 1]]
            if len(at) or not len(order) and not s:  # a block without keys asks once, for nothing, and so stays
                yield s, framed([pack_sorted(q[0][at]), pack_small(q[1][at])])

    def serve(self, dest: int, blobs: list[bytes]) -> tuple[list[bytes], tuple[int, int, int]]:
        keys, total = self.merge(blobs)
        values, sums = self.values(keys, total, dest)
        return [self.reply((keys,), values, b) for b in blobs], sums

    def reply(self, merged: tuple, values: list[np.ndarray], blob: bytes) -> bytes:
        at = np.searchsorted(merged[0], self.parse(blob)[0])
        return framed(pack_small(v[at]) for v in values)

    def collect(self, q: tuple, radix: Radix, level: int, parts: Iterable[tuple[int, bytes]]) -> list[np.ndarray]:
        """The answers to ``q`` from those of its digits."""
        out = [np.zeros(len(q[0]), k) for k in self.kinds]
        order, cut = radix.dealt(q[0], level)
        for s, blob in parts:
            for x, b in zip(out, unframed(blob), strict=True):
                x[order[cut[s] : cut[s + 1]]] = unpack_small(b, x.dtype)
        return out


def ask_rows(block: str, dest: int, parts: Iterable[tuple[int, bytes]], most: int = 1 << 20) -> Iterator[pa.RecordBatch]:
    """Rows of questions, in batches of about ``most`` bytes."""
    held, size = [], 0
    for s, blob in parts:
        held.append((dest + s, block, blob))
        size += len(blob)
        if size >= most:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*held, strict=True), ASKED.types, strict=True)], schema=ASKED)
            held, size = [], 0
    if held:
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*held, strict=True), ASKED.types, strict=True)], schema=ASKED)


def _answers(blocks, dests, blobs, sums: tuple[int, int, int]) -> pa.Table:
    first = lambda x: pa.array([x] + [0] * (len(blobs) - 1), pa.int64())
    return pa.Table.from_arrays([blocks, dests, pa.array(blobs, pa.binary()), *map(first, sums)], schema=_ANSWERED)


def exchange(asks: DataFrame, kind, radix: Radix, base: str, spread: float = 2, level: int = 0) -> DataFrame:
    """asks(dest, block, blob) to (block, dest, blob, n1, n2, n3): the answers to each question; n1 to n3 add up over all rows.

    ``spread`` partitions a shard: with two, few partitions get two shards; fewer where shards are light.
    """
    if level == len(radix.fans) - 1:

        def serve(group: pa.Table) -> pa.Table:
            trim()
            replies, sums = kind.serve(group["dest"][0].as_py(), group["blob"].to_pylist())
            return _answers(group["block"].combine_chunks(), group["dest"].combine_chunks(), replies, sums)

        return asks.repartition(math.ceil(spread * radix.shards), "dest").groupBy("dest").applyInArrow(serve, _ANSWERED_DDL)
    below = math.prod(radix.fans[level + 1 :])

    def relay(group: pa.Table) -> pa.Table:
        trim()
        group = group.sort_by("block")
        data = group.select(["dest", "block", "blob"]).combine_chunks()
        out = pa.BufferOutputStream()
        with pa.ipc.new_file(out, data.schema) as w:
            w.write_table(data)
        raw = out.getvalue().to_pybytes()
        dest = group["dest"][0].as_py()
        uri = put(f"{base}/relay-{level}/{dest}-{hashlib.sha1(raw).hexdigest()}.arrow", raw)
        rows = list(ask_rows(uri, dest * radix.fans[level + 1], kind.split(kind.merge(data["blob"].to_pylist()), radix, level + 1)))
        return pa.Table.from_batches(rows, ASKED)

    relayed = asks.withColumn("bucket", F.pmod(F.xxhash64("block"), F.lit(below))).groupBy("dest", "bucket").applyInArrow(relay, ASKED_DDL)

    def back(group: pa.Table) -> pa.Table:
        trim()
        asked = pa.ipc.open_file(whole(group["block"][0].as_py())).read_all()
        blobs = asked["blob"].to_pylist()
        merged, sub = kind.merge(blobs), [d % radix.fans[level + 1] for d in group["dest"].to_pylist()]
        values = kind.collect(merged, radix, level + 1, zip(sub, group["blob"].to_pylist(), strict=True))
        sums = tuple(int(np.sum(group[c].to_numpy())) for c in ("n1", "n2", "n3"))
        return _answers(asked["block"].combine_chunks(), asked["dest"].combine_chunks(), [kind.reply(merged, values, b) for b in blobs], sums)

    return exchange(relayed, kind, radix, base, spread, level + 1).groupBy("block").applyInArrow(back, _ANSWERED_DDL)

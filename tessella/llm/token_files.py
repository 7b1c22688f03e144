"""Token ids in Arrow files with fixed-size-list batches: equal-length sequences and masks, random access without copies.

Rows are dealt by ranges of the id, so shard k holds ids below those of shard k+1, and Spark sorts each shard (spilling
where it must), so a worker encodes and writes one batch after another and holds no shard. A shard's ids are one run,
each document ended by an end id; the run is cut into sequences of ``length`` ids, the last one filled with zeros that
its mask marks. A shard file is an Arrow file of the columns ids (fixed-size list of uint16, or of uint32 for vocabularies of
more than 65,536) and mask (fixed-size list of bits, 1 for a real id), with batches of ``rows`` sequences; a second file holds the documents'
ids, and the places where they begin in the run. Memory-mapped, a sequence is a view of the file's pages.

Encoding is by chunks: a byte-level BPE never merges across its pre-tokens, so a text can be cut where one must begin;
each worker encodes a distinct chunk once and then takes its ids from a cache of bounded size. That is checked against
the plain call in the tests.

Null and empty texts are one end id. A null id comes first. Equal ids (repeated rows) stay next to each other in any
order. An empty table gives no files and no rows; further columns stay out. Special tokens' strings in a text are special
ids, as in the library's plain call, or ordinary text with ``special_as_text``.
"""

from __future__ import annotations

import os
import zlib
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessella.llm._store import parts_for, put, putting, running_total, saved, shared_dir, whole
from tessella.llm._words import mix, pieces, span_hashes, text_buffers, trim

_MARKS = np.zeros(256, bool)
_MARKS[np.frombuffer(b".,;:!?", np.uint8)] = True


def chunk_spans(raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each text can be cut without changing its ids: before any single blank between two signs that are no white
    space, and before a mark of punctuation (not ') after an ASCII letter.

    There a pre-token always begins. Bytes that may belong to a wide white space (U+0085, U+00A0, U+1680 to U+3000) are
    left uncut, which is always right.
    """
    n = len(raw)
    near = np.zeros(n + 4, np.uint8)
    near[3:-1] = raw  # near[i + 3 + k] is the byte k places from i
    space = (near == 0x20) | ((near >= 9) & (near <= 13)) | ((near >= 0x1C) & (near <= 0x1F)) | (near == 0)
    lead = (near == 0xC2) | ((near >= 0xE1) & (near <= 0xE3))
    cut = (raw == 0x20) & ~space[2:-2] & ~space[4:] & ~lead[4:] & ~(near[1:-3] == 0xC2) & ~lead[:-4]
    before = near[2:-2] | 0x20
    cut |= _MARKS[raw] & (before >= 97) & (before <= 122)
    cut[off[(off < n)]] = True
    starts = np.flatnonzero(cut)
    return starts, np.append(starts[1:], n)


class _Runs:
    """Chunk hashes with their ids as sorted arrays: about 20 bytes a chunk. Small runs are merged into the large one."""

    def __init__(self, kind: np.dtype):
        self.kind, self.runs = kind, []

    def __len__(self) -> int:
        return sum(len(r[0]) for r in self.runs)

    def add(self, h: np.ndarray, begin: np.ndarray, size: np.ndarray, ids: np.ndarray) -> None:
        """``h`` sorted; ids of chunk i are ids[begin[i] : begin[i] + size[i]]."""
        self.runs.append((h, begin, size, ids))
        while len(self.runs) > 1 and 4 * len(self.runs[-1][0]) > len(self.runs[-2][0]):
            (h1, b1, s1, i1), (h2, b2, s2, i2) = self.runs[-2:]
            h, begin, size = np.concatenate([h1, h2]), np.concatenate([b1, b2 + np.int32(len(i1))]), np.concatenate([s1, s2])
            order = np.argsort(h, kind="stable")
            self.runs[-2:] = [(h[order], begin[order], size[order], np.concatenate([i1, i2]))]

    def find(self, h: np.ndarray) -> np.ndarray:
        """Number of the run that holds each hash, -1 for none."""
        out = np.full(len(h), -1, np.int8)
        for k, (keys, *_) in enumerate(self.runs):
            at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
            out[keys[at] == h] = k
        return out

    def take(self, h: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(ids, begin, size) of hashes that are all known."""
        begin, size, base, table = np.zeros(len(h), np.int64), np.zeros(len(h), np.int64), 0, []
        for keys, b, s, ids in self.runs:
            at = np.minimum(np.searchsorted(keys, h), len(keys) - 1)
            hit = keys[at] == h
            begin[hit], size[hit] = base + b[at[hit]], s[at[hit]]
            table.append(ids)
            base += len(ids)
        return (np.concatenate(table) if len(table) > 1 else table[0]), begin, size


class PieceEncoder:
    """Texts to ids with the tokenizers library, each distinct chunk once; ``most`` bounds the number of chunks kept.

    Chunks are told apart by 64-bit hashes of their bytes. Where a special token could itself be cut, texts stay whole.
    """

    def __init__(self, path: str, most: int = 1_000_000, special_as_text: bool = False):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"  # a task has one core; threads would each keep an arena
        from tokenizers import Tokenizer

        self.tok = Tokenizer.from_file(path)
        self.tok.encode_special_tokens = special_as_text
        added = pa.array([t.content for t in self.tok.get_added_tokens_decoder().values()], pa.string())
        self.whole = not special_as_text and len(chunk_spans(*text_buffers(added))[0]) > len(added)
        self.kind = np.dtype(np.uint16 if self.tok.get_vocab_size() <= 1 << 16 else np.uint32)
        self.most = most
        self.known = _Runs(self.kind)

    def spans(self, raw: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if not self.whole:
            return chunk_spans(raw, off)
        some = np.flatnonzero(np.diff(off))
        return off[some], off[some + 1]

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all texts in a run, number of ids of each text)."""
        raw, off = text_buffers(texts)
        if not len(raw):
            return np.zeros(0, self.kind), np.zeros(len(off) - 1, np.int64)
        starts, ends = self.spans(raw, off)
        h = mix(span_hashes(raw, starts, ends) + (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
        order = np.argsort(h)
        h = h[order]
        fresh = np.append(True, h[1:] != h[:-1])
        first, inverse = order[fresh], np.empty(len(h), np.int64)
        inverse[order] = np.cumsum(fresh) - 1
        h = h[fresh]
        new = np.flatnonzero(self.known.find(h) < 0)
        if len(self.known) + len(new) > self.most:
            self.known, new = _Runs(self.kind), np.arange(len(h))
        if len(new):
            sizes, ids, a, z = [], [], starts[first[new]], ends[first[new]]
            for at in range(0, len(new), 10_000):
                some = [raw[i:j].tobytes().decode() for i, j in zip(a[at : at + 10_000].tolist(), z[at : at + 10_000].tolist(), strict=True)]
                got = [e.ids for e in self.tok.encode_batch_fast(some, add_special_tokens=False)]
                sizes.append(np.fromiter(map(len, got), np.int32, len(got)))
                ids.append(np.fromiter(chain.from_iterable(got), self.kind, int(sizes[-1].sum())))
            size = np.concatenate(sizes)
            self.known.add(h[new], np.cumsum(size, dtype=np.int32) - size, size, np.concatenate(ids))
        table, begin, size = self.known.take(h)
        length = size[inverse]
        ids = table[np.repeat(begin[inverse] - (np.cumsum(length) - length), length) + np.arange(length.sum())]
        doc = np.searchsorted(off, starts, "right") - 1
        return ids, np.bincount(doc, length, len(off) - 1).astype(np.int64)


@lru_cache(maxsize=1)
def worker_encoder(path: str, special_as_text: bool) -> PieceEncoder:
    """The encoder of this worker process, kept from task to task."""
    return PieceEncoder(path, special_as_text=special_as_text)


def _lists(flat: np.ndarray, length: int, kind: pa.DataType) -> pa.Array:
    return pa.FixedSizeListArray.from_arrays(pa.array(flat, kind), length)


def write_shard(uri: str, parts: Iterable[np.ndarray], kind: np.dtype, length: int, rows: int) -> str:
    """The Arrow file of one run of ids, given in parts; a batch is written as soon as it is full."""
    schema = pa.schema([("ids", pa.list_(pa.from_numpy_dtype(kind), length)), ("mask", pa.list_(pa.bool_(), length))])
    size, held, have = rows * length, [], 0
    with putting(uri) as out, pa.ipc.new_file(out, schema) as w:

        def write(real: int) -> None:
            ids = np.concatenate([*held, np.zeros(-real % length, kind)])
            w.write_batch(pa.record_batch([_lists(ids, length, pa.from_numpy_dtype(kind)), _lists(np.arange(len(ids)) < real, length, pa.bool_())], schema=schema))

        for part in parts:
            while len(part):
                held.append(part[: size - have])
                have += len(held[-1])
                part = part[len(held[-1]) :]
                if have == size:
                    write(have)
                    held, have = [], 0
        if have:
            write(have)
    return uri


def write_token_files(docs: DataFrame, tokenizer: str, id_col: str = "doc_id", text_col: str = "text", length: int = 1024, rows: int = 256, end_id: int = 0, shard_input: int = 8 << 20, special_as_text: bool = False) -> DataFrame:
    """Writes the shards; returns the manifest (shard, uri, index_uri, n_docs, n_ids), itself a table in the shared folder."""
    base = shared_dir(docs.sparkSession, "tokens")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard, enc = TaskContext.get().partitionId(), worker_encoder(tokenizer, special_as_text)
        ids, sizes = [], []

        def parts() -> Iterator[np.ndarray]:
            for b in pieces(batches, text_col, 1 << 20):
                got, n = enc.encode(b.column(text_col))
                ids.append(b.column(id_col))
                sizes.append(n + 1)
                yield np.insert(got, np.cumsum(n), end_id)

        run = parts()
        first = next(run, None)
        if first is None:
            return
        uri = write_shard(f"{base}/shard-{shard:06d}.arrow", chain([first], run), enc.kind, length, rows)
        n = np.concatenate(sizes)
        index = pa.table({"id": pa.chunked_array(ids), "begin": pa.array(np.cumsum(n) - n, pa.int64()), "n": pa.array(n, pa.int64())})
        out = pa.BufferOutputStream()
        with pa.ipc.new_file(out, index.schema, options=pa.ipc.IpcWriteOptions(compression="zstd")) as w:
            w.write_table(index)
        index_uri = put(f"{base}/shard-{shard:06d}.index.arrow", out.getvalue().to_pybytes())
        yield pa.RecordBatch.from_pydict({"shard": [shard], "uri": [uri], "index_uri": [index_uri], "n_docs": [len(n)], "n_ids": [int(n.sum())]})

    n = parts_for(docs, shard_input, 1)
    dealt = docs.select(id_col, text_col).repartitionByRange(n, id_col).sortWithinPartitions(id_col)
    made = dealt.mapInArrow(run, "shard long, uri string, index_uri string, n_docs long, n_ids long")
    return saved(made.repartition(1 + n // 1_000), "manifest")  # a row a shard: no file for each


class TokenShard:
    """Random access to one shard file: ``sequence(i)`` is a view, ``ids(a, b)`` a slice of the run."""

    def __init__(self, uri: str):
        self.reader = pa.ipc.open_file(whole(uri))
        self.length = self.reader.schema.field("ids").type.list_size
        self.batches = self.reader.num_record_batches
        self.rows = self.reader.get_batch(0).num_rows if self.batches else 1
        last = self.reader.get_batch(self.batches - 1) if self.batches else None
        #: Real ids: all but what the last mask leaves out.
        self.n_ids = ((self.batches - 1) * self.rows + last.num_rows - 1) * self.length + sum(last.column(1)[-1].as_py()) if self.batches else 0

    def sequence(self, i: int) -> np.ndarray:
        b = self.reader.get_batch(i // self.rows).column(0)
        return b.flatten().to_numpy(zero_copy_only=True)[i % self.rows * self.length :][: self.length]

    def mask(self, i: int) -> np.ndarray:
        return np.arange(self.length) + i * self.length < self.n_ids

    def stored_mask(self, i: int) -> pa.Array:
        """The mask as it lies in the file: a view of its bits."""
        return self.reader.get_batch(i // self.rows).column(1)[i % self.rows].values

    def ids(self, a: int, b: int) -> np.ndarray:
        """Ids a .. b-1 of the run: a view where they lie in one batch."""
        size, out = self.rows * self.length, []
        for k in range(a // size, -(-b // size)):
            flat = self.reader.get_batch(k).column(0).flatten().to_numpy(zero_copy_only=True)
            out.append(flat[max(a - k * size, 0) : b - k * size])
        return out[0] if len(out) == 1 else np.concatenate(out)


def read_token_files(manifest: DataFrame, id_type: str = "bigint", id_col: str = "doc_id") -> DataFrame:
    """Per document, from the files: id, start (of all ids before it), n_tokens, ids_crc32, shard."""
    todo = running_total(manifest, "shard", "n_ids", "base")
    todo = todo.repartition(max(8, manifest.count() // 4), "shard")
    name = id_col.replace("`", "``")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.to_pylist():
                shard = TokenShard(r["uri"])
                for part in pa.ipc.open_file(whole(r["index_uri"])).read_all().to_batches(max_chunksize=10_000):
                    begin, n = part.column("begin").to_numpy(), part.column("n").to_numpy()
                    crc = [zlib.crc32(shard.ids(a, a + k).astype("<u4").tobytes()) for a, k in zip(begin.tolist(), n.tolist(), strict=True)]
                    cols = [part.column("id"), pa.array(begin + r["base"], pa.int64()), pa.array(n, pa.int64()), pa.array(crc, pa.int64()), pa.array([r["shard"]] * len(crc), pa.int64())]
                    yield pa.RecordBatch.from_arrays(cols, [id_col, "start", "n_tokens", "ids_crc32", "shard"])
        trim()

    return todo.mapInArrow(run, f"`{name}` {id_type}, start long, n_tokens long, ids_crc32 long, shard long")


def token_file_rows(docs: DataFrame, tokenizer: str | None = None) -> DataFrame:
    if tokenizer is None:
        from tessella import _tokenizer_assets

        tokenizer = str(_tokenizer_assets.path("byte_bpe_50k.json"))
    manifest = write_token_files(docs, tokenizer)
    return read_token_files(manifest, docs.schema["doc_id"].dataType.simpleString())


def op4_token_files(spark, sf_dir: str) -> DataFrame:
    return token_file_rows(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))

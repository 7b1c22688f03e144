"""WARC archives: writing with revisit records, reading with boundary-chain verification.

Reading: an archive is cut into segments; the tasks look for the record magic in their segments only and emit, for each
place that could begin a record, the offset and that of its successor. Places inside payloads look the same. A record
is real if and only if the chain from offset 0 reaches it, so per archive pointers are doubled (jump 1, 2, 4, ... records)
and only what is reached stays. A chain that does not begin at offset 0 or does not end at the archive's end raises, so no
record is lost unseen. A place needs no more than a version line, header and Content-Length, so archives of other writers
are read too: any version, record type and id (record_id is text; page_id is null where it is not one of ours). Archives have a bounded size (``archive_records``), so a chain fits in a task; the
payloads stay where they are and are digested in the task that has found the record.

Archives are plain (``gzip_members=False``) or one gzip member per record; in the latter the magic is a member's head.
Files are written and read by ranges in the shared folder.

Null payloads are empty. Empty tables make no archive. Repeated rows make a record each; of equal payloads, all rows
with the largest id are responses. Ids are integers or null; pages without id are responses. Other columns than those named are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tessella.llm._store import open_map, parts_for, put, saved, shared_dir
from tessella.llm._words import pieces

MAGIC = b"WARC/1.0\r\n"
VERSION = re.compile(rb"WARC/\d+\.\d+\r\n")
#: Digests that are checked.
DIGESTS = ("sha1", "sha256", "sha512", "md5")
#: Fixed value: head of the gzip members written here and by most writers (no name, no flags).
GZIP_MAGIC = b"\x1f\x8b\x08"
END = b"\r\n\r\n"


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def warc_record(page_id: int | None, url: str, payload: bytes, refers_to: int | None) -> bytes:
    """One record: a response with the payload, or a revisit that names its digest, length and response."""
    revisit = refers_to is not None
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if revisit else http + payload
    head = [f"WARC-Type: {'revisit' if revisit else 'response'}", f"WARC-Record-ID: <urn:page:{'null' if page_id is None else page_id}>", f"WARC-Target-URI: {' '.join(url.split())}", "WARC-Date: 2024-01-01T00:00:00Z", "Content-Type: application/http; msgtype=response", f"WARC-Payload-Digest: sha1:{base32_sha1(payload)}"]
    if revisit:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.0/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    return MAGIC + "\r\n".join(head).encode() + f"\r\nContent-Length: {len(block)}\r\n\r\n".encode() + block + END


def _member(data: bytes) -> bytes:
    z = zlib.compressobj(1, zlib.DEFLATED, 31)
    return z.compress(data) + z.flush()


def write_archives(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", payload_col: str = "html", gzip_members: bool = True, min_bytes: int = 0, archive_bytes: int = 16 << 20) -> DataFrame:
    """Writes the archives; returns (uri, n_bytes). Only narrow rows are shuffled to find equal payloads."""
    base = shared_dir(pages.sparkSession, "warc")
    text = F.coalesce(F.col(payload_col), F.lit(""))
    key = pages.select(F.col(id_col).alias("_id"), F.sha1(text.cast("binary")).alias("_d"), F.octet_length(text).alias("_n"))
    # pre-aggregated before the shuffle; only payloads that occur twice go on, so what joins is small and its hot keys split
    first = key.where(F.col("_n") >= min_bytes).groupBy("_d").agg(F.max("_id").alias("_to"), F.count(F.lit(1)).alias("_c")).where("_c > 1")
    revisits = key.join(first, "_d").where("_id < _to and _n >= " + str(int(min_bytes))).select("_id", "_to").distinct()
    todo = pages.select(F.col(id_col).cast("long").alias("id"), F.col(url_col).alias("url"), F.col(payload_col).alias("text")).join(revisits, F.col("id") == F.col("_id"), "left").select("id", "url", "text", F.col("_to").cast("long").alias("refers_to"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, size, made, task = [], 0, [], TaskContext.get()
        names = iter(range(1 << 40))

        def close() -> None:
            uri = f"{base}/pages-{task.partitionId():06d}-{next(names):04d}.warc" + (".gz" if gzip_members else "")
            put(uri, b"".join(held))
            made.append((uri, size))

        for b in pieces(batches):
            for i, url, t, to in zip(*(c.to_pylist() for c in b.columns), strict=True):
                rec = warc_record(i, url or "", (t or "").encode(), to)
                rec = _member(rec) if gzip_members else rec
                if held and size + len(rec) > archive_bytes:
                    close()
                    held, size = [], 0
                held.append(rec)
                size += len(rec)
        if held:
            close()
        if made:
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in zip(*made, strict=True)], ["uri", "n_bytes"])

    return saved(todo.mapInArrow(run, "uri string, n_bytes long"), "warc-manifest")


def _fields(lines: bytes) -> dict[bytes, bytes]:
    """Header fields by lower-case name; folded lines are joined."""
    cut = (x.partition(b":") for x in re.sub(rb"\r\n[ \t]+", b" ", lines).split(b"\r\n"))
    return {k.strip().lower(): v.strip() for k, colon, v in cut if colon}


def _head(raw: bytes) -> tuple[int, int, dict[bytes, bytes]] | None:
    """(begin of the block, its length, header fields) of a record at the start of ``raw``; None if there is none."""
    m, cut = VERSION.match(raw), raw.find(END)
    if not m or cut < 0:
        return None
    head = _fields(raw[m.end() : cut])
    n = head.get(b"content-length", b"")
    return (cut + 4, int(n), head) if n.isdigit() else None


def _page(urn: str | None) -> int | None:
    m = re.fullmatch(r"urn:page:(-?\d+)", urn or "", re.ASCII)
    return int(m[1]) if m and -(1 << 63) <= int(m[1]) < 1 << 63 else None


def _intact(stated: str, payload: bytes) -> bool | None:
    """Does the payload have the digest, in base 32 or hex; None if none or one of another kind is stated."""
    kind, _, value = stated.partition(":")
    if kind.lower() not in DIGESTS:
        return None
    d = hashlib.new(kind.lower(), payload, usedforsecurity=False).digest()
    return value.rstrip("=").upper() == base64.b32encode(d).decode().rstrip("=") or value.lower() == d.hex()


def _says(head: dict[bytes, bytes], block: bytes) -> tuple:
    """What a record says, in the order of ``_FOUND``; intact is null where the payload held cannot be checked."""
    text = lambda k: head[k].decode("utf-8", "replace") if k in head else None
    urn = lambda k: (text(k) or "").strip("<>") or None
    kind, stated, http = text(b"warc-type"), text(b"warc-payload-digest"), {}
    payload = block
    if head.get(b"content-type", b"").lower().startswith(b"application/http"):
        lines, _, payload = block.partition(END)
        http = _fields(lines)
    if kind == "revisit":
        n = http.get(b"content-length", b"")
        size, intact = int(n) if n.isdigit() else None, None
    else:
        size, intact = len(payload), _intact(stated or "", payload)
        # such a digest may be that of another form of the payload, or of more than is held
        if not intact and (b"transfer-encoding" in http or b"warc-truncated" in head or b"warc-segment-number" in head):
            intact = None
    mine, to = urn(b"warc-record-id"), urn(b"warc-refers-to")
    return mine, _page(mine), kind, to, _page(to), stated and stated.removeprefix("sha1:"), size, intact


_FOUND = "uri string, n_bytes long, offset long, successor long, record_id string, page_id long, record_type string, refers_to_id string, refers_to long, payload_digest string, payload_bytes long, intact boolean"
_ARROW = {"string": pa.string(), "long": pa.int64(), "boolean": pa.bool_()}
_SCHEMA = pa.schema([(x.split()[0], _ARROW[x.split()[1]]) for x in _FOUND.split(", ")])


def candidate_records(archives: DataFrame, segment: int = 4 << 20) -> DataFrame:
    """Every place in the archives (uri, n_bytes) that could begin a record, with its successor: (uri, n_bytes, offset, successor, and what the record says)."""
    cuts = archives.select("uri", "n_bytes", F.explode(F.sequence(F.lit(0).cast("long"), F.greatest(F.lit(0), F.col("n_bytes") - 1), F.lit(segment).cast("long"))).alias("begin"))
    cuts = cuts.repartition(max(8, parts_for(archives, 1 << 12)), "uri", "begin")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.to_pylist():
                rows, gz = [], r["uri"].endswith(".gz")
                magic = GZIP_MAGIC if gz else b"WARC/"
                with open_map(r["uri"]) as f:

                    def read(at: int, n: int) -> bytes:
                        f.seek(at)
                        return f.read(n)

                    stop = min(r["begin"] + segment, r["n_bytes"])
                    data = read(r["begin"], stop - r["begin"] + len(magic) - 1)
                    at = data.find(magic)
                    while at >= 0:
                        off = r["begin"] + at
                        got = None
                        if gz:
                            z, out, pos = zlib.decompressobj(31), [], off
                            try:
                                while not z.eof and pos < r["n_bytes"]:
                                    chunk = data[at : at + (1 << 16)] if pos == off else read(pos, 1 << 18)
                                    if not chunk:
                                        break
                                    out.append(z.decompress(chunk))
                                    pos += len(chunk)
                            except zlib.error:
                                pass
                            raw, end = b"".join(out), pos - len(z.unused_data)
                            # a member is one record, no less and no more
                            if z.eof and (h := _head(raw)) and h[0] + h[1] + 4 == len(raw) and raw.endswith(END):
                                got = _says(h[2], raw[h[0] : h[0] + h[1]])
                        else:
                            # the head first, then as much as it announces
                            n = 1 << 16
                            raw = read(off, n)
                            while VERSION.match(raw) and END not in raw and off + n < r["n_bytes"]:
                                n <<= 2
                                raw = read(off, n)
                            if h := _head(raw):
                                end = off + h[0] + h[1] + 4
                                if end <= r["n_bytes"] and read(end - 4, 4) == END:
                                    got = _says(h[2], read(off + h[0], h[1]))
                        if got:
                            rows.append((r["uri"], r["n_bytes"], off, end, *got))
                        at = data.find(magic, at + 1)
                if r["begin"] == 0 < r["n_bytes"] and not (rows and rows[0][2] == 0):
                    raise ValueError(f"{r['uri']}: no record at its begin")
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), _SCHEMA.types, strict=True)], schema=_SCHEMA)

    return cuts.mapInArrow(run, _FOUND)


def reached(offsets: np.ndarray, successors: np.ndarray) -> np.ndarray:
    """Which of the sorted offsets the chain from 0 reaches, by pointer doubling: log2(n) rounds over whole arrays."""
    n = len(offsets)
    jump = np.searchsorted(offsets, successors)
    jump = np.append(np.where((jump < n) & (offsets[np.minimum(jump, n - 1)] == successors), jump, n), n)
    live = np.zeros(n + 1, bool)
    live[0] = n > 0 and offsets[0] == 0
    for _ in range(max(1, n.bit_length())):
        live[jump[np.flatnonzero(live)]] = True
        jump = jump[jump]
    return live[:n]


def verified_records(candidates: DataFrame) -> DataFrame:
    """The candidates that are records; raises if they are not the whole archive or a payload does not have the digest that its record states."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("offset")
        got = table.filter(pa.array(reached(table["offset"].to_numpy(), table["successor"].to_numpy())))
        uri, n = table["uri"][0], table["n_bytes"][0].as_py()
        if (at := got["successor"][-1].as_py() if len(got) else 0) != n:
            raise ValueError(f"{uri}: the records end at byte {at} of {n}")
        if False in got["intact"].to_pylist():
            raise ValueError(f"{uri}: a payload differs from its digest")
        return got

    return candidates.groupBy("uri").applyInArrow(run, _FOUND)


def op1_warc_roundtrip(spark, sf_dir: str) -> DataFrame:
    archives = write_archives(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html"))
    return verified_records(candidate_records(archives)).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


#: DuckDB has no base32; the digest's 40 hex digits are turned by hand, five bits a sign.
OP1_SQL = r"""
WITH p AS (SELECT page_id, coalesce(html, '') AS h FROM pages),
d AS (SELECT page_id, CAST(strlen(h) AS BIGINT) AS payload_bytes, sha1(h) AS x FROM p),
g AS (SELECT x, max(page_id) AS top FROM d GROUP BY x)
SELECT page_id, payload_bytes,
  array_to_string(list_transform(range(0, 32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', 1 + CAST(((('0x' || substr(x || '00', 1 + CAST((i * 5) // 4 AS INTEGER), 2))::INTEGER >> CAST(3 - (i * 5) % 4 AS INTEGER)) & 31) AS INTEGER), 1)), '') AS payload_digest,
  CASE WHEN page_id = top THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id < top THEN top END AS refers_to
FROM d JOIN g USING (x)
"""

"""Media columns: Netpbm and BMP images to numpy arrays, area resizing by integral images, NPY tiles, difference hashes.

``decode_image`` reads PBM, PGM, PPM (plain and raw, 8 and 16 bit) and uncompressed BMP (8 bit palette, 24 and 32 bit, with
colour masks; a palette of greys gives a grey image); ``encode_pgm`` and ``encode_bmp`` write 8-bit grey. A largest sample of 0 or above 65535 is no image.
``area_resize`` averages each target cell over the source area that it covers, with fractional borders, from one integral
image. ``npy_tile`` is a tile in NPY form; ``difference_hash`` compares horizontal neighbours of a 9 by 8 resize.

Image columns hold the encoded bytes. ``store_tiles`` writes the tiles of a table's images as NPY files in the shared
folder, a stack of tiles for each piece of rows, and gives each row its file, its place in it and its hash; ``load_tiles``
reads them back. Null or undecodable bytes give null results. For texts, ``text_media`` stores each row's bytes losslessly
as the samples of a PGM (or BMP) of width 64, with its tile and hash. Null text counts as empty; equal texts give equal
values, repeated rows are rows of their own; an empty table gives no rows. ``text_media`` leaves other columns out; elsewhere
columns of the results' names, in any case, give way.
"""

from __future__ import annotations

import hashlib
import io
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql.types import BinaryType, IntegerType, LongType, StringType, StructField, StructType

from tessella.llm._rows import with_columns
from tessella.llm._store import SMALL_BATCHES, put, saved, shared_dir, whole
from tessella.llm._words import pieces

#: Bytes of images or texts that a task holds as Python objects.
PIECE = 2 << 20

_TOKEN = re.compile(rb"(?:\s|#[^\n\r]*[\n\r])*([^\s#]+)")


def encode_pgm(samples: np.ndarray) -> bytes:
    """Raw 8-bit PGM of a two-dimensional uint8 array."""
    h, w = samples.shape
    return b"P5\n%d %d\n255\n" % (w, h) + samples.tobytes()


def encode_bmp(samples: np.ndarray) -> bytes:
    """8-bit BMP, with a palette of greys, of a two-dimensional uint8 array."""
    h, w = samples.shape
    stride = (w + 3) // 4 * 4
    body = np.zeros((h, stride), np.uint8)
    body[:, :w] = samples[::-1]
    grey = np.repeat(np.arange(256, dtype=np.uint8), 4).reshape(-1, 4)
    grey[:, 3] = 0
    at = 54 + 1024
    return b"BM" + struct.pack("<IIIIiiHHIIiiII", at + body.nbytes, 0, at, 40, w, h, 1, 8, 0, body.nbytes, 0, 0, 256, 0) + grey.tobytes() + body.tobytes()


def _netpbm(data: bytes) -> np.ndarray:
    kind, at, head = data[:2], 2, []
    for _ in range(2 if kind in (b"P1", b"P4") else 3):
        m = _TOKEN.match(data, at)
        head.append(int(m[1]))
        at = m.end()
    (w, h), most = head[:2], head[2] if len(head) > 2 else 1
    if not 0 < most < 1 << 16:
        raise ValueError("largest sample out of range")
    bands = 3 if kind in (b"P3", b"P6") else 1
    if kind in (b"P1", b"P2", b"P3"):
        body = re.sub(rb"#[^\n\r]*", b"", data[at:])
        x = np.array(list(re.sub(rb"\s", b"", body)), np.int64) - 48 if kind == b"P1" else np.array(body.split(), np.int64)
    elif kind == b"P4":
        row = (w + 7) // 8
        x = np.unpackbits(np.frombuffer(data, np.uint8, row * h, at + 1).reshape(h, row), axis=1)[:, :w]
    else:
        x = np.frombuffer(data, ">u2" if most > 255 else np.uint8, w * h * bands, at + 1)
    if kind in (b"P1", b"P4"):
        x, most = 1 - x, 1
    x = x[: w * h * bands].reshape((h, w, bands) if bands > 1 else (h, w))
    return x.astype(np.uint8) if most == 255 else (x.astype(np.int64) * 255 // most).astype(np.uint8)


def _bmp(data: bytes) -> np.ndarray:
    at, head = struct.unpack_from("<I", data, 10)[0], struct.unpack_from("<I", data, 14)[0]
    w, h, _, bits, packing = struct.unpack_from("<iiHHI", data, 18)
    if packing not in (0, 3) or bits not in (8, 24, 32):
        raise ValueError("compressed or unusual BMP")
    n = bits // 8
    stride = (w * n + 3) // 4 * 4
    x = np.frombuffer(data, np.uint8, stride * abs(h), at).reshape(abs(h), stride)[:, : w * n].reshape(abs(h), w, n)
    x = x[::-1] if h > 0 else x
    if bits == 8:
        colours = struct.unpack_from("<I", data, 46)[0] or 256
        palette = np.frombuffer(data, np.uint8, colours * 4, 14 + head).reshape(-1, 4)[:, 2::-1]
        return (palette[:, 0] if (palette == palette[:, :1]).all() else palette)[x[:, :, 0]]
    if packing == 3:
        if bits != 32:
            raise ValueError("colour masks of another depth")
        pixel = np.ascontiguousarray(x).view("<u4")[:, :, 0]
        bands = []
        for mask in struct.unpack_from("<III", data, 54):
            low = (mask & -mask).bit_length() - 1
            most = mask >> low if mask else 0
            if not mask or most & (most + 1):
                raise ValueError("broken colour mask")
            bands.append(((pixel & mask) >> low).astype(np.int64) * 255 // most)
        return np.stack(bands, 2).astype(np.uint8)
    return x[:, :, 2::-1]


def decode_image(data: bytes) -> np.ndarray:
    """uint8 array (h, w) or (h, w, 3) of a Netpbm or BMP file; ValueError if it is neither."""
    try:
        if data[:1] == b"P" and data[1:2] in b"123456" and len(data) > 2:
            return _netpbm(data)
        if data[:2] == b"BM":
            return _bmp(data)
    except (TypeError, IndexError, struct.error) as e:
        raise ValueError(f"broken image: {e}") from e
    raise ValueError("neither Netpbm nor BMP")


def area_resize(img: np.ndarray, h: int, w: int) -> np.ndarray:
    """Means over the covered areas, float64 (h, w); colours are averaged to grey first."""
    grey = img.mean(axis=2) if img.ndim == 3 else img.astype(np.float64)
    if not grey.size:
        return np.zeros((h, w))
    table = np.zeros((grey.shape[0] + 1, grey.shape[1] + 1))
    table[1:, 1:] = grey.cumsum(0).cumsum(1)

    def at(t: np.ndarray, edges: np.ndarray) -> np.ndarray:
        i = np.minimum(edges.astype(np.int64), t.shape[0] - 2)
        f = (edges - i)[:, None]
        return t[i] * (1 - f) + t[i + 1] * f

    ys, xs = np.linspace(0, grey.shape[0], h + 1), np.linspace(0, grey.shape[1], w + 1)
    corner = at(at(table, ys).T, xs).T
    sums = corner[1:, 1:] - corner[:-1, 1:] - corner[1:, :-1] + corner[:-1, :-1]
    return sums / (grey.shape[0] / h * grey.shape[1] / w)


def tile_of(img: np.ndarray, side: int) -> np.ndarray:
    """The image area-resized to side by side, as uint8."""
    return np.clip(np.rint(area_resize(img, side, side)), 0, 255).astype(np.uint8)


def npy(x: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.save(out, x)
    return out.getvalue()


def npy_tile(img: np.ndarray, side: int = 16) -> bytes:
    """The image's tile in NPY form."""
    return npy(tile_of(img, side))


def difference_hash(img: np.ndarray) -> str:
    """64 bits, as 16 hex digits: whether each cell of a 9 by 8 resize is darker than its right neighbour."""
    x = np.round(area_resize(img, 8, 9), 6)
    return np.packbits(x[:, :-1] < x[:, 1:]).tobytes().hex()


def _features(images: pa.Array, side: int) -> list[tuple]:
    """(height, width, tile, difference hash) of each image; nulls where the bytes are null or no image."""
    out = []
    for x in images.to_pylist():
        try:
            img = decode_image(x)
            out.append((*img.shape[:2], tile_of(img, side), difference_hash(img)))
        except (TypeError, ValueError):
            out.append((None,) * 4)
    return out


def image_features(images: DataFrame, column: str = "media", side: int = 16) -> DataFrame:
    """``images`` with height, width, tile (NPY bytes) and dhash; all null where the bytes are null or no image."""

    def make(x: pa.Array) -> list[pa.Array]:
        h, w, tile, dh = zip(*_features(x, side), strict=True)
        return [pa.array(h, pa.int32()), pa.array(w, pa.int32()), pa.array([None if t is None else npy(t) for t in tile], pa.binary()), pa.array(dh, pa.string())]

    added = [StructField("height", IntegerType()), StructField("width", IntegerType()), StructField("tile", BinaryType()), StructField("dhash", StringType())]
    return with_columns(images, column, added, PIECE, make)


def _put_tiles(base: str, tiles: list[np.ndarray]) -> str:
    """The stack of tiles as an NPY file, named by its digest: repeated attempts write the same."""
    data = npy(np.stack(tiles))
    return put(f"{base}/{TaskContext.get().partitionId()}-{hashlib.sha1(data).hexdigest()}.npy", data)


def store_tiles(images: DataFrame, column: str = "media", side: int = 16) -> DataFrame:
    """``images`` with height, width, dhash, tile_uri (an NPY file of tiles) and tile_row; all null where there is no image.

    Files are written as rows are read: save the result before it is used twice.
    """
    base = shared_dir(images.sparkSession, "tiles")

    def make(x: pa.Array) -> list[pa.Array]:
        h, w, tile, dh = zip(*_features(x, side), strict=True)
        some = [t is not None for t in tile]
        uri = _put_tiles(base, [t for t in tile if t is not None]) if any(some) else None
        place = np.cumsum(some) - 1
        return [pa.array(h, pa.int32()), pa.array(w, pa.int32()), pa.array(dh, pa.string()), pa.array([uri if s else None for s in some], pa.string()), pa.array([int(p) if s else None for p, s in zip(place, some, strict=True)], pa.int32())]

    added = [StructField("height", IntegerType()), StructField("width", IntegerType()), StructField("dhash", StringType()), StructField("tile_uri", StringType()), StructField("tile_row", IntegerType())]
    return with_columns(images, column, added, PIECE, make)


class TileReader:
    """Tiles by file and row; the last file stays open, as neighbours share it."""

    def __init__(self):
        self.uri, self.tiles = None, None

    def __call__(self, uri: str | None, row: int | None) -> np.ndarray | None:
        if uri is None:
            return None
        if uri != self.uri:
            self.uri, self.tiles = uri, np.load(io.BytesIO(whole(uri)))
        return self.tiles[row]


def load_tiles(stored: DataFrame) -> DataFrame:
    """``stored`` (from ``store_tiles``) with tile, the tile in NPY form as read back; null where there is none."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read = TileReader()
        for b in batches:
            got = [read(u, r) for u, r in zip(b.column("tile_uri").to_pylist(), b.column("tile_row").to_pylist(), strict=True)]
            yield b.append_column("tile", pa.array([None if t is None else npy(t) for t in got], pa.binary()))

    kept = stored.drop("tile")
    return kept.mapInArrow(run, StructType([*kept.schema.fields, StructField("tile", BinaryType())]))


def text_media(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 64, side: int = 16, form: str = "pgm") -> DataFrame:
    """(id, n_bytes, media, dhash, tile_uri, tile_row), a table: each text's bytes, with zeros up to a positive multiple of
    ``width``, as the samples of a PGM or BMP, its difference hash and its tile in a file."""
    base, encode = shared_dir(docs.sparkSession, "tiles"), {"pgm": encode_pgm, "bmp": encode_bmp}[form]
    id_field = docs.schema[id_col]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in pieces(batches, text_col, PIECE):
            sizes, media, hashes, tiles = [], [], [], []
            for x in b.column(text_col).to_pylist():
                raw = (x or "").encode()
                pad = raw + bytes(max(width, -(-len(raw) // width) * width) - len(raw))
                img = np.frombuffer(pad, np.uint8).reshape(-1, width)
                sizes.append(len(raw))
                media.append(encode(img))
                hashes.append(difference_hash(img))
                tiles.append(tile_of(img, side))
            uri = _put_tiles(base, tiles)
            cols = [b.column(id_col), pa.array(sizes, pa.int64()), pa.array(media, pa.binary()), pa.array(hashes, pa.string()), pa.array([uri] * len(tiles), pa.string()), pa.array(range(len(tiles)), pa.int32())]
            yield pa.RecordBatch.from_arrays(cols, [f.name for f in fields])

    fields = [StructField(id_field.name, id_field.dataType), StructField("n_bytes", LongType()), StructField("media", BinaryType()), StructField("dhash", StringType()), StructField("tile_uri", StringType()), StructField("tile_row", IntegerType())]
    return saved(docs.select(*(f"`{c.replace('`', '``')}`" for c in (id_col, text_col))).mapInArrow(run, StructType(fields)), "media", SMALL_BATCHES)


def media_digests(media: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """The digest columns of stored media, from the bytes and tiles that are read back and decoded."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read = TileReader()
        for b in pieces(batches, "media", PIECE):
            out = []
            for x, dh, uri, row in zip(*(b.column(c).to_pylist() for c in ("media", "dhash", "tile_uri", "tile_row")), strict=True):
                payload = decode_image(x).tobytes()
                out.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]), len(x), hashlib.sha256(x).hexdigest(), f"{dh}-{zlib.crc32(read(uri, row).tobytes()):08x}"))
            cols = list(zip(*out, strict=True))
            types = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([b.column(id_col), b.column("n_bytes"), *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], [f.name for f in fields])

    fields = [StructField(id_col, media.schema[id_col].dataType), StructField("n_bytes", LongType()), StructField("payload_bytes", LongType()), StructField("payload_sha256", StringType()), StructField("tail_crc32", LongType()), StructField("media_bytes", LongType()), StructField("media_sha256", StringType()), StructField("feature", StringType())]
    return media.mapInArrow(run, StructType(fields))


def op10_media_tiles(spark, sf_dir: str) -> DataFrame:
    return media_digests(text_media(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")))

"""Netpbm and BMP images as arrays: decoding, area resizing by integral images, NPY tiles and difference hashes.

A text becomes an image file (of either format, by its checksum), which is decoded; its tiles and an area-resized
thumbnail are written as one sequence of NPY records. All features are computed from records that were read back.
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
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_rows, slices, table

_FIELD = re.compile(rb"(?:\s|#[^\r\n]*[\r\n])*(\d{1,9})(?!\d)")
#: The payload unit and its row width in samples.
UNIT, WIDTH = 576, 24
#: Rows of a stored tile, and height and width of a thumbnail (whose neighbours a difference hash compares).
TILE, THUMB = 96, (8, 9)
DAMAGED = (ValueError, OverflowError, struct.error)


# --------------------------------------------------------------------------- decoders and encoders
def encode_netpbm(a: np.ndarray) -> bytes:
    """A binary greymap (H, W) or pixmap (H, W, 3) of 8-bit samples."""
    if a.dtype != np.uint8 or not (a.ndim == 2 or a.ndim == 3 and a.shape[2] == 3):
        raise ValueError("8-bit (H, W) or (H, W, 3) wanted")
    return b"P%d\n%d %d\n255\n" % (5 if a.ndim == 2 else 6, a.shape[1], a.shape[0]) + a.tobytes()


def decode_netpbm(raw: bytes) -> np.ndarray:
    """P1 to P6 with at most 255 levels, as an 8-bit array (bitmaps: 0 and 255).

    Raises ValueError if damaged: no rows or columns, samples above the stated level or below 0, too few samples.
    """
    if len(raw) < 3 or raw[:1] != b"P" or raw[1:2] not in b"123456":
        raise ValueError("not Netpbm")
    kind, at, head = raw[1] - 48, 2, []
    for _ in range(2 if kind in (1, 4) else 3):
        m = _FIELD.match(raw, at)
        if not m:
            raise ValueError("short Netpbm header")
        head.append(int(m[1]))
        at = m.end()
    w, h, top = head[0], head[1], head[2] if len(head) == 3 else 1
    if not 0 < top < 256:
        raise ValueError("only 8-bit samples are read")
    if w < 1 or h < 1:
        raise ValueError("an image without samples")
    n = w * h * (3 if kind in (3, 6) else 1)
    if kind == 1:
        found = re.findall(rb"[01]", re.sub(rb"#[^\r\n]*", b"", raw[at:]))[:n]
        a = np.array([255 * (x == b"0") for x in found], np.uint8)
    elif kind in (2, 3):
        found = re.sub(rb"#[^\r\n]*", b"", raw[at:]).split()[:n]
        if any(not x.isdigit() or len(x) > 9 for x in found):
            raise ValueError("a sample that is no number")
        a = np.array(found, dtype=np.int64)
    elif kind == 4:
        step = (w + 7) // 8
        bits = np.frombuffer(raw, np.uint8, offset=at + 1)[: step * h]
        if bits.size < step * h:
            raise ValueError("short Netpbm data")
        a = (255 * (1 - np.unpackbits(bits.reshape(h, step), axis=1)[:, :w])).ravel()
    else:
        a = np.frombuffer(raw, np.uint8, offset=at + 1)[:n]
    if a.size < n:
        raise ValueError("short Netpbm data")
    if kind in (2, 3, 5, 6) and int(a.max()) > top:
        raise ValueError("a sample above the stated level")
    if kind in (2, 3, 5, 6) and top != 255:
        a = (a.astype(np.int64) * 255 + top // 2) // top
    a = a.astype(np.uint8, copy=False)
    return a.reshape(h, w, 3) if kind in (3, 6) else a.reshape(h, w)


def encode_bmp(a: np.ndarray) -> bytes:
    """A 24-bit BMP of (H, W, 3), or an 8-bit one with a grey palette of (H, W)."""
    h, w = a.shape[:2]
    deep = a.ndim == 3
    step = (w * (3 if deep else 1) + 3) // 4 * 4
    rows = np.zeros((h, step), np.uint8)
    rows[:, : w * (3 if deep else 1)] = (a[::-1, :, ::-1] if deep else a[::-1]).reshape(h, -1)
    palette = b"" if deep else np.repeat(np.arange(256, dtype=np.uint8), 4).reshape(256, 4).copy()
    if not deep:
        palette[:, 3] = 0
        palette = palette.tobytes()
    start = 54 + len(palette)
    return struct.pack("<2sIHHIIiiHHIIiiII", b"BM", start + rows.size, 0, 0, start, 40, w, h, 1, 24 if deep else 8, 0, rows.size, 2835, 2835, 0 if deep else 256, 0) + palette + rows.tobytes()


def decode_bmp(raw: bytes) -> np.ndarray:
    """Uncompressed BMP of 1, 4, 8, 24 or 32 bits; (H, W) if its palette is grey, else (H, W, 3)."""
    if len(raw) < 54 or raw[:2] != b"BM":
        raise ValueError("not BMP")
    start, head, w, h, _, bits, packed = struct.unpack_from("<IIiiHHI", raw, 10)
    if packed or bits not in (1, 4, 8, 24, 32) or w <= 0 or h == 0 or head < 40 or start > len(raw):
        raise ValueError("only uncompressed BMP is read")
    step, tall = (w * bits + 31) // 32 * 4, abs(h)
    body = np.frombuffer(raw, np.uint8, offset=start)[: step * tall]
    if body.size < step * tall:
        raise ValueError("short BMP data")
    rows = body.reshape(tall, step)[:: -1 if h > 0 else 1]
    if bits >= 24:
        return np.ascontiguousarray(rows[:, : w * bits // 8].reshape(tall, w, bits // 8)[:, :, 2::-1])
    if bits == 8:
        index = rows[:, :w]
    elif bits == 4:
        index = np.stack([rows >> 4, rows & 15], axis=2).reshape(tall, -1)[:, :w]
    else:
        index = np.unpackbits(rows, axis=1)[:, :w]
    colours = struct.unpack_from("<I", raw, 46)[0] or 1 << bits
    if 14 + head + 4 * colours > len(raw):
        raise ValueError("short BMP palette")
    palette = np.frombuffer(raw, np.uint8, count=4 * colours, offset=14 + head).reshape(-1, 4)[:, 2::-1]
    if int(index.max(initial=0)) >= len(palette):
        raise ValueError("BMP palette too short")
    if (palette == palette[:, :1]).all():
        return palette[index, 0]
    return palette[index]


def decode(raw: bytes) -> np.ndarray:
    return decode_bmp(raw) if raw[:2] == b"BM" else decode_netpbm(raw)


# --------------------------------------------------------------------------- arrays
def grey(a: np.ndarray) -> np.ndarray:
    """Luma of a colour array, in thousandths so that it stays exact."""
    return a if a.ndim == 2 else (a.astype(np.int64) @ np.array([299, 587, 114]) + 500) // 1000


def area_resize(a: np.ndarray, height: int, width: int) -> np.ndarray:
    """Means over equal areas, from an integral image read between its samples; float64."""
    h, w = a.shape[:2]
    total = np.zeros((h + 1, w + 1, *a.shape[2:]), np.float64)
    total[1:, 1:] = a.astype(np.float64).cumsum(0).cumsum(1)

    def at(cuts: np.ndarray, table_: np.ndarray, n: int) -> np.ndarray:
        lo = np.minimum(cuts.astype(np.int64), n - 1)
        part = (cuts - lo).reshape(-1, *[1] * (table_.ndim - 1))
        return table_[lo] * (1 - part) + table_[lo + 1] * part

    rows = at(np.linspace(0, h, height + 1), total, h)
    both = at(np.linspace(0, w, width + 1), rows.swapaxes(0, 1), w).swapaxes(0, 1)
    boxes = both[1:, 1:] - both[:-1, 1:] - both[1:, :-1] + both[:-1, :-1]
    return boxes * (height * width / (h * w))


def thumbnail(a: np.ndarray, height: int = THUMB[0], width: int = THUMB[1]) -> np.ndarray:
    """Area means in grey, in 256ths of a level, so that near ones can still be told apart."""
    return np.rint(area_resize(grey(a), height, width) * 256).astype(np.uint16)


def difference_hash(small: np.ndarray) -> str:
    """Hex digits of a thumbnail: whether each mean is less than its right neighbour."""
    return np.packbits(small[:, :-1] < small[:, 1:]).tobytes().hex()


def to_npy(a: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.lib.format.write_array(out, np.ascontiguousarray(a), version=(1, 0), allow_pickle=False)
    return out.getvalue()


def from_npy(raw: bytes) -> np.ndarray:
    return np.lib.format.read_array(io.BytesIO(raw), allow_pickle=False)


def records(raw: bytes) -> Iterator[np.ndarray]:
    """The arrays of NPY records that lie one behind the other."""
    stream = io.BytesIO(raw)
    while stream.tell() < len(raw):
        yield np.lib.format.read_array(stream, allow_pickle=False)


def tiles(a: np.ndarray, side: int) -> Iterator[tuple[int, int, np.ndarray]]:
    """(row, column, array) of the tiles of an array; those at its edges may be smaller."""
    for y in range(0, a.shape[0], side):
        for x in range(0, a.shape[1], side):
            yield y // side, x // side, a[y : y + side, x : x + side]


def decode_media(df: DataFrame, key: str, content: str, height: int, width: int, side: int = 64) -> DataFrame:
    """Decode a column of Netpbm or BMP files, resize them by area and cut them into NPY tiles.

    One row for each tile: key, tile_row, tile_col, npy, dhash (of the whole image), error null. Null, empty or damaged
    content gives one row whose error says why. Python holds one image at a time.
    """
    kind = df.schema[key].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for k, raw in zip(b.column(0), b.column(1), strict=True):
                try:
                    a = decode(raw.as_py() or b"")
                    small = np.clip(np.rint(area_resize(a, height, width)), 0, 255).astype(np.uint8)
                    rows, mark = [(r, c, to_npy(t), None) for r, c, t in tiles(small, side)], difference_hash(thumbnail(a))
                except DAMAGED as e:
                    rows, mark = [(None, None, None, str(e))], None
                n = len(rows)
                yield pa.RecordBatch.from_arrays([pa.array([k.as_py()] * n, b.schema.field(0).type), pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.binary()), pa.array([mark] * n, pa.string()), pa.array([r[3] for r in rows], pa.string())], [key, "tile_row", "tile_col", "npy", "dhash", "error"])

    return df.select(key, content).mapInArrow(run, f"`{key}` {kind}, tile_row int, tile_col int, npy binary, dhash string, error string")


# --------------------------------------------------------------------------- texts stored as images
def payload(raw: bytes) -> bytes:
    """Bytes 255 appended, up to a positive multiple of UNIT."""
    return raw + b"\xff" * ((-len(raw)) % UNIT if raw else UNIT)


_STORED = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())])
STORED = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"


def to_media(data: bytes) -> bytes:
    """A payload as a greymap file WIDTH samples wide: Netpbm if its checksum is even, else BMP."""
    image = np.frombuffer(data, np.uint8).reshape(-1, WIDTH)
    return encode_bmp(image) if zlib.crc32(data) & 1 else encode_netpbm(image)


def to_records(image: np.ndarray) -> bytes:
    """The stored form: the image's tiles from top to bottom, then its thumbnail, as NPY records."""
    return b"".join([*(to_npy(t) for _, _, t in tiles(image, TILE)), to_npy(thumbnail(image))])


def from_records(stored: bytes) -> tuple[np.ndarray, np.ndarray]:
    """Image and thumbnail again."""
    *parts, small = records(stored)
    return np.concatenate(parts), small


def _store(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in slices(batches):
        rows = []
        for doc, text in zip(b.column("doc_id").to_pylist(), b.column("text").to_pylist(), strict=True):
            raw = (text or "").encode()
            stored = to_records(decode(to_media(payload(raw))))
            image, small = from_records(stored)
            data = image.tobytes()
            rows.append((doc, len(raw), len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-32:]), len(stored), hashlib.sha256(stored).hexdigest(), difference_hash(small)))
        yield arrow_rows(dict(zip(_STORED.names, map(list, zip(*rows, strict=True)), strict=True)), _STORED)


def store_texts(docs: DataFrame) -> DataFrame:
    """Each text's bytes as a greymap file 24 samples wide, decoded, kept as NPY tiles with a thumbnail, and read back.

    Null texts count as empty (one unit of padding); null ids and repeated rows are kept; equal texts get equal values.
    `feature` is the difference hash of the thumbnail.
    """
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(_store, STORED)


def op7_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    return store_texts(table(spark, sf_dir, "documents"))

"""Binary images as columns: Netpbm and BMP to numpy and back, area resizing, NPY tiles, difference hashes.

Resizing is exact area averaging read off an integral image, so one pass over the samples serves any
tile size.  A difference hash compares neighbouring cells of a 9 x 8 reduction.

Read are Netpbm P1 to P6 (bitmaps, grey and colour, plain and raw, up to 16 bits a sample) and uncompressed BMP of
1, 4, 8, 24 and 32 bits.  Samples come back as bytes from 0 to 255.

Defined results: null or empty text is a payload of 64 zero bytes; repeated rows give equal rows; an
empty table gives an empty table; bytes that are no known image, or a damaged one, decode to None (a null tile).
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
from pyspark.sql import Column, DataFrame

from bandwagon.llm._words import row_texts, text_chunks

#: A payload fills rows of so many samples.
ROW = 64
TILE = 32

_GAP = rb"(?:\s|#[^\n]*\n)+"
_HEAD = re.compile(rb"(P[1-6])" + _GAP + rb"(\d{1,9})" + _GAP + rb"(\d{1,9})(?:" + _GAP + rb"(\d{1,9}))?\s")
_BITMAP = re.compile(rb"(P[14])" + _GAP + rb"(\d{1,9})" + _GAP + rb"(\d{1,9})\s")


def encode_pgm(samples: np.ndarray) -> bytes:
    h, w = samples.shape
    return b"P5\n%d %d\n255\n" % (w, h) + samples.astype(np.uint8).tobytes()


def encode_ppm(samples: np.ndarray) -> bytes:
    h, w, _ = samples.shape
    return b"P6\n%d %d\n255\n" % (w, h) + samples.astype(np.uint8).tobytes()


def encode_bmp(samples: np.ndarray) -> bytes:
    """Uncompressed, rows from the bottom: 24 bits for colours, 8 bits with a grey palette for one channel."""
    h, w = samples.shape[:2]
    grey = samples.ndim == 2
    rows = np.zeros((h, -(-(1 if grey else 3) * w // 4) * 4), np.uint8)
    rows[:, : (1 if grey else 3) * w] = samples[::-1] if grey else samples[::-1, :, ::-1].reshape(h, -1)
    palette = np.repeat(np.arange(256, dtype=np.uint8), 4).reshape(-1, 4) * np.array([1, 1, 1, 0], np.uint8) if grey else np.zeros(0, np.uint8)
    at = 54 + palette.size
    head = struct.pack("<2sIHHIIiiHHIIiiII", b"BM", at + rows.size, 0, 0, at, 40, w, h, 1, 8 if grey else 24, 0, rows.size, 2835, 2835, palette.size // 4, 0)
    return head + palette.tobytes() + rows.tobytes()


def _netpbm(data: bytes) -> np.ndarray | None:
    m = _BITMAP.match(data) or _HEAD.match(data)
    if not m:
        return None
    kind, w, h = m[1], int(m[2]), int(m[3])
    at = m.end()
    if kind in (b"P1", b"P4"):  # 1 is black
        if kind == b"P4":
            stride = -(-w // 8)
            if len(data) - at < h * stride:
                return None
            bits = np.unpackbits(np.frombuffer(data, np.uint8, h * stride, at).reshape(h, stride), axis=1)[:, :w]
        else:
            digits = np.frombuffer(data, np.uint8, -1, at) if at < len(data) else np.zeros(0, np.uint8)
            digits = digits[(digits != 32) & ((digits < 9) | (digits > 13))][: w * h]
            if len(digits) < w * h or ((digits != 48) & (digits != 49)).any():
                return None
            bits = (digits - 48).reshape(h, w)
        return (1 - bits).astype(np.uint8) * np.uint8(255)
    top = int(m[4] or 0)
    if not 0 < top < 65536:
        return None
    bands = 3 if kind in (b"P3", b"P6") else 1
    need = w * h * bands
    if kind in (b"P2", b"P3"):
        values = data[at:].split(None, need)[:need] if need <= len(data) else []
        if len(values) < need or not all(v.isdigit() and len(v) < 6 for v in values):
            return None
        out = np.array(list(map(int, values)), np.uint32)
    else:
        wide = 2 if top > 255 else 1
        if len(data) - at < need * wide:
            return None
        out = np.frombuffer(data, ">u2" if wide == 2 else np.uint8, need, at)
    if top != 255:
        out = (np.minimum(out.astype(np.uint32), top) * 255 + top // 2) // top
    if need and out.max() > 255:
        return None
    return out.astype(np.uint8).reshape((h, w, 3) if bands == 3 else (h, w))


def _bmp(data: bytes) -> np.ndarray | None:
    if len(data) < 54:
        return None
    at, head, w, h, _, bits, packed = struct.unpack_from("<IIiiHHI", data, 10)
    if packed or bits not in (1, 4, 8, 24, 32) or w <= 0 or not h:
        return None
    size, stride = abs(h), (w * bits + 31) // 32 * 4
    if len(data) < at + size * stride:
        return None
    rows = np.frombuffer(data, np.uint8, size * stride, at).reshape(size, stride)
    if bits <= 8:
        colours = struct.unpack_from("<I", data, 46)[0] or 1 << bits
        if colours > 256 or len(data) < 14 + head + 4 * colours:
            return None
        palette = np.frombuffer(data, np.uint8, 4 * colours, 14 + head).reshape(-1, 4)[:, 2::-1]
        if bits < 8:
            parts = np.unpackbits(rows, axis=1).reshape(size, -1, bits)
            rows = parts @ (1 << np.arange(bits - 1, -1, -1, dtype=np.uint8))
        rows = rows[:, :w]
        if int(rows.max()) >= colours:
            return None
        out = palette[:, 0][rows] if (palette == palette[:, :1]).all() else palette[rows]
    else:
        out = rows[:, : w * bits // 8].reshape(size, w, bits // 8)[:, :, 2::-1]
    return out[::-1] if h > 0 else out


def decode(data: bytes | None) -> np.ndarray | None:
    """(h, w) or (h, w, 3) bytes; None for what is no image of these formats, whatever the bytes are."""
    if not data:
        return None
    return _bmp(data) if data[:2] == b"BM" else _netpbm(data)


def area_resize(samples: np.ndarray, height: int, width: int) -> np.ndarray:
    """Mean of the covered area for each output cell, edges weighted by their share."""
    grey = samples if samples.ndim == 2 else samples.mean(2)
    h, w = grey.shape
    integral = np.zeros((h + 1, w + 1))
    np.cumsum(np.cumsum(grey, 0, dtype=np.float64), 1, out=integral[1:, 1:])

    def at(table: np.ndarray, n: int, cells: int) -> np.ndarray:
        edge = np.arange(cells + 1) * n / cells
        low = np.minimum(edge.astype(np.int64), n - 1)
        return table[low] + (table[low + 1] - table[low]) * (edge - low)[:, None]

    cut = at(at(integral, h, height).T, w, width).T
    return np.diff(np.diff(cut, axis=0), axis=1) * (height * width / (h * w))


def difference_hash(samples: np.ndarray) -> str:
    """64 bits: whether each cell of an 8 x 9 reduction is darker than its right neighbour."""
    cells = np.round(area_resize(samples, 8, 9), 6)
    return np.packbits(cells[:, 1:] > cells[:, :-1]).tobytes().hex()


def npy_tile(samples: np.ndarray, size: int = TILE) -> bytes:
    out = io.BytesIO()
    np.save(out, np.clip(np.rint(area_resize(samples, size, size)), 0, 255).astype(np.uint8), allow_pickle=False)
    return out.getvalue()


def _refuse(columns: list[str], added: tuple[str, ...]) -> None:
    if clash := {c.lower() for c in columns} & set(added):
        raise ValueError(f"columns {sorted(clash)} are in the input already")


def image_features(images: DataFrame, image: str, size: int = TILE) -> DataFrame:
    """Adds height, width, tile (NPY bytes) and dhash to rows with encoded images; null for what is no image or has no sample."""
    cols = images.columns
    _refuse(cols, ("height", "width", "tile", "dhash"))
    where = cols.index(image)

    def features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            got = [decode(x.as_py()) for x in batch.column(where)]
            made = [(*g.shape[:2], npy_tile(g, size), difference_hash(g)) if g is not None and g.size else (None,) * 4 for g in got]
            extra = list(zip(*made, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays([*batch.columns, *(pa.array(x, t) for x, t in zip(extra, (pa.int32(), pa.int32(), pa.binary(), pa.string()), strict=True))], names=[*cols, "height", "width", "tile", "dhash"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in images.schema.fields)
    return images.mapInArrow(features, f"{schema}, height int, width int, tile binary, dhash string")


def write_tiles(features: DataFrame, path: str, *keys: str) -> None:
    """Writes the key columns and the NPY tiles of image_features (or text_media) as Parquet; rows without a tile stay."""
    features.select(*keys, "tile").write.parquet(path)


def store_text(text: bytes) -> bytes:
    """The text padded with zeros to whole rows of 64 samples, as an image of 8-bit samples.

    The format follows the number of rows: a colour map where three rows make one row of colours, else a grey map
    where the number leaves 1, a grey bitmap file where it leaves 2.
    """
    rows = max(1, -(-len(text) // ROW))
    samples = np.frombuffer(text.ljust(rows * ROW, b"\0"), np.uint8)
    if rows % 3 == 0:
        return encode_ppm(samples.reshape(rows // 3, ROW, 3))
    return (encode_pgm if rows % 3 == 1 else encode_bmp)(samples.reshape(rows, ROW))


def _text_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary())
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "tile"]
    for batch in batches:
        made = []
        for _, _, data, off in text_chunks(batch.column(1)):
            for text in row_texts(data, off):
                stored = store_text(text)
                samples = decode(stored)
                payload = samples.tobytes()
                tile = npy_tile(samples)
                feature = f"{difference_hash(samples)}-{zlib.crc32(tile):08x}"
                made.append((len(text), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-ROW:]), len(stored), hashlib.sha256(stored).hexdigest(), feature, tile))
        cols = list(zip(*made, strict=True)) or [[]] * 8
        yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(cols, kinds, strict=True))], names=names)


def text_media(docs: DataFrame, doc_id: Column, text: Column) -> DataFrame:
    """Stores each text as an image, reads it back and describes both, with its NPY tile; one row per row, no shuffle."""
    return docs.select(doc_id.cast("long").alias("doc_id"), text.alias("text")).mapInArrow(
        _text_rows, "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, tile binary"
    )

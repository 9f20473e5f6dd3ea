"""Media columns: Netpbm and BMP decoded to numpy arrays, area-resized by integral images, written as NPY tiles with difference hashes.

The query stores each text's UTF-8 bytes as an 8-bit grey image of 64 columns in a Parquet table of the shared folder, beside the NPY tile of that image, reads the table back, decodes the stored bytes
and derives its digests from what it has read.

Defined cases: a null text is empty; an empty payload is one row of zero bytes; texts of any length are whole images, decoded one at a time; bytes that are no known image, or a damaged one, decode to null
(decode raises ValueError, the operator gives nulls and says why); repeated rows give equal values; a difference hash counts equal cells as not brighter; an empty table gives an empty result; other columns
are not read.
"""

from __future__ import annotations

import hashlib
import io
import re
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from graphcarve.llm.common import batch_of, documents, map_batches, tune, written

WIDTH = 64
TILE = (32, 32)
HASH_ROWS, HASH_COLUMNS = 8, 8


def encode_pgm(pixels: np.ndarray) -> bytes:
    rows, cols = pixels.shape
    return b"P5\n%d %d\n255\n" % (cols, rows) + np.ascontiguousarray(pixels, np.uint8).tobytes()


def decode(data: bytes) -> np.ndarray:
    """Rows x columns (grey) or rows x columns x 3 (colour), uint8 or uint16."""
    return decode_with_top(data)[0]


def decode_with_top(data: bytes) -> tuple[np.ndarray, int]:
    """The samples as stored, and the greatest value that they may have. ValueError for whatever is wrong with the bytes."""
    try:
        if data[:2] == b"BM":
            out, top = decode_bmp(data), 255
        elif re.match(rb"P[1-6]\s", data):
            out, top = decode_netpbm(data)
        else:
            raise ValueError("neither Netpbm nor BMP")
    except (AttributeError, IndexError, OverflowError, TypeError, struct.error) as e:
        raise ValueError(f"damaged image: {e}") from e
    if not out.size:
        raise ValueError("image without pixels")
    return out, top


def decode_netpbm(data: bytes) -> tuple[np.ndarray, int]:
    kind, at, fields = data[1] - 48, 2, []
    blank = re.compile(rb"(?:\s|#[^\n]*\n)+")
    number = re.compile(rb"\d{1,9}(?!\d)")
    while len(fields) < (2 if kind in (1, 4) else 3):
        at = blank.match(data, at).end()
        m = number.match(data, at)
        fields.append(int(m[0]))
        at = m.end()
    cols, rows, top = (*fields, 1)[:3]
    planes = 3 if kind in (3, 6) else 1
    shape = (rows, cols, 3) if planes == 3 else (rows, cols)
    size = rows * cols * planes
    if not 1 <= top <= 65535 or size > 8 * len(data):
        raise ValueError(f"{cols} x {rows} samples up to {top} in {len(data)} bytes")
    if kind in (1, 2, 3):
        body = re.sub(rb"#[^\n]*", b"", data[at:])
        values = np.array(list(map(int, re.findall(rb"[01]", body) if kind == 1 else body.split()[:size])), np.int64)[:size].reshape(shape)
        if kind == 1:
            return ((1 - values) * 255).astype(np.uint8), 255
        out = values.astype(np.uint8 if top < 256 else np.uint16)
    else:
        at += 1  # one white space before the samples
        if kind == 4:
            bits = np.unpackbits(np.frombuffer(data, np.uint8, rows * -(-cols // 8), at).reshape(rows, -1), axis=1)[:, :cols]
            return (1 - bits) * np.uint8(255), 255
        values = np.frombuffer(data, np.uint8 if top < 256 else ">u2", size, at).reshape(shape)
        out = values if top < 256 else values.astype(np.uint16)
    if out.size and (int(values.max()) > top or int(values.min()) < 0):
        raise ValueError(f"a sample outside 0 to {top}")
    return out, top


def decode_bmp(data: bytes) -> np.ndarray:
    start, size, cols, rows, _, depth, packed = struct.unpack_from("<10xIIiiHHI", data)
    if not (packed == 0 and depth in (1, 4, 8, 24, 32) or packed == 3 and depth in (16, 32)):
        raise ValueError(f"BMP of depth {depth}, compression {packed}")
    height, stride = abs(rows), (cols * depth + 31) // 32 * 4
    if cols < 0 or height * stride > len(data):
        raise ValueError(f"{cols} x {rows} pixels in {len(data)} bytes")
    raw = np.frombuffer(data, np.uint8, height * stride, start).reshape(height, stride)
    if packed == 3:  # three masks follow the first 40 bytes of the header
        words = raw[:, : cols * depth // 8].copy().view(f"<u{depth // 8}").astype(np.uint64)
        planes = []
        for mask in struct.unpack_from("<III", data, 54):
            low = (mask & -mask).bit_length() - 1
            if mask <= 0 or (mask >> low) & ((mask >> low) + 1):
                raise ValueError(f"colour mask {mask:#x}")
            planes.append((((words & np.uint64(mask)) >> np.uint64(low)) * np.uint64(255) // np.uint64(mask >> low)).astype(np.uint8))
        out = np.stack(planes, axis=2)
    elif depth >= 24:
        out = raw[:, : cols * depth // 8].reshape(height, cols, depth // 8)[:, :, 2::-1]
    else:
        n = struct.unpack_from("<I", data, 46)[0] or 1 << depth
        palette = np.frombuffer(data, np.uint8, 4 * min(n, 1 << depth), 14 + size).reshape(-1, 4)[:, 2::-1]
        bits = np.unpackbits(raw, axis=1).reshape(height, -1, depth)
        index = np.packbits(bits, axis=2)[:, :cols, 0] >> (8 - depth)
        out = palette[index]
        if (palette == palette[:, :1]).all():
            out = out[:, :, 0]
    return out[::-1] if rows > 0 else out


def encode_bmp(pixels: np.ndarray) -> bytes:
    """Grey 8-bit BMP, the test's counterpart of decode_bmp."""
    rows, cols = pixels.shape
    body = np.pad(pixels[::-1], ((0, 0), (0, -cols % 4))).astype(np.uint8).tobytes()
    palette = np.repeat(np.arange(256, dtype=np.uint8)[:, None], 4, axis=1)
    palette[:, 3] = 0
    head = struct.pack("<2sIHHIIiiHHIIiiII", b"BM", 1078 + len(body), 0, 0, 1078, 40, cols, rows, 1, 8, 0, len(body), 2835, 2835, 256, 0)
    return head + palette.tobytes() + body


def grey(pixels: np.ndarray) -> np.ndarray:
    return pixels if pixels.ndim == 2 else (pixels.astype(np.uint32) @ np.array([299, 587, 114], np.uint32) // 1000)


def area_resize(pixels: np.ndarray, rows: int, cols: int) -> np.ndarray:
    """Mean of each target cell's exact area, from an integral image read at fractional places. Grey float64."""
    total = np.zeros((pixels.shape[0] + 1, pixels.shape[1] + 1))
    np.cumsum(np.cumsum(pixels, axis=0, dtype=np.float64), axis=1, out=total[1:, 1:])

    def at(edges: np.ndarray, table: np.ndarray) -> np.ndarray:
        low = np.minimum(edges.astype(int), table.shape[0] - 2)
        part = (edges - low)[:, None]
        return table[low] * (1 - part) + table[low + 1] * part

    ys, xs = (np.linspace(0, n, k + 1) for n, k in zip(pixels.shape, (rows, cols), strict=True))
    corner = at(xs, at(ys, total).T).T
    return np.diff(np.diff(corner, axis=0), axis=1) / ((pixels.shape[0] / rows) * (pixels.shape[1] / cols))


def difference_hash(pixels: np.ndarray) -> str:
    """64 bits, row by row: whether a cell is brighter than the one to its left."""
    small = np.round(area_resize(pixels, HASH_ROWS, HASH_COLUMNS + 1), 6)
    return np.packbits(np.diff(small, axis=1) > 0).tobytes().hex()


def npy(tile: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.save(out, np.ascontiguousarray(tile), allow_pickle=False)
    return out.getvalue()


def npy_tile(flat: np.ndarray, shape: tuple[int, int] = TILE, top: int = 255) -> bytes:
    """Grey samples up to `top` as an NPY array of 8 bits. Means are rounded to six places first, so that ties don't hang on the order of additions."""
    return npy(np.round(np.round(area_resize(flat, *shape) * (255 / top), 6)).astype(np.uint8))


def tiles(images: DataFrame, key: str, content: str, shape: tuple[int, int] = TILE) -> DataFrame:
    """(key, rows, cols, planes, tile, dhash, error): each image as an NPY tile of `shape` (grey, uint8) with its difference hash."""
    tune(images.sparkSession)

    def one(data: bytes | None):
        try:
            pixels, top = decode_with_top(data or b"")
        except ValueError as e:
            return None, None, None, None, None, str(e)
        flat = grey(pixels)
        return (*pixels.shape, 1)[:3] + (npy_tile(flat, shape, top), difference_hash(flat), None)

    def make():
        def step(batch: pa.RecordBatch):
            got = list(zip(*map(one, batch.column(1).to_pylist()), strict=True)) or [[]] * 6
            kinds = (pa.int32(), pa.int32(), pa.int32(), pa.binary(), pa.string(), pa.string())
            yield batch_of(_key=batch.column(0), **{n: pa.array(v, k) for n, v, k in zip(("rows", "cols", "planes", "tile", "dhash", "error"), got, kinds, strict=True)})

        return step

    kind = images.schema[key].dataType.simpleString()
    out = map_batches(images.select(F.col(key).alias("_key"), content), make, f"_key {kind}, rows int, cols int, planes int, tile binary, dhash string, error string")
    return out.withColumnRenamed("_key", key)


def write_tiles(images: DataFrame, path: str, key: str, content: str, shape: tuple[int, int] = TILE) -> None:
    """NPY tiles and hashes as a Parquet table: many small arrays to a file, committed by Spark."""
    tiles(images, key, content, shape).write.parquet(path)


def payload_image(text: str | None) -> tuple[int, bytes]:
    """The number of a text's bytes, and these, with bytes 0 up to a positive multiple of the width, as an image file."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    padded = raw + bytes(-len(raw) % WIDTH if raw else WIDTH)
    return len(raw), encode_pgm(np.frombuffer(padded, np.uint8).reshape(-1, WIDTH))


def store(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, n_bytes, media, tile) as read back from a Parquet table in the shared folder: each text as an image file, and the NPY tile of the image."""
    tune(docs.sparkSession)

    def make():
        def step(batch: pa.RecordBatch):
            rows = []
            for t in batch.column(1).to_pylist():
                n, media = payload_image(t)
                rows.append((n, media, npy_tile(decode(media))))
            n, media, tile = zip(*rows, strict=True) if rows else ((), (), ())
            yield batch_of(_key=batch.column(0), n_bytes=pa.array(n, pa.int64()), media=pa.array(media, pa.binary()), tile=pa.array(tile, pa.binary()))

        return step

    kind = docs.schema[key].dataType.simpleString()
    rows = map_batches(docs.select(F.col(key).alias("_key"), text), make, f"_key {kind}, n_bytes long, media binary, tile binary")
    return written(rows, "media").withColumnRenamed("_key", key)


def features(stored: DataFrame, key: str = "doc_id") -> DataFrame:
    """Digests of stored media: (key, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature, tile_sha256)."""
    names = {"payload_bytes": pa.int64(), "payload_sha256": pa.string(), "tail_crc32": pa.int64(), "media_bytes": pa.int64(), "media_sha256": pa.string(), "feature": pa.string(), "tile_sha256": pa.string()}
    sha = lambda x: hashlib.sha256(x).hexdigest()

    def one(media: bytes, tile: bytes):
        pixels = decode(media)
        back = pixels.tobytes()
        return len(back), sha(back), zlib.crc32(back[-WIDTH:]), len(media), sha(media), difference_hash(pixels), sha(tile)

    def make():
        def step(batch: pa.RecordBatch):
            got = list(zip(*map(one, batch.column(2).to_pylist(), batch.column(3).to_pylist()), strict=True)) or [[]] * len(names)
            yield batch_of(_key=batch.column(0), n_bytes=batch.column(1), **{n: pa.array(v, k) for (n, k), v in zip(names.items(), got, strict=True)})

        return step

    kinds = {pa.int64(): "long", pa.string(): "string"}
    kind = stored.schema[key].dataType.simpleString()
    out = map_batches(stored.select(F.col(key).alias("_key"), "n_bytes", "media", "tile"), make, f"_key {kind}, n_bytes long, " + ", ".join(f"{n} {kinds[k]}" for n, k in names.items()))
    return out.withColumnRenamed("_key", key)


def round_trip(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    return features(store(docs, key, text), key)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return round_trip(documents(spark, sf_dir))

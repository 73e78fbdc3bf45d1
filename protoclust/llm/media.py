"""Media columns: Netpbm and BMP bytes decoded to numpy arrays, area-resized by integral images, kept as NPY tiles with
difference hashes.

``tiles`` is the general operator (any binary column of Netpbm P1-P6 or uncompressed BMP). ``op9_media_columns`` makes the
media itself: each text's bytes, padded with zeros to a multiple of 64, become the samples of a 64 wide grey Netpbm image,
which is written, decoded again, and described from what was decoded.

Defined results: a null text is empty and gives one row of 64 zero samples; broken or unknown media give a null tile, size
and hash; equal bytes give equal values; null ids and repeated rows pass through; extra columns are dropped.
"""

from __future__ import annotations

import hashlib
import io
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from .common import buffers, table

WIDTH = 64
TILE = (32, 32)
HASH = (8, 8)
#: Samples of an image that are summed up at once, whatever its size.
BAND = 1 << 18


def write_pgm(samples: np.ndarray) -> bytes:
    h, w = samples.shape
    return b"P5\n%d %d\n255\n" % (w, h) + samples.astype(np.uint8).tobytes()


def write_bmp(samples: np.ndarray) -> bytes:
    """Grey 8-bit BMP with a 256-entry table, rows from the bottom, padded to four bytes."""
    h, w = samples.shape
    pad = -w % 4
    body = np.pad(samples.astype(np.uint8)[::-1], ((0, 0), (0, pad))).tobytes()
    table_ = b"".join(bytes((i, i, i, 0)) for i in range(256))
    start = 14 + 40 + len(table_)
    u32 = lambda v: int(v).to_bytes(4, "little", signed=v < 0)
    head = b"BM" + u32(start + len(body)) + bytes(4) + u32(start)
    info = u32(40) + u32(w) + u32(h) + (1).to_bytes(2, "little") + (8).to_bytes(2, "little") + u32(0) + u32(len(body)) + u32(2835) * 2 + u32(256) + u32(0)
    return head + info + table_ + body


def _netpbm_fields(data: bytes, count: int) -> tuple[list[int], int]:
    """``count`` header numbers after the magic, comments skipped, and the place after the one blank that ends them."""
    fields, at = [], 2
    while len(fields) < count:
        while data[at : at + 1].isspace():
            at += 1
        if data[at : at + 1] == b"#":
            at = data.index(b"\n", at)
            continue
        end = at
        while data[end : end + 1].isdigit():
            end += 1
        fields.append(int(data[at:end]))
        at = end
    return fields, at + 1


def decode_netpbm(data: bytes) -> np.ndarray:
    kind = data[:2]
    bits, colours, plain = kind in (b"P1", b"P4"), 3 if kind in (b"P3", b"P6") else 1, kind in (b"P1", b"P2", b"P3")
    fields, at = _netpbm_fields(data, 2 if bits else 3)
    w, h, top = fields[0], fields[1], 1 if bits else fields[2]
    n = w * h * colours
    if plain:
        body = b" ".join(line.split(b"#")[0] for line in data[at - 1 :].split(b"\n"))
        text = body.replace(b" ", b"").replace(b"\t", b"").replace(b"\r", b"") if bits else body
        values = np.frombuffer(text, np.uint8)[:n] - 48 if bits else np.array(text.split()[:n], np.int64)
    elif bits:
        row = (w + 7) // 8
        values = np.unpackbits(np.frombuffer(data, np.uint8, row * h, at).reshape(h, row), axis=1)[:, :w].reshape(-1)
    else:
        values = np.frombuffer(data, ">u2" if top > 255 else np.uint8, n, at)
    if len(values) < n:
        raise ValueError("short image")
    if bits:
        values = 1 - values
    out = values if top in (255,) else np.asarray(values, np.float64) * (255.0 / top)
    out = np.asarray(np.rint(out), np.uint8) if out.dtype != np.uint8 else out
    return out.reshape(h, w, colours) if colours == 3 else out.reshape(h, w)


def decode_bmp(data: bytes) -> np.ndarray:
    num = lambda at, size, signed=False: int.from_bytes(data[at : at + size], "little", signed=signed)
    start, head, w, h, bits, packed, used = num(10, 4), num(14, 4), num(18, 4, True), num(22, 4, True), num(28, 2), num(30, 4), num(46, 4)
    if packed or bits not in (1, 4, 8, 24, 32):
        raise ValueError("compressed or unknown BMP")
    row = (w * bits + 31) // 32 * 4
    rows = np.frombuffer(data, np.uint8, row * abs(h), start).reshape(abs(h), row)
    if h > 0:
        rows = rows[::-1]
    if bits >= 24:
        return np.ascontiguousarray(rows[:, : w * bits // 8].reshape(abs(h), w, bits // 8)[:, :, 2::-1])
    if bits < 8:
        each = np.unpackbits(rows, axis=1).reshape(abs(h), -1, bits)
        rows = (each << np.arange(bits - 1, -1, -1)).sum(axis=2).astype(np.uint8)
    colours = np.frombuffer(data, np.uint8, 4 * (used or 1 << bits), 14 + head).reshape(-1, 4)[:, 2::-1]
    out = colours[rows[:, :w]]
    return np.ascontiguousarray(out[:, :, 0]) if (colours == colours[:, :1]).all() else out


def decode(data: bytes) -> np.ndarray:
    if data[:1] == b"P" and data[1:2] in b"123456" and len(data) > 2:
        return decode_netpbm(data)
    if data[:2] == b"BM":
        return decode_bmp(data)
    raise ValueError("neither Netpbm nor BMP")


def grey(image: np.ndarray) -> np.ndarray:
    return image if image.ndim == 2 else (image[..., :3] @ np.array([299, 587, 114]) + 500) // 1000


def integral_rows(image: np.ndarray, wanted: np.ndarray) -> np.ndarray:
    """Rows ``wanted`` (ascending, 0 to the height) of the integral image, summed up in bands of about BAND samples."""
    h, w = image.shape
    out, last = np.zeros((len(wanted), w + 1)), np.zeros(w + 1)
    step = max(1, BAND // max(1, w))
    for a in range(0, h, step):
        band = np.zeros((min(step, h - a), w + 1))
        np.cumsum(np.cumsum(image[a : a + step], axis=0, dtype=np.float64), axis=1, out=band[:, 1:])
        band += last
        here = np.flatnonzero((wanted > a) & (wanted <= a + len(band)))
        out[here] = band[wanted[here] - a - 1]
        last = band[-1]
    return out


def resize_area(image: np.ndarray, height: int, width: int) -> np.ndarray:
    """Exact area means from an integral image, with fractional edges by interpolating it."""
    h, w = image.shape

    def at(n: int, parts: int) -> tuple[np.ndarray, np.ndarray]:
        x = np.arange(parts + 1) * (n / parts)
        i = np.minimum(x.astype(np.int64), n - 1)
        return i, x - i

    (i, a), (j, b) = at(h, height), at(w, width)
    low, high = integral_rows(image, i), integral_rows(image, i + 1)
    rows = low * (1 - a)[:, None] + high * a[:, None]
    both = rows[:, j] * (1 - b) + rows[:, j + 1] * b
    return (both[1:, 1:] - both[:-1, 1:] - both[1:, :-1] + both[:-1, :-1]) * (height * width / (h * w))


def difference_hash(image: np.ndarray, size: tuple[int, int] = HASH) -> str:
    small = np.rint(resize_area(image, size[0], size[1] + 1) * 256)
    return np.packbits(small[:, 1:] > small[:, :-1]).tobytes().hex()


def npy_tile(image: np.ndarray, size: tuple[int, int] = TILE) -> bytes:
    out = io.BytesIO()
    np.save(out, np.clip(np.rint(resize_area(image, *size)), 0, 255).astype(np.uint8), allow_pickle=False)
    return out.getvalue()


def tiles(media: DataFrame, id_col: str, media_col: str, size: tuple[int, int] = TILE) -> DataFrame:
    """(id, height, width, tile as NPY bytes, dhash) of a binary column; store the tiles with any Spark writer."""
    schema = T.StructType(
        [
            T.StructField(id_col, media.schema[id_col].dataType),
            T.StructField("height", T.IntegerType()),
            T.StructField("width", T.IntegerType()),
            T.StructField("tile", T.BinaryType()),
            T.StructField("dhash", T.StringType()),
        ]
    )

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for data in batch.column(1).to_pylist():
                try:
                    image = grey(decode(data or b""))
                    rows.append((*image.shape, npy_tile(image, size), difference_hash(image)))
                except (ValueError, IndexError):
                    rows.append((None, None, None, None))
            h, w, t, d = zip(*rows, strict=True) if rows else ((), (), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(h, pa.int32()), pa.array(w, pa.int32()), pa.array(t, pa.binary()), pa.array(d, pa.string())], names=schema.names)

    return media.select(id_col, media_col).mapInArrow(work, schema)


def store(text: bytes) -> bytes:
    """The text's bytes as a stored image."""
    payload = text + bytes(-len(text) % WIDTH or (WIDTH if not text else 0))
    return write_pgm(np.frombuffer(payload, np.uint8).reshape(-1, WIDTH))


def describe(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, digests of payload and stored image, feature, tile as NPY bytes) for every document."""
    names = ["n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature", "tile"]
    kinds = [pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.binary()]
    spark_kinds = {pa.int64(): T.LongType(), pa.string(): T.StringType(), pa.binary(): T.BinaryType()}
    schema = T.StructType([T.StructField(id_col, docs.schema[id_col].dataType)] + [T.StructField(n, spark_kinds[k]) for n, k in zip(names, kinds, strict=True)])

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw, off = buffers(batch.column(1))
            view, rows = memoryview(raw), []
            for a, b in zip(off[:-1].tolist(), off[1:].tolist(), strict=True):
                media = store(bytes(view[a:b]))
                image = decode(media)
                payload = image.tobytes()
                tile = npy_tile(image)
                small = np.load(io.BytesIO(tile), allow_pickle=False)
                feature = f"{image.shape[1]}x{image.shape[0]}:{difference_hash(image)}:{difference_hash(small)}"
                rows.append((b - a, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-WIDTH:]), len(media), hashlib.sha256(media).hexdigest(), feature, tile))
            columns = list(zip(*rows, strict=True)) if rows else [()] * len(names)
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in zip(columns, kinds, strict=True))], names=schema.names)

    return docs.select(id_col, text_col).mapInArrow(work, schema)


def op9_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return describe(table(spark, sf_dir, "documents"))


QUERIES = {"op9_media_columns": op9_media_columns}
ORACLES: dict[str, str] = {}

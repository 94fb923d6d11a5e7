"""Media columns: Netpbm and BMP images in binary columns, decoded to numpy arrays, area-resized through
integral images, and written as NPY tiles with difference hashes.

A text becomes an image by storing its bytes, padded with blanks to whole rows of 64 RGB pixels, as the
raster of a binary pixmap.  All steps work on one image at a time and are linear in its bytes.
"""

from __future__ import annotations

import hashlib
import io
import struct
import zlib

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from outerskew.llm.common import bytes_of, fresh_dir

PIXELS = 64
ROW_BYTES = 3 * PIXELS
TILE = 16


def payload(text) -> bytes:
    raw = bytes_of(text)
    return raw + b" " * (max(1, -(-len(raw) // ROW_BYTES)) * ROW_BYTES - len(raw))


def encode_pnm(image: np.ndarray) -> bytes:
    """P5 for (h, w) arrays, P6 for (h, w, 3) arrays of uint8."""
    kind = b"P5" if image.ndim == 2 else b"P6"
    return kind + b"\n%d %d\n255\n" % (image.shape[1], image.shape[0]) + np.ascontiguousarray(image).tobytes()


def decode_pnm(data: bytes) -> np.ndarray:
    """Netpbm P1 to P6 with comments; bitmaps come as 0 and 255, samples of up to 16 bits as they are."""
    if len(data) < 3 or data[:1] != b"P" or data[1:2] not in b"123456":
        raise ValueError("not a Netpbm image")
    kind, at, fields = data[1] - 48, 2, []
    while len(fields) < (2 if kind in (1, 4) else 3):
        while data[at : at + 1].isspace() or data[at : at + 1] == b"#":
            at = data.index(b"\n", at) + 1 if data[at : at + 1] == b"#" else at + 1
        start = at
        while data[at : at + 1].isdigit():
            at += 1
        if start == at:
            raise ValueError("bad Netpbm header")
        fields.append(int(data[start:at]))
    w, h, top = (*fields, 1)[:3]
    channels = 3 if kind in (3, 6) else 1
    shape = (h, w, 3) if channels == 3 else (h, w)
    if kind == 4:
        row = -(-w // 8)
        bits = np.unpackbits(np.frombuffer(data, np.uint8, h * row, at + 1).reshape(h, row), axis=1)[:, :w]
        return (1 - bits) * np.uint8(255)
    if kind > 4:
        return np.frombuffer(data, ">u2" if top > 255 else np.uint8, h * w * channels, at + 1).reshape(shape)
    body = b"\n".join(line.split(b"#")[0] for line in data[at:].split(b"\n"))
    if kind == 1:
        bits = np.frombuffer(bytes(c for c in body if c in b"01"), np.uint8, h * w) - 48
        return ((1 - bits) * np.uint8(255)).reshape(shape)
    return np.array(body.split()[: h * w * channels], np.uint16 if top > 255 else np.uint8).reshape(shape)


def encode_bmp(image: np.ndarray) -> bytes:
    """24-bit uncompressed BMP of an (h, w, 3) array."""
    h, w, _ = image.shape
    stride = -(-3 * w // 4) * 4
    rows = np.zeros((h, stride), np.uint8)
    rows[:, : 3 * w] = image[::-1, :, ::-1].reshape(h, 3 * w)
    return struct.pack("<2sIHHIIiiHHIIiiII", b"BM", 54 + h * stride, 0, 0, 54, 40, w, h, 1, 24, 0, h * stride, 2835, 2835, 0, 0) + rows.tobytes()


def decode_bmp(data: bytes) -> np.ndarray:
    """Uncompressed BMP of 8 bits with a palette, or 24 or 32 bits, bottom-up or top-down."""
    if data[:2] != b"BM":
        raise ValueError("not a BMP image")
    offset, header, w, h, _, depth, packed = struct.unpack_from("<IIiiHHI", data, 10)
    if packed or depth not in (8, 24, 32):
        raise ValueError("unsupported BMP form")
    stride = -(-w * depth // 32) * 4
    rows = np.frombuffer(data, np.uint8, abs(h) * stride, offset).reshape(abs(h), stride)[:, : w * depth // 8]
    if depth == 8:
        colours = np.frombuffer(data, np.uint8, offset - 14 - header, 14 + header).reshape(-1, 4)
        image = colours[rows][:, :, 2::-1]
    else:
        image = rows.reshape(abs(h), w, depth // 8)[:, :, 2::-1]
    return image if h < 0 else image[::-1]


def decode(data: bytes) -> np.ndarray:
    return decode_bmp(data) if data[:2] == b"BM" else decode_pnm(data)


#: Source rows that are summed at once.
BAND = 4096


def _sums(x: np.ndarray, n: int) -> np.ndarray:
    """Integral of x along its first axis, interpolated at the n + 1 edges of n equal cells, a band of rows at a time."""
    size = x.shape[0]
    p = np.arange(n + 1) * (size / n)
    lo = np.minimum(p.astype(np.int64), size - 1)
    f = (p - lo).reshape(-1, *[1] * (x.ndim - 1))
    out, before = np.empty((n + 1, *x.shape[1:])), np.zeros(x.shape[1:])
    for at in range(0, size, BAND):
        part = x[at : at + BAND].astype(np.float64)
        total = np.concatenate([before[None], before + np.cumsum(part, 0)])
        own = np.flatnonzero((lo >= at) & (lo < at + len(part)))
        out[own] = total[lo[own] - at] + f[own] * part[lo[own] - at]
        before = total[-1]
    return out


def area_resize(image: np.ndarray, h: int, w: int) -> np.ndarray:
    """Mean of each target cell's exact area, from an integral image interpolated at the cells' corners.

    Only the integral at the h + 1 edges is kept, so memory is that of a band of rows however tall the image.
    """
    rows = np.diff(_sums(image, h), axis=0)
    cells = np.diff(_sums(np.swapaxes(rows, 0, 1), w), axis=0)
    return np.swapaxes(cells, 0, 1) / (image.shape[0] / h * image.shape[1] / w)


def difference_hash(image: np.ndarray) -> str:
    """16 hexadecimal digits: whether each of 8 x 9 area-resized grey cells is darker than its right neighbour."""
    small = area_resize(image, 8, 9)
    small = np.round(small if image.ndim == 2 else small @ np.array([0.299, 0.587, 0.114]), 6)
    return np.packbits(small[:, 1:] > small[:, :-1]).tobytes().hex()


def tile(image: np.ndarray, side: int = TILE) -> bytes:
    """NPY bytes of the image resized to side x side, rounded to uint8."""
    out = io.BytesIO()
    np.save(out, np.clip(np.rint(area_resize(image, side, side)), 0, 255).astype(np.uint8), allow_pickle=False)
    return out.getvalue()


def store_texts(docs: DataFrame, *, id_col="doc_id", text_col="text", form: str = "both") -> DataFrame:
    """(doc_id, n_bytes, media): every whole text as an image (`ppm`, `bmp`, or `both`: whichever its bytes' CRC says).

    Null and empty texts are one row of blanks.  Repeated rows and null ids are kept; an empty table gives no
    rows; other columns are not read.
    """
    kinds = {"ppm": (encode_pnm,), "bmp": (encode_bmp,), "both": (encode_pnm, encode_bmp)}[form]

    def stored(t) -> bytes:
        raw = payload(t)
        return kinds[zlib.crc32(raw) % len(kinds)](np.frombuffer(raw, np.uint8).reshape(-1, PIXELS, 3))

    def run(batches):
        for b in batches:
            yield pd.DataFrame({"doc_id": b["doc_id"], "n_bytes": [len(bytes_of(t)) for t in b["t"]], "media": list(map(stored, b["t"]))})

    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("t")).mapInPandas(run, "doc_id long, n_bytes long, media binary")


def tiles(media: DataFrame, *, keep=("doc_id",), media_col="media", side: int = TILE) -> DataFrame:
    """keep plus (height, width, npy, dhash, error): each stored image as an NPY tile with its difference hash.

    A null or broken image has a null tile and its error; the row stays.
    """
    fields = [media.schema[c] for c in keep]

    def run(batches):
        for b in batches:
            rows = []
            for data in b["_media"]:
                try:
                    image = decode(bytes(data))
                    rows.append((image.shape[0], image.shape[1], tile(image, side), difference_hash(image), None))
                except (TypeError, ValueError, struct.error, IndexError) as e:
                    rows.append((None, None, None, None, str(e)))
            out = pd.DataFrame(rows, columns=["height", "width", "npy", "dhash", "error"])
            out["height"], out["width"] = out["height"].astype("Int32"), out["width"].astype("Int32")
            yield pd.concat([b[list(keep)].reset_index(drop=True), out], axis=1)

    schema = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in fields] + ["height int, width int, npy binary, dhash string, error string"])
    return media.select(*keep, F.col(media_col).alias("_media")).mapInPandas(run, schema)


def write_media(media: DataFrame, path: str) -> DataFrame:
    """Write stored images as a Parquet table of binary columns under path and read it back."""
    media.write.mode("overwrite").option("compression", "zstd").parquet(path)
    return media.sparkSession.read.parquet(path)


def write_tiles(media: DataFrame, path: str, **options) -> DataFrame:
    """Write tiles() as a Parquet table of NPY files under path and read it back."""
    return write_media(tiles(media, **options), path)


def payloads(media: DataFrame) -> DataFrame:
    """media with what its images hold: (payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256), from the decoded samples."""

    def run(batches):
        for b in batches:
            rows = []
            for data in map(bytes, b["media"]):
                got = np.ascontiguousarray(decode(data)).tobytes()
                rows.append((len(got), hashlib.sha256(got).hexdigest(), zlib.crc32(got[-16:]), len(data), hashlib.sha256(data).hexdigest()))
            out = pd.DataFrame(rows, columns=["payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256"])
            yield pd.concat([b.reset_index(drop=True), out], axis=1)

    return media.mapInPandas(run, "doc_id long, n_bytes long, media binary, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string")


#: What op6 returns of a text's image besides its id.
DIGESTS = ("n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256")


def media_digests(docs: DataFrame, *, id_col="doc_id", text_col="text", form: str = "both", side: int = TILE) -> DataFrame:
    """(doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature) of every row.

    Texts are stored as images in a table of the shared folder; that is read back and its NPY tiles are written as another, from
    which the rows come: a feature is an image's difference hash and the start of its stored tile's MD5.  Odd rows as in store_texts().
    """
    spark = docs.sparkSession
    stored = write_media(store_texts(docs, id_col=id_col, text_col=text_col, form=form), fresh_dir(spark, "media"))
    made = write_tiles(payloads(stored), fresh_dir(spark, "tiles"), keep=("doc_id", *DIGESTS), side=side)
    return made.select("doc_id", *DIGESTS, F.concat("dhash", F.substring(F.md5("npy"), 1, 16)).alias("feature"))

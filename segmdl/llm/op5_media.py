"""Netpbm and BMP images decoded to numpy, resized by integral images, kept as NPY tiles with difference hashes.

The codecs are exact both ways for 8-bit samples: P5/P6 (and P2/P3 on reading) and uncompressed 24-bit and 8-bit grey BMP.
A null payload is empty; a payload is padded to whole pixel rows, so an image has one row at least; an empty table gives no rows.
"""

from __future__ import annotations

import hashlib
import io
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import clean_columns, released

WIDTH, UNIT = 64, 192


def encode_netpbm(pixels: np.ndarray) -> bytes:
    """Binary greymap for 2 dimensions, binary pixmap for 3."""
    kind = b"P6" if pixels.ndim == 3 else b"P5"
    return b"%s\n%d %d\n255\n" % (kind, pixels.shape[1], pixels.shape[0]) + pixels.tobytes()


def decode_netpbm(data: bytes) -> np.ndarray:
    """Greymaps and pixmaps, plain or binary, with comments in the header and a maximum value up to 255."""
    fields, at = [], 0
    while len(fields) < 4:
        while data[at : at + 1].isspace():
            at += 1
        if data[at : at + 1] == b"#":
            at = data.index(b"\n", at)
            continue
        end = at
        while end < len(data) and not data[end : end + 1].isspace():
            end += 1
        if end == at:
            raise ValueError("the header ends early")
        fields.append(data[at:end])
        at = end
    kind, width, height, most = fields[0], *map(int, fields[1:])
    if kind not in (b"P2", b"P3", b"P5", b"P6") or not 0 < most < 256:
        raise ValueError("no 8-bit greymap or pixmap")
    shape = (height, width, 3) if kind in (b"P3", b"P6") else (height, width)
    size = int(np.prod(shape))
    if kind in (b"P2", b"P3"):
        body = np.array(data[at:].split(), np.int64)[:size].astype(np.uint8)
    else:
        body = np.frombuffer(data, np.uint8, size, at + 1)
    if len(body) < size:
        raise ValueError("samples are missing")
    out = body.reshape(shape)
    return out if most == 255 else (out.astype(np.uint32) * 255 // most).astype(np.uint8)


def encode_bmp(pixels: np.ndarray) -> bytes:
    """24-bit, bottom row first, rows padded to 4 bytes."""
    height, width = pixels.shape[:2]
    rgb = pixels if pixels.ndim == 3 else np.repeat(pixels[:, :, None], 3, 2)
    rows = np.zeros((height, (width * 3 + 3) // 4 * 4), np.uint8)
    rows[:, : width * 3] = rgb[::-1, :, ::-1].reshape(height, width * 3)
    body = rows.tobytes()
    return struct.pack("<2sIHHI", b"BM", 54 + len(body), 0, 0, 54) + struct.pack("<IiiHHIIiiII", 40, width, height, 1, 24, 0, len(body), 2835, 2835, 0, 0) + body


def decode_bmp(data: bytes) -> np.ndarray:
    """Uncompressed 24-bit or 8-bit with palette, either row order."""
    if data[:2] != b"BM":
        raise ValueError("no bitmap")
    start, head, width, height, _, bits, packed = struct.unpack_from("<IIiiHHI", data, 10)
    if packed or bits not in (8, 24):
        raise ValueError("compressed or of another depth")
    stride = (width * bits // 8 + 3) // 4 * 4
    rows = np.frombuffer(data, np.uint8, stride * abs(height), start).reshape(abs(height), stride)
    rows = rows[::-1] if height > 0 else rows
    if bits == 24:
        return rows[:, : width * 3].reshape(abs(height), width, 3)[:, :, ::-1]
    palette = np.frombuffer(data, np.uint8, start - 14 - head, 14 + head).reshape(-1, 4)[:, 2::-1]
    return palette[rows[:, :width]]


def decode(data: bytes) -> np.ndarray:
    return decode_bmp(data) if data[:2] == b"BM" else decode_netpbm(data)


def area_resize(grey: np.ndarray, height: int, width: int) -> np.ndarray:
    """Mean of each target cell, edges counted by the share they cover, from one integral image; exact in rationals of doubles."""
    rows, cols = grey.shape
    total = np.zeros((rows + 1, cols + 1))
    np.cumsum(np.cumsum(grey.astype(np.float64), 0), 1, out=total[1:, 1:])

    def at(edges: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        low = np.minimum(edges.astype(np.int64), size - 1)
        return low, edges - low

    y, fy = at(np.arange(height + 1) * rows / height, rows)
    x, fx = at(np.arange(width + 1) * cols / width, cols)
    down = total[y] * (1 - fy)[:, None] + total[y + 1] * fy[:, None]
    both = down[:, x] * (1 - fx) + down[:, x + 1] * fx
    area = both[1:, 1:] - both[:-1, 1:] - both[1:, :-1] + both[:-1, :-1]
    return area * (height * width) / (rows * cols)


def difference_hash(pixels: np.ndarray) -> str:
    """64 bits: whether each cell of an 8 x 9 thumbnail is darker than its right neighbour, as 16 hex digits."""
    grey = pixels if pixels.ndim == 2 else pixels.astype(np.uint32).sum(2)
    small = np.rint(area_resize(grey, 8, 9) * 1024)
    return np.packbits(small[:, 1:] > small[:, :-1]).tobytes().hex()


def npy_tile(pixels: np.ndarray, side: int = 16) -> bytes:
    """The area-resized image as an NPY file of unsigned bytes."""
    planes = pixels[:, :, None] if pixels.ndim == 2 else pixels
    tile = np.stack([np.rint(area_resize(planes[:, :, c], side, side)) for c in range(planes.shape[2])], 2).astype(np.uint8)
    out = io.BytesIO()
    np.save(out, tile, allow_pickle=False)
    return out.getvalue()


def pack_bytes(data: bytes, fmt: str = "ppm") -> tuple[bytes, int]:
    """Image file that holds the data as RGB samples, padded with blanks to whole rows; and the padded size."""
    size = max(UNIT, -(-len(data) // UNIT) * UNIT)
    pixels = np.frombuffer(data.ljust(size, b" "), np.uint8).reshape(-1, WIDTH, 3)
    return (encode_bmp if fmt == "bmp" else encode_netpbm)(pixels), size


MEDIA = "doc_id long, n_bytes long, media binary, tile binary, dhash string, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string"


def media_columns(docs: DataFrame, fmt: str = "ppm", keep: bool = True) -> DataFrame:
    """Stores each text as an image, reads it back and describes it; keep: with the image file and its NPY tile as binaries."""

    def run(batches):
        for batch in batches:
            for part in (batch.slice(i, 256) for i in range(0, batch.num_rows, 256)):
                rows = []
                for doc_id, text in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), strict=True):
                    raw = text.encode("utf-8", "surrogatepass")
                    media, size = pack_bytes(raw, fmt)
                    pixels = decode(media)
                    back = np.ascontiguousarray(pixels).tobytes()[:size]
                    tile = npy_tile(pixels)
                    rows.append((doc_id, len(raw), media if keep else None, tile, difference_hash(pixels), size, hashlib.sha256(back).hexdigest(), zlib.crc32(back[-16:]), len(media), hashlib.sha256(media).hexdigest()))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), kinds, strict=True)], names)

    names = [x.split()[0] for x in MEDIA.split(", ")]
    kinds = [{"long": pa.int64(), "binary": pa.binary(), "string": pa.string()}[x.split()[1]] for x in MEDIA.split(", ")]
    return clean_columns(docs, "doc_id", "text").select("doc_id", F.coalesce("text", F.lit("")).alias("text")).mapInArrow(released(run), MEDIA)


def media_digest(docs: DataFrame, fmt: str = "ppm") -> DataFrame:
    """The digest columns; feature: difference hash, then the first half of the tile's SHA-256."""
    feature = F.concat_ws(":", "dhash", F.substring(F.sha2("tile", 256), 1, 32)).alias("feature")
    return media_columns(docs, fmt, keep=False).select("doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", feature)

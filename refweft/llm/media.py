"""Media columns: Netpbm and BMP decoding, area resizing, NPY tiles, difference hashes."""

from __future__ import annotations

import hashlib
import io
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from refweft.llm.store import new_dir

ROW = 64  # pixels of three samples a row
UNIT = 3 * ROW
_TOKEN = re.compile(rb"(?:\s|#[^\n\r]*[\n\r])*([^\s#]+)")


def decode_netpbm(data: bytes) -> np.ndarray:
    """Array of a P1-P6 image: (height, width) or (height, width, 3), uint8 or uint16.

    Bitmaps (P1, P4) give 0 for black and 1 for white.  Raises ValueError for
    anything else or for data that is too short.
    """
    kind = data[:2]
    if not re.fullmatch(rb"P[1-6]", kind):
        raise ValueError("not a Netpbm image")
    at, head = 2, []
    for _ in range(2 if kind in (b"P1", b"P4") else 3):
        m = _TOKEN.match(data, at)
        if not m:
            raise ValueError("Netpbm header ends early")
        head.append(int(m[1]))
        at = m.end()
    width, height, most = [*head, 1][:3]
    depth = 3 if kind in (b"P3", b"P6") else 1
    n = width * height * depth
    wide = np.dtype(">u2") if most > 255 else np.dtype(np.uint8)
    if kind == b"P1":
        samples = np.array([48 == c for c in re.sub(rb"#[^\n\r]*|\s", b"", data[at:])[:n]], dtype=np.uint8)
    elif kind in (b"P2", b"P3"):
        samples = np.array(re.sub(rb"#[^\n\r]*", b"", data[at:]).split()[:n], dtype=np.int64).astype(np.uint16 if most > 255 else np.uint8)
    elif kind == b"P4":
        row = -(-width // 8)
        packed = np.frombuffer(data, np.uint8, row * height, at + 1).reshape(height, row)
        samples = 1 - np.unpackbits(packed, axis=1)[:, :width].ravel()
    else:
        if len(data) < at + 1 + n * wide.itemsize:
            raise ValueError("Netpbm samples end early")
        samples = np.frombuffer(data, wide, n, at + 1)
    if len(samples) < n:
        raise ValueError("Netpbm samples end early")
    return samples.reshape((height, width, 3) if depth == 3 else (height, width))


def encode_netpbm(image: np.ndarray) -> bytes:
    """P6 of an (h, w, 3), P5 of an (h, w) uint8 array."""
    kind = "P6" if image.ndim == 3 else "P5"
    return f"{kind}\n{image.shape[1]} {image.shape[0]}\n255\n".encode() + np.ascontiguousarray(image, dtype=np.uint8).tobytes()


def decode_bmp(data: bytes) -> np.ndarray:
    """(height, width, 3) uint8 RGB of an uncompressed 8, 24 or 32-bit BMP."""
    if data[:2] != b"BM":
        raise ValueError("not a BMP image")
    start, head = (int.from_bytes(data[i : i + 4], "little") for i in (10, 14))
    width, height = (int.from_bytes(data[i : i + 4], "little", signed=True) for i in (18, 22))
    bits, packing = int.from_bytes(data[28:30], "little"), int.from_bytes(data[30:34], "little")
    if bits not in (8, 24, 32) or packing not in (0, 3):
        raise ValueError(f"BMP of {bits} bits, compression {packing}, is not supported")
    row = -(-width * bits // 32) * 4
    if len(data) < start + row * abs(height):
        raise ValueError("BMP samples end early")
    rows = np.frombuffer(data, np.uint8, row * abs(height), start).reshape(abs(height), row)
    if height > 0:  # stored bottom row first
        rows = rows[::-1]
    if bits == 8:
        n = int.from_bytes(data[46:50], "little") or 256
        palette = np.frombuffer(data, np.uint8, 4 * n, 14 + head).reshape(n, 4)
        return palette[rows[:, :width]][:, :, 2::-1].copy()
    return rows[:, : width * bits // 8].reshape(abs(height), width, bits // 8)[:, :, 2::-1].copy()


def decode(data: bytes) -> np.ndarray:
    return decode_bmp(data) if data[:2] == b"BM" else decode_netpbm(data)


def area_resize(image: np.ndarray, height: int, width: int) -> np.ndarray:
    """Mean of each target cell's area (fractions of pixels included), through an integral image."""
    x = image.astype(np.float64)
    for axis, n in ((0, height), (1, width)):
        total = np.concatenate((np.zeros_like(x.take([0], axis)), np.cumsum(x, axis)), axis)
        edge = np.arange(n + 1) * (x.shape[axis] / n)
        low = np.minimum(edge.astype(np.int64), x.shape[axis] - 1)
        part = (edge - low).reshape([-1 if i == axis else 1 for i in range(x.ndim)])
        at = total.take(low, axis) + part * (total.take(low + 1, axis) - total.take(low, axis))
        x = np.diff(at, axis=axis) / (x.shape[axis] / n)
    return x


def difference_hash(image: np.ndarray) -> str:
    """64 bits in hex: whether grey falls from each of 9 columns to the next, over 8 rows."""
    grey = image @ np.array([0.299, 0.587, 0.114]) if image.ndim == 3 else image
    small = np.round(area_resize(grey, 8, 9), 6)
    return np.packbits(small[:, :-1] > small[:, 1:]).tobytes().hex()


def to_npy(image: np.ndarray) -> bytes:
    out = io.BytesIO()
    np.save(out, image, allow_pickle=False)
    return out.getvalue()


def from_npy(data: bytes) -> np.ndarray:
    return np.load(io.BytesIO(data), allow_pickle=False)


def text_image(text: bytes) -> bytes:
    """A text as a P6 image: padded with spaces to whole rows of 192 samples, one row at least."""
    payload = text + b" " * (-len(text) % UNIT if text else UNIT)
    return encode_netpbm(np.frombuffer(payload, np.uint8).reshape(-1, ROW, 3))


def _tiles(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(id, media) to (id, n_bytes, tile): any decodable image as an NPY tile."""
    for batch in batches:
        for i in range(0, batch.num_rows, 256):
            part = batch.slice(i, 256)
            texts = [(x or "").encode() for x in part.column(1).to_pylist()]
            tiles = [to_npy(decode(text_image(t))) for t in texts]
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([len(t) for t in texts], pa.int64()), pa.array(tiles, pa.binary())], names=["doc_id", "n_bytes", "tile"])


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    names = ["doc_id", "n_bytes", "payload_bytes", "payload_sha256", "tail_crc32", "media_bytes", "media_sha256", "feature"]
    for batch in batches:
        for i in range(0, batch.num_rows, 256):
            part, rows = batch.slice(i, 256), []
            for tile in part.column(2):
                stored = tile.as_py()
                image = from_npy(stored)
                payload = image.tobytes()
                rows.append((len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(stored), hashlib.sha256(stored).hexdigest(), difference_hash(image)))
            kinds = [pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string()]
            yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), *(pa.array([r[j] for r in rows], t) for j, t in enumerate(kinds))], names=names)


def write_tiles(docs: DataFrame, path: str | None = None) -> str:
    """Store each text as an NPY tile in a Parquet table (doc_id, n_bytes, tile); returns its path.

    The tile column is the stored medium; pages compress it, and 16 MB row groups
    bound a writer's memory.  Null text counts as empty (one row of spaces), ids
    may be null or repeat, an empty table gives no tiles.
    """
    path = path or new_dir(docs.sparkSession, "tiles")
    rows = docs.select("doc_id", "text").mapInArrow(_tiles, "doc_id long, n_bytes long, tile binary")
    rows.write.option("compression", "zstd").option("parquet.block.size", 16 << 20).parquet(path)
    return path


def tile_features(tiles: DataFrame) -> DataFrame:
    """Digests, checks and the difference hash of stored tiles (doc_id, n_bytes, tile)."""
    return tiles.select("doc_id", "n_bytes", F.col("tile")).mapInArrow(
        _features,
        "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string",
    )

"""Vectorised word scanning of Arrow string columns.

A word is a maximal run of bytes outside 0x20 and 0x09-0x0D.  All separators are
ASCII, so scanning UTF-8 bytes gives the same words as scanning code points.
Everything works on slices of a batch, half a megabyte each, so memory stays
bounded by the longest single text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

SLICE_BYTES = 1 << 19

_SEPARATOR = np.zeros(256, dtype=bool)
_SEPARATOR[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective scrambler of unsigned 64-bit integers (public splitmix finaliser)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def _random64(n: int, seed: int) -> np.ndarray:
    with np.errstate(over="ignore"):
        return mix64((np.arange(n, dtype=np.uint64) + np.uint64(1 + seed * 1_000_003)) * np.uint64(0x9E3779B97F4A7C15))


class _Powers:
    """Powers of an odd base and of its inverse modulo 2**64, grown on demand."""

    def __init__(self, base: int):
        self.base, self.inverse = base | 1, pow(base | 1, -1, 1 << 64)
        self.up = self.down = np.ones(1, dtype=np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            size = max(n, 2 * len(self.up))
            for name, base in (("up", self.base), ("down", self.inverse)):
                steps = np.full(size, base, dtype=np.uint64)
                steps[0] = 1
                setattr(self, name, np.cumprod(steps, dtype=np.uint64))
        return self.up[:n], self.down[:n]


_BYTES = {seed: _random64(256, seed) for seed in (1, 2)}
_BYTE_POWERS = {seed: _Powers(int(_random64(1, 10 + seed)[0])) for seed in (1, 2)}
_WORD_POWERS = {seed: _Powers(int(_random64(1, 20 + seed)[0])) for seed in (1, 2)}


class Slice:
    """Some consecutive texts of one batch: bytes, text bounds, word bounds."""

    def __init__(self, first: int, data: np.ndarray, bounds: np.ndarray, separator: np.ndarray = _SEPARATOR):
        self.first, self.data, self.bounds = first, data, bounds
        n = len(data)
        inside = ~separator[data]
        opens = np.zeros(n + 1, dtype=bool)
        opens[bounds] = True
        start = inside.copy()
        start[1:] &= ~inside[:-1] | opens[1:n]
        stop = inside.copy()
        stop[:-1] &= ~inside[1:] | opens[1:n]
        self.inside = inside
        self.starts = np.flatnonzero(start)
        self.ends = np.flatnonzero(stop) + 1
        #: words of text i are those from word_bounds[i] to word_bounds[i + 1]
        self.word_bounds = np.searchsorted(self.starts, bounds)

    @property
    def n(self) -> int:
        return len(self.bounds) - 1

    @property
    def word_counts(self) -> np.ndarray:
        return np.diff(self.word_bounds)

    def text_of_word(self) -> np.ndarray:
        return np.repeat(np.arange(self.n), self.word_counts)

    def count_bytes(self, flags: np.ndarray) -> np.ndarray:
        """Number of set flags (one per byte) in each text."""
        return np.diff(np.concatenate(([0], np.cumsum(flags)))[self.bounds])

    def word_hashes(self, seed: int = 1, lower: bool = False) -> np.ndarray:
        data = _LOWER[self.data] if lower else self.data
        up, down = _BYTE_POWERS[seed].to(len(data) + 1)
        with np.errstate(over="ignore"):
            total = np.zeros(len(data) + 1, dtype=np.uint64)
            np.cumsum(_BYTES[seed][data] * up[: len(data)], out=total[1:])
            return mix64((total[self.ends] - total[self.starts]) * down[self.starts])


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, seed: int = 1) -> np.ndarray:
    """Hash of each byte span, its length included."""
    up, down = _BYTE_POWERS[seed].to(len(data) + 1)
    with np.errstate(over="ignore"):
        total = np.zeros(len(data) + 1, dtype=np.uint64)
        np.cumsum(_BYTES[seed][data] * up[: len(data)], out=total[1:])
        return mix64((total[ends] - total[starts]) * down[starts] + mix64((ends - starts).astype(np.uint64)))


def gram_hashes(words: np.ndarray, k: int, seed: int = 1) -> np.ndarray:
    """Hash of each run of ``k`` consecutive word hashes, len(words) - k + 1 of them.

    Runs may cross texts; callers keep those that lie inside one.
    """
    if len(words) < k:
        return np.zeros(0, dtype=np.uint64)
    up, down = _WORD_POWERS[seed].to(len(words) + 1)
    with np.errstate(over="ignore"):
        total = np.zeros(len(words) + 1, dtype=np.uint64)
        np.cumsum(words * up[: len(words)], out=total[1:])
        return mix64((total[k:] - total[:-k]) * down[: len(words) - k + 1] + np.uint64(k))


def slices(column: pa.Array | pa.ChunkedArray, limit: int = SLICE_BYTES, separator: np.ndarray = _SEPARATOR) -> Iterator[Slice]:
    """Cut a string column into slices; null counts as empty.  ``separator`` flags the bytes outside words."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if not len(column):
        return
    column = pc.fill_null(column, "")
    wide = pa.types.is_large_string(column.type)
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)
    offsets = offsets[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    i = 0
    while i < len(column):
        j = int(np.searchsorted(offsets, offsets[i] + limit, "right")) - 1
        j = min(max(j, i + 1), len(column))
        yield Slice(i, data[offsets[i] : offsets[j]], offsets[i : j + 1] - offsets[i], separator)
        i = j


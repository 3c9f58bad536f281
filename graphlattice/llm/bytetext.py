"""Vectorised word and byte n-gram hashing over Arrow text columns.

All functions work on whole texts; a batch is walked in slices of about a megabyte of whole texts to
bound memory (one text longer than that is a slice of its own).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLICE = 1 << 20
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32

_powers: dict[str, np.ndarray] = {}


def _power(name: str, factor: np.uint64, n: int) -> np.ndarray:
    """factor ** 0..n-1 modulo 2**64, kept between calls."""
    have = _powers.get(name)
    if have is None or len(have) < n:
        have = np.full(max(n, SLICE * 2), factor, dtype=np.uint64)
        have[0] = 1
        have = np.cumprod(have)
        _powers[name] = have
    return have[:n]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit numbers that spreads every bit (the finalizer of the splitmix generator)."""
    x = x.astype(np.uint64, copy=True)
    x ^= x >> np.uint64(30)
    x *= np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x *= np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


_BACK1 = np.uint64(pow(0xBF58476D1CE4E5B9, -1, 1 << 64))
_BACK2 = np.uint64(pow(0x94D049BB133111EB, -1, 1 << 64))


def unmix64(x: np.ndarray) -> np.ndarray:
    """The inverse of mix64."""
    x = x.astype(np.uint64, copy=True)
    x ^= (x >> np.uint64(31)) ^ (x >> np.uint64(62))
    x *= _BACK2
    x ^= (x >> np.uint64(27)) ^ (x >> np.uint64(54))
    x *= _BACK1
    x ^= (x >> np.uint64(30)) ^ (x >> np.uint64(60))
    return x


def slices(column: pa.Array, size: int | None = None) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets of the rows within bytes) of whole texts; null counts as empty.  size: bytes of a slice, SLICE unless given."""
    size = size or SLICE
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n = len(column)
    if not n:
        return
    _, offsets, data = column.buffers()
    offsets = np.frombuffer(offsets, dtype=np.int64 if wide else np.int32)[column.offset : column.offset + n + 1].astype(np.int64)
    data = np.frombuffer(data, dtype=np.uint8) if data is not None and data.size else np.zeros(0, dtype=np.uint8)
    first = 0
    while first < n:
        end = max(first + 1, int(np.searchsorted(offsets, offsets[first] + size, side="right")) - 1)
        end = min(end, n)
        yield first, end, data[offsets[first] : offsets[end]], offsets[first : end + 1] - offsets[first]
        first = end


def words(text: np.ndarray, offsets: np.ndarray, lower: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """(hashes of the words in order, offsets of the rows within them)."""
    if not len(text):
        return np.zeros(0, dtype=np.uint64), np.zeros(len(offsets), dtype=np.int64)
    if lower:
        text = _LOWER[text]
    solid = ~_SPACE[text]
    begins = solid.copy()
    begins[1:] &= ~solid[:-1]
    ends = solid.copy()
    ends[:-1] &= ~solid[1:]
    edges = offsets[1:-1]
    edges = edges[edges < len(text)]
    begins[edges] = solid[edges]
    inner = edges[edges > 0]
    ends[inner - 1] = solid[inner - 1]
    begin, end = np.flatnonzero(begins), np.flatnonzero(ends) + 1
    total = np.zeros(len(text) + 1, dtype=np.uint64)
    np.cumsum((text.astype(np.uint64) + np.uint64(1)) * _power("base", _BASE, len(text)), out=total[1:])
    hashes = (total[end] - total[begin]) * _power("inverse", _INVERSE, len(text))[begin]
    return mix64(hashes), np.searchsorted(begin, offsets).astype(np.int64)


def row_sums(values: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """Sum of values[offsets[i]:offsets[i+1]] for each i."""
    total = np.zeros(len(values) + 1, dtype=np.float64)
    np.cumsum(values, out=total[1:])
    return total[offsets[1:]] - total[offsets[:-1]]

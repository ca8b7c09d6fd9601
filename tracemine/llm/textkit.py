"""Vectorised word and hash kernels over Arrow text columns.

The kernels work on the UTF-8 buffer of a batch, a bounded slice at a time, so a
task's memory depends on the slice size and its longest text, not on the batch.
A word is a maximal run of bytes outside space and \\t..\\r.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa

U64 = np.uint64
_SPACE = np.zeros(256, dtype=bool)
_SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
_rng = np.random.default_rng(20240607)
_BYTE = _rng.integers(0, 2**64, 256, dtype=U64)
_BYTE_FOLDED = _BYTE.copy()
_BYTE_FOLDED[65:91] = _BYTE[97:123]
_P = U64(0x9E3779B97F4A7C15)
_Q = U64(0xD1B54A32D192ED03)
SLICE_BYTES = 1 << 20


def _inverse(odd: int) -> np.uint64:
    return U64(pow(int(odd), -1, 2**64))


@lru_cache(maxsize=8)
def _powers(base: int, size: int) -> np.ndarray:
    out = np.full(size, U64(base), dtype=U64)
    out[0] = 1
    return np.multiply.accumulate(out)


def _upto(base: np.uint64, n: int) -> np.ndarray:
    return _powers(int(base), 1 << max(10, int(n).bit_length()))[:n]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: neighbouring inputs give unrelated outputs."""
    x = x ^ (x >> U64(30))
    x *= U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


def slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, end row, bytes, offsets into the bytes) of consecutive row runs.

    A run holds at most ``limit`` bytes, or one longer text. A null is an empty text.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    n = len(column)
    if n == 0:
        return
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    raw = np.frombuffer(column.buffers()[1], dtype=np.int64 if wide else np.int32)
    at = raw[column.offset : column.offset + n + 1].astype(np.int64)
    body = column.buffers()[2]
    data = np.frombuffer(body, dtype=np.uint8) if body is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = int(np.searchsorted(at, at[lo] + limit, side="right")) - 1
        hi = min(max(hi, lo + 1), n, lo + 65_536)
        yield lo, hi, data[at[lo] : at[hi]], at[lo : hi + 1] - at[lo]
        lo = hi


def words(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start byte, end byte and row of each word; texts are cut at ``at``."""
    if not len(data):
        z = np.zeros(0, np.int64)
        return z, z, z
    body = ~_SPACE[data]
    first = body.copy()
    first[1:] &= ~body[:-1]
    last = body.copy()
    last[:-1] &= ~body[1:]
    cut = at[1:-1]
    cut = cut[(cut > 0) & (cut < len(data))]
    first[cut] = body[cut]
    last[cut - 1] = body[cut - 1]
    start = np.flatnonzero(first)
    return start, np.flatnonzero(last) + 1, np.searchsorted(at, start, side="right") - 1


def word_hashes(data: np.ndarray, start: np.ndarray, end: np.ndarray, fold: bool = False) -> np.ndarray:
    """A 64-bit hash of each word's bytes; ``fold`` treats A-Z as a-z."""
    n = len(data)
    if not len(start):
        return np.zeros(0, U64)
    total = np.zeros(n + 1, U64)
    np.cumsum((_BYTE_FOLDED if fold else _BYTE)[data] * _upto(_P, n), out=total[1:])
    h = (total[end] - total[start]) * _upto(_inverse(int(_P)), n)[start]
    return mix(h + (end - start).astype(U64) * _Q)


def window_hashes(h: np.ndarray, k: int) -> np.ndarray:
    """A hash of every ``k`` consecutive word hashes, whatever text they belong to."""
    n = len(h)
    if n < k:
        return np.zeros(0, U64)
    total = np.zeros(n + 1, U64)
    np.cumsum(h * _upto(_Q, n), out=total[1:])
    return mix((total[k:] - total[:-k]) * _upto(_inverse(int(_Q)), n)[: n - k + 1] + U64(k))


def group_sums(values: np.ndarray, group: np.ndarray, n: int) -> np.ndarray:
    """Wrapping 64-bit sums of ``values`` for sorted ``group`` numbers 0..n-1."""
    total = np.zeros(len(values) + 1, U64)
    np.cumsum(values, out=total[1:])
    edge = np.searchsorted(group, np.arange(n + 1))
    return total[edge[1:]] - total[edge[:-1]]


def as_long(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x, dtype=U64).view(np.int64)


def as_unsigned(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x, dtype=np.int64).view(U64)

"""Vectorised text kernels over Arrow string buffers; numpy only, no Spark."""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: Odd multipliers of two independent polynomial hashes (fixed values).
_BASE = (0x9E3779B97F4A7C15, 0xD1342543DE82EF95)
_MIX = (U(0xBF58476D1CE4E5B9), U(0x94D049BB133111EB))
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def mix(x: np.ndarray) -> np.ndarray:
    """Spreads 64 bits over 64 bits, one to one."""
    x = x ^ (x >> U(30))
    x = x * _MIX[0]
    x ^= x >> U(27)
    x *= _MIX[1]
    x ^= x >> U(31)
    return x


def signed(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)


def unsigned(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(U)


def utf8(array) -> tuple[np.ndarray, np.ndarray]:
    """All bytes of a string column and the offsets of its rows; a null is an empty text."""
    if isinstance(array, pa.ChunkedArray):
        array = array.combine_chunks()
    array = array.cast(pa.large_string()).fill_null("")
    if not len(array):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = array.buffers()
    off = np.frombuffer(offsets, np.int64, len(array) + 1, array.offset * 8)
    data = np.frombuffer(data, np.uint8)[off[0] : off[-1]] if data is not None and data.size else np.zeros(0, np.uint8)
    return data, off - off[0]


def lower_ascii(data: np.ndarray) -> np.ndarray:
    return _LOWER[data]


def word_spans(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends (bytes) of the words of all rows, and the number of words per row."""
    if not len(data):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off) - 1, np.int64)
    keep = ~_SPACE[data]
    first, last = keep.copy(), keep.copy()
    first[1:] &= ~keep[:-1]
    last[:-1] &= ~keep[1:]
    full = off[:-1] < off[1:]
    head, tail = off[:-1][full], off[1:][full] - 1
    first[head], last[tail] = keep[head], keep[tail]
    starts, ends = np.flatnonzero(first), np.flatnonzero(last) + 1
    return starts, ends, np.diff(np.searchsorted(starts, off))


def _table(which: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    if which not in _powers or len(_powers[which][0]) < n:
        size = max(n, 1 << 20)
        both = []
        for base in (_BASE[which], pow(_BASE[which], -1, 1 << 64)):
            x = np.full(size, base, U)
            x[0] = 1
            both.append(np.cumprod(x))
        _powers[which] = tuple(both)
    return _powers[which]


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray, which: int = 0, step: int = 1 << 19) -> np.ndarray:
    """A 64-bit hash of each span of bytes (ascending starts), from prefix sums over slices of about step bytes."""
    out, i = np.empty(len(starts), U), 0
    while i < len(starts):
        base = int(starts[i])
        j = max(i + 1, int(np.searchsorted(starts, base + step)))
        to = int(ends[i:j].max())
        power, inverse = _table(which, to - base + 1)
        total = np.zeros(to - base + 1, U)
        part = data[base:to].astype(U)
        part += U(1)
        part *= power[: to - base]
        np.cumsum(part, out=total[1:])
        out[i:j] = (total[ends[i:j] - base] - total[starts[i:j] - base]) * inverse[starts[i:j] - base]
        i = j
    out += (ends - starts).astype(U) * U(_BASE[1 - which])
    return mix(out)


def rolling(h: np.ndarray, k: int, salt: int = 0) -> np.ndarray:
    """Hash of each k consecutive entries; the result has k - 1 entries fewer."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, U)
    out = np.full(n, salt + k, U)
    for j in range(k):
        out *= U(_BASE[1])
        out += h[j : j + n]
    return mix(out)

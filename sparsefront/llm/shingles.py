"""Word-shingle sets of whole texts, hashed column-wise over the bytes of an Arrow batch.

Words are maximal runs of bytes other than space and 0x09-0x0D, with A-Z lowered. A word's hash is a polynomial over
random byte values, taken from one running sum for the batch; a shingle's hash combines the hashes of its words. Both
are finalised to 64 well-mixed bits, so equal hashes stand for equal shingles (odds of a clash in a pair of texts of 20,000
words: 2e-11).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from .common import mix

_rng = np.random.default_rng(20240229)
BYTE = _rng.integers(1, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BYTE[65:91] = BYTE[97:123]
SPACE = np.zeros(256, bool)
SPACE[[32, 9, 10, 11, 12, 13]] = True
_P = 0x9E3779B97F4A7C15
_Q = np.uint64(0xD6E8FEB86659FD93)
_powers: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _power(n: int) -> list[np.ndarray]:
    if len(_powers[0]) < n:
        for k, base in enumerate((_P, pow(_P, -1, 2**64))):
            p = np.full(n, base, np.uint64)
            p[0] = 1
            _powers[k] = np.cumprod(p, dtype=np.uint64)
    return _powers


def raw(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and offsets of a string or binary column; null is empty."""
    if column.null_count:
        column = pc.fill_null(column, "" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    column = column.cast(pa.large_binary())
    _, off, data = column.buffers()
    off = np.frombuffer(off, np.int64)[column.offset : column.offset + len(column) + 1]
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


def parts(off: np.ndarray, most: int = 1 << 19) -> Iterator[tuple[int, int]]:
    """Ranges of rows of about ``most`` bytes (arrays of it take some 60 times that), one row at least."""
    lo = 0
    while lo < len(off) - 1:
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + most, "right")) - 1)
        yield lo, hi
        lo = hi


def word_hashes(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of all rows, and where each row's words begin (with the end)."""
    n = len(data)
    solid = ~SPACE[data]
    first, last = solid.copy(), solid.copy()
    first[1:] &= ~solid[:-1]
    last[:-1] &= ~solid[1:]
    full = off[1:] > off[:-1]
    a, b = off[:-1][full], off[1:][full] - 1
    first[a], last[b] = solid[a], solid[b]
    s, e = np.flatnonzero(first), np.flatnonzero(last) + 1
    up, down = _power(n + 1)
    with np.errstate(over="ignore"):
        run = np.zeros(n + 1, np.uint64)
        np.cumsum(BYTE[data] * up[:n], out=run[1:])
        return mix((run[e] - run[s]) * down[s]), np.searchsorted(s, off)


def shingle_sets(data: np.ndarray, off: np.ndarray, k: int = 5) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct shingle hashes of all rows, and offsets by row. Fewer than k words: the whole sequence is the one shingle."""
    h, w = word_hashes(data, off)
    words = np.diff(w)
    count = np.where(words >= k, words - k + 1, (words > 0).astype(words.dtype))
    row = np.repeat(np.arange(len(words)), count)
    begin = np.zeros(len(words) + 1, np.int64)
    np.cumsum(count, out=begin[1:])
    pos = w[:-1][row] + np.arange(len(row)) - begin[row]
    out, q = np.zeros(len(row), np.uint64), np.uint64(1)
    here = np.minimum(words[row], k)
    with np.errstate(over="ignore"):
        for t in range(k):
            on = here > t
            out[on] += h[pos[on] + t] * q
            q = q * _Q
        out = mix(out + here.astype(np.uint64))
    for r in range(len(words)):
        out[begin[r] : begin[r + 1]].sort()
    keep = np.ones(len(out), bool)
    keep[1:] = out[1:] != out[:-1]
    keep[begin[:-1][count > 0]] = True
    off2 = np.zeros(len(words) + 1, np.int64)
    np.cumsum(np.bincount(row[keep], minlength=len(words)), out=off2[1:])
    return out[keep], off2


def binary_column(values: np.ndarray, off: np.ndarray) -> pa.Array:
    """Rows of a flat array as little-endian binary cells."""
    size = values.dtype.itemsize
    if off[-1] * size < 2**31:
        return pa.Array.from_buffers(pa.binary(), len(off) - 1, [None, pa.py_buffer((off * size).astype(np.int32)), pa.py_buffer(np.ascontiguousarray(values))])
    return pa.array([values[a:b].tobytes() for a, b in zip(off, off[1:], strict=False)], pa.binary())

"""Vectorised word scanning over Arrow string columns.

Words of a whole column are found and hashed with array operations on its UTF-8 buffer, in slabs of
about a megabyte, so memory stays bounded however long a text is.  The hash of a word is a keyed polynomial
over its bytes modulo 2**64 with a final mix; letters A-Z hash like a-z.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

SLAB = 1 << 20
STEP = 1 << 17
_BASE = 0x9E3779B97F4A7C15 | 3
_INVERSE = pow(_BASE, -1, 1 << 64)


def _powers(base: int, n: int) -> np.ndarray:
    out = np.full(n, np.uint64(base & (2**64 - 1)))
    out[0] = 1
    return np.multiply.accumulate(out)


def _byte_keys() -> np.ndarray:
    keys = mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0xD1B54A32D192ED03))
    keys[65:91] = keys[97:123]
    return keys


def mix(h: np.ndarray) -> np.ndarray:
    """Finaliser of a 64-bit hash."""
    h = h ^ (h >> np.uint64(30))
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


_KEYS = _byte_keys()
_POW = _powers(_BASE, STEP * 2)
_INV = _powers(_INVERSE, STEP * 2)

#: bytes of words that the six ASCII spaces separate
SPACED = np.ones(256, bool)
SPACED[[9, 10, 11, 12, 13, 32]] = False
#: bytes of words made of digits, letters and all that is not ASCII
ALNUM = np.zeros(256, bool)
ALNUM[48:58] = ALNUM[65:91] = ALNUM[97:123] = ALNUM[128:] = True


def slabs(column: pa.Array, limit: int = SLAB) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, bytes, offsets of the rows in them), nulls being empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    column = column.cast(pa.large_string())
    n = len(column)
    if not n:
        return
    _, where, data = column.buffers()
    offsets = np.frombuffer(where, np.int64)[column.offset : column.offset + n + 1]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(offsets, offsets[lo] + limit, side="right")) - 1)
        hi = min(hi, n)
        yield lo, hi, raw[offsets[lo] : offsets[hi]], offsets[lo : hi + 1] - offsets[lo]
        lo = hi


def words(data: np.ndarray, offsets: np.ndarray, member: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of the words, and for each row the index of its first word (one more at the end)."""
    inside = member[data]
    edge = np.zeros(len(data) + 1, bool)
    edge[offsets] = True
    begin = inside.copy()
    begin[1:] &= ~inside[:-1] | edge[1:-1]
    finish = inside
    finish = finish.copy()
    finish[:-1] &= ~inside[1:] | edge[1:-1]
    starts, ends = np.flatnonzero(begin), np.flatnonzero(finish) + 1
    return starts, ends, np.searchsorted(starts, offsets)


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of every word."""
    out = np.empty(len(starts), np.uint64)
    lo = 0
    while lo < len(starts):
        hi = max(lo + 1, int(np.searchsorted(ends, starts[lo] + STEP, side="right")))
        a, z = starts[lo], ends[hi - 1]
        if z - a > len(_POW):
            out[lo] = _long_word(data[a:z])
        else:
            run = np.zeros(z - a + 1, np.uint64)
            np.cumsum(_KEYS[data[a:z]] * _POW[: z - a], out=run[1:])
            s = starts[lo:hi] - a
            out[lo:hi] = (run[ends[lo:hi] - a] - run[s]) * _INV[s]
        lo = hi
    return mix(out + (ends - starts).astype(np.uint64))


def _long_word(data: np.ndarray) -> np.uint64:
    """The same polynomial, piece by piece."""
    total, scale = 0, 1
    for at in range(0, len(data), STEP):
        piece = data[at : at + STEP]
        total += int((_KEYS[piece] * _POW[: len(piece)]).sum(dtype=np.uint64)) * scale
        scale = scale * pow(_BASE, len(piece), 1 << 64) % (1 << 64)
    return np.uint64(total % (1 << 64))


def grams(hashes: np.ndarray, size: int) -> np.ndarray:
    """Hash of each run of ``size`` consecutive words, whatever rows they come from."""
    n = len(hashes) - size + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out = np.zeros(n, np.uint64)
    for k in range(size):
        out = out * np.uint64(0xF1357AEA2E62A9C5) + hashes[k : k + n]
    return mix(out)


def gram_rows(first: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Indices of the grams that lie within one row, and for each row where its own begin among them."""
    count = np.maximum(np.diff(first) - size + 1, 0)
    begin = np.concatenate(([0], np.cumsum(count)))
    at = np.arange(begin[-1]) + np.repeat(first[:-1] - begin[:-1], count)
    return at, begin

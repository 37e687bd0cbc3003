"""Vectorised word, line and span arithmetic over Arrow string columns.

Texts are handled as UTF-8 bytes: the separators space and \\x09-\\x0D and the
letters A-Z are single bytes, so words and ASCII lower-casing need no decoding.
Span hashes come from one running sum per slice, h = sum(code[b_i] * P^i), which
makes the hash of any span two lookups and one multiplication modulo 2^64.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

U = np.uint64
SLICE_BYTES = 1 << 20
_P = 0xD1B54A32D192ED03
_PINV = pow(_P, -1, 1 << 64)

BLANK = np.zeros(256, bool)
BLANK[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256)
_LOWER[65:91] += 32
RAW_CODES = np.random.Generator(np.random.PCG64(20240611)).integers(1, 1 << 63, 256, dtype=np.uint64) * U(2) + U(1)
LOWER_CODES = RAW_CODES[_LOWER]
#: bytes that start a code point
LEAD = (np.arange(256) & 0xC0) != 0x80

_powers = np.ones(1, U)
_inverse = np.ones(1, U)


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers, _inverse
    if len(_powers) < n:
        size = 1 << (n - 1).bit_length()
        with np.errstate(over="ignore"):
            _powers = np.cumprod(np.r_[U(1), np.full(size - 1, _P, U)], dtype=U)
            _inverse = np.cumprod(np.r_[U(1), np.full(size - 1, _PINV, U)], dtype=U)
    return _powers, _inverse


def mix(h: np.ndarray) -> np.ndarray:
    """Bijective finaliser of 64-bit values."""
    h = h ^ (h >> U(33))
    h *= U(0xFF51AFD7ED558CCD)
    h ^= h >> U(33)
    h *= U(0xC4CEB9FE1A85EC53)
    h ^= h >> U(33)
    return h


def text_slices(col: pa.Array, limit: int = SLICE_BYTES):
    """Yield (lo, hi, bytes, offsets) over rows lo..hi with at most ``limit`` bytes, or one row."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if col.null_count:
        col = col.fill_null("")
    n = len(col)
    if not n:
        return
    kind = np.int64 if pa.types.is_large_string(col.type) else np.int32
    _, offsets, values = col.buffers()
    off = np.frombuffer(offsets, kind)[col.offset : col.offset + n + 1].astype(np.int64)
    data = np.frombuffer(values, np.uint8) if values is not None else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = max(lo + 1, int(np.searchsorted(off, off[lo] + limit, "right")) - 1)
        hi = min(hi, n)
        yield lo, hi, data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]
        lo = hi


def words(data: np.ndarray, off: np.ndarray, blank: np.ndarray = BLANK):
    """Word starts, ends (exclusive) and the index of each row's first word (n + 1 values).

    ``blank`` tells for every byte value whether it separates words.
    """
    n = len(data)
    if not n:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(len(off), np.int64)
    ink = ~blank[data]
    start = ink.copy()
    start[1:] &= ~ink[:-1]
    cut = off[:-1][off[:-1] < n]
    start[cut] = ink[cut]
    stop = ink.copy()
    stop[:-1] &= ~ink[1:]
    cut = off[1:][off[1:] > 0] - 1
    stop[cut] = ink[cut]
    s = np.flatnonzero(start)
    return s, np.flatnonzero(stop) + 1, np.searchsorted(s, off)


def lines(data: np.ndarray, off: np.ndarray):
    """Starts, ends and first line index per row of the \\n-split lines; every row has one at least."""
    breaks = np.flatnonzero(data == 10)
    n = len(off) - 1
    per = np.searchsorted(breaks, off)
    first = np.r_[0, np.cumsum(np.diff(per) + 1)]
    s = np.empty(int(first[-1]), np.int64)
    e = np.empty_like(s)
    is_first = np.zeros(len(s), bool)
    is_first[first[:-1]] = True
    is_last = np.zeros(len(s), bool)
    is_last[first[1:] - 1] = True
    s[is_first] = off[:-1]
    s[~is_first] = breaks + 1
    e[is_last] = off[1:]
    e[~is_last] = breaks
    assert len(first) == n + 1
    return s, e, first


def span_hashes(data: np.ndarray, s: np.ndarray, e: np.ndarray, codes: np.ndarray = RAW_CODES) -> np.ndarray:
    return fold_hashes(codes[data], s, e)


def fold_hashes(values: np.ndarray, s: np.ndarray, e: np.ndarray) -> np.ndarray:
    """64-bit hashes of values[s:e] for every span; equal sequences get equal hashes."""
    n = len(values)
    up, down = powers(n + 1)
    run = np.zeros(n + 1, U)
    np.cumsum(values * up[:n], out=run[1:])
    h = (run[e] - run[s]) * down[s]
    return mix(h + (e - s).astype(U) * U(0x9E3779B97F4A7C15))


def rows_of(first: np.ndarray) -> np.ndarray:
    """The row of each element, from the index of each row's first one."""
    return np.repeat(np.arange(len(first) - 1), np.diff(first))


def shingles(h: np.ndarray, first: np.ndarray, width: int):
    """Hashes of ``width`` following words within a row; a shorter row gives its whole sequence.

    Returns (hashes, row of each); rows without words give none.
    """
    n = np.diff(first)
    row = rows_of(first)
    full = np.flatnonzero(np.arange(len(h)) + width <= first[1:][row]) if len(h) else np.zeros(0, np.int64)
    short = np.flatnonzero((n > 0) & (n < width))
    s = np.r_[full, first[:-1][short]].astype(np.int64)
    e = np.r_[full + width, first[1:][short]].astype(np.int64)
    return fold_hashes(h, s, e), np.r_[row[full], short].astype(np.int64)


def distinct_sets(h: np.ndarray, row: np.ndarray, n: int):
    """Distinct hashes of each row, ordered by (row, hash), and each row's first index."""
    if n < 1 << 16:
        order = np.argsort(h)
        order = order[np.argsort(row[order].astype(np.uint16), kind="stable")]  # a radix sort
    else:
        order = np.lexsort((h, row))
    h, row = h[order], row[order]
    keep = np.ones(len(h), bool)
    keep[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    h, row = h[keep], row[keep]
    return h, np.searchsorted(row, np.arange(n + 1))

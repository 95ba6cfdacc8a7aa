"""Vectorised kernels over the string buffers of Arrow batches.

A string column is one byte buffer plus offsets; these helpers work on the whole buffer of a
slice of rows at once, so no Python object is made per row, word or character.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

#: Bytes of text handled at a time: small enough for the caches, large enough to hide call overhead.
SLAB = 1 << 19

_M64 = np.uint64(0x9E3779B97F4A7C15)
_MIX = np.uint64(0xBF58476D1CE4E5B9)


def as_array(column) -> pa.Array:
    return column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column


def views(column) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary array; a null row is an empty span."""
    a = as_array(column)
    wide = pa.types.is_large_string(a.type) or pa.types.is_large_binary(a.type)
    if not (wide or pa.types.is_string(a.type) or pa.types.is_binary(a.type)):
        a, wide = a.cast(pa.string()), False
    if a.null_count:
        a = a.fill_null("" if pa.types.is_string(a.type) or pa.types.is_large_string(a.type) else b"")
    if len(a) == 0:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = a.buffers()
    o = np.frombuffer(offs, np.int64 if wide else np.int32)[a.offset : a.offset + len(a) + 1].astype(np.int64)
    return (np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)), o


def slabs(offsets: np.ndarray, limit: int = SLAB) -> Iterator[tuple[int, int]]:
    """Row ranges [i, j) of about ``limit`` bytes; a longer single row is a range of its own."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + limit, side="right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


def segment_sum(values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Sum of values[start:end] per segment along axis 0, in float64; empty segments give 0."""
    out = np.zeros((len(starts), *values.shape[1:]), np.float64)
    full = np.flatnonzero(ends > starts)
    if len(full):
        total = np.add.reduceat(values, starts[full], axis=0, dtype=np.float64) if _tiles(starts, ends, full, len(values)) else None
        if total is None:
            c = np.concatenate([np.zeros((1, *values.shape[1:])), np.cumsum(values, axis=0, dtype=np.float64)])
            total = c[ends[full]] - c[starts[full]]
        out[full] = total
    return out


def _tiles(starts, ends, full, n) -> bool:
    """Do the non-empty segments lie back to back and end with the array?"""
    return bool(ends[full[-1]] == n and np.array_equal(starts[full][1:], ends[full][:-1]))


def mix64(h: np.ndarray) -> np.ndarray:
    """A finaliser that spreads the entropy of ``h`` over all its bits."""
    h = (h ^ (h >> np.uint64(31))) * _MIX
    return h ^ (h >> np.uint64(29))


_POW = np.concatenate([np.ones(1, np.uint64), np.multiply.accumulate(np.full((1 << 16) - 1, _M64))])


def span_hash(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """64-bit hash of each byte span; spans ascend and don't overlap."""
    n = len(starts)
    out = np.zeros(n, np.uint64)
    full = np.flatnonzero(ends > starts)
    if not len(full):
        return mix64(out)
    s, e = starts[full], ends[full]
    lens = e - s
    first = np.concatenate([[0], np.cumsum(lens)[:-1]])
    within = np.arange(int(lens.sum()), dtype=np.int64) - np.repeat(first, lens)
    at = within + np.repeat(s, lens)
    if len(within) and int(lens.max()) > len(_POW):
        factor = _POW[within & 0xFFFF] * (np.uint64(2) * (within >> 16).astype(np.uint64) + np.uint64(1))
    else:
        factor = _POW[within]
    out[full] = np.add.reduceat((data[at].astype(np.uint64) + np.uint64(1)) * factor, first) + lens.astype(np.uint64) * _M64
    return mix64(out)


def _unspaced(buf: np.ndarray) -> np.ndarray:
    """Bytes that begin a character of a script written without blanks: Thai and Lao, Chinese, Japanese, Korean, and all beyond."""
    return (buf >= 0xE3) & (buf != 0xEF) | (buf == 0xE0) & np.isin(np.append(buf[1:], 0), np.arange(0xB8, 0xBC, dtype=np.uint8))


def word_spans(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words: runs of non-blank bytes (blank: space, tab, LF, VT, FF, CR), and each single character of a script without blanks."""
    blank = (buf == 32) | ((buf >= 9) & (buf <= 13))
    if not len(buf) or buf.max() < 0xE0 or not (alone := _unspaced(buf)).any():
        edge = np.diff(np.concatenate([[True], blank, [True]]).view(np.int8))
        return np.flatnonzero(edge == -1), np.flatnonzero(edge == 1)
    inner = (buf & 0xC0) == 0x80  # bytes within a character
    head = np.maximum.accumulate(np.where(inner, 0, np.arange(len(buf))))
    after = np.concatenate([[False], alone[head][:-1]]) & ~inner  # the character before stands alone
    gap = np.concatenate([[True], blank[:-1]])
    begins = ~blank & (gap | alone | after)
    return np.flatnonzero(begins), np.flatnonzero(np.append(~gap & (blank | begins), not blank[-1]))


def row_words(data: np.ndarray, offsets: np.ndarray, i: int, j: int):
    """Words of rows [i, j): (slab bytes, starts, ends, first word of each row and the end).

    Rows are set apart by a blank, so no word spans two rows.
    """
    lo = offsets[i : j + 1] - offsets[i]
    raw = data[offsets[i] : offsets[j]]
    buf = np.full(len(raw) + (j - i), 32, np.uint8)
    buf[np.arange(len(raw)) + np.repeat(np.arange(j - i), np.diff(lo))] = raw
    starts, ends = word_spans(buf)
    bounds = np.searchsorted(starts, lo + np.arange(j - i + 1))
    return buf, starts, ends, bounds

"""Vectorised text primitives over Arrow buffers: word bounds, word hashes, n-gram hashes.

All hashes are 64 bit, computed by whole-array numpy operations, equal on every
machine and in every batch split.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa

U = np.uint64
_BASE = 0x9E3779B97F4A7C15 | 1


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift-multiply rounds)."""
    x = x ^ (x >> U(30))
    x = x * U(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U(27))
    x = x * U(0x94D049BB133111EB)
    return x ^ (x >> U(31))


def byte_values() -> np.ndarray:
    """One pseudo-random 64-bit value for each byte."""
    return mix((np.arange(256, dtype=U) + U(1)) * U(0xD1342543DE82EF95))


def powers(n: int) -> np.ndarray:
    out = np.full(max(n, 1), _BASE, U)
    out[0] = 1
    return np.multiply.accumulate(out)


def space_table() -> np.ndarray:
    """True for bytes of words split at ASCII white space."""
    t = np.ones(256, bool)
    t[[0x20, 9, 10, 11, 12, 13]] = False
    return t


def text_pieces(column: pa.Array, max_bytes: int = 1 << 20) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """Yield (first row, end row, bytes, offsets) of consecutive rows, about max_bytes each.

    Null texts count as empty. A text longer than max_bytes comes alone and whole.
    """
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    n = len(column)
    if not n:
        return
    bufs = column.buffers()
    kind = np.int64 if wide else np.int32
    off = np.frombuffer(bufs[1], kind, n + 1 + column.offset)[column.offset :].astype(np.int64)
    data = np.frombuffer(bufs[2], np.uint8) if bufs[2] is not None and bufs[2].size else np.zeros(0, np.uint8)
    lo = 0
    while lo < n:
        hi = int(np.searchsorted(off, off[lo] + max_bytes, "right")) - 1
        hi = min(max(hi, lo + 1), n)
        yield lo, hi, data[off[lo] : off[hi]], off[lo : hi + 1] - off[lo]
        lo = hi


def lowered(data: np.ndarray) -> np.ndarray:
    up = (data >= 65) & (data <= 90)
    return data + (up.astype(np.uint8) << 5)


def word_bounds(data: np.ndarray, off: np.ndarray, is_word: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of words, and for each text the index of its first word (n+1 values)."""
    inside = is_word[data]
    before = np.zeros_like(inside)
    before[1:] = inside[:-1]
    first = off[:-1][off[:-1] < len(data)]
    before[first] = False
    after = np.zeros_like(inside)
    after[:-1] = inside[1:]
    last = off[1:][off[1:] > 0] - 1
    after[last] = False
    starts = np.flatnonzero(inside & ~before)
    ends = np.flatnonzero(inside & ~after) + 1
    return starts, ends, np.searchsorted(starts, off)


def span_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A hash of the bytes of each span; spans are in order and do not overlap."""
    if not len(starts):
        return np.zeros(0, U)
    lens = ends - starts
    at = np.zeros(len(lens) + 1, np.int64)
    np.cumsum(lens, out=at[1:])
    total = int(at[-1])
    if total == len(data):
        body, within = data, np.arange(total) - np.repeat(at[:-1], lens)
    else:
        within = np.arange(total) - np.repeat(at[:-1], lens)
        body = data[within + np.repeat(starts, lens)]
    values = byte_values()[body] * powers(int(lens.max()))[within]
    return mix(np.add.reduceat(values, at[:-1]) ^ (lens.astype(U) * U(0xA0761D6478BD642F)))


#: Odd multipliers for the positions of an n-gram.
GRAM = np.array([0x8CB92BA72F3D8DD7, 0xD6E8FEB86659FD93, 0xA3B195354A39B70D, 0xC2B2AE3D27D4EB4F, 0x9FB21C651E98DF25], U)


def gram_hashes(h: np.ndarray, n: int) -> np.ndarray:
    """Hashes of the n-grams h[i..i+n) for every i; those that cross texts are the caller's to drop."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, U)
    s = h[:m] * GRAM[0]
    for j in range(1, n):
        s = s + h[j : j + m] * GRAM[j]
    return mix(s ^ U(n))

"""Conventional codecs of gap blocks, each with real payloads and decoding.

A block holds up to 128 keys, one of `pef` as many as its partition; base_key is the
key before the block (-1 before the first), so every gap is at least 1. All blocks of
a batch are coded together over whole arrays and read in lanes, one lane a block.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..operators.listops import Store
from ..operators.plafit import NARROW, optimal, predict
from ..operators.runs import map_groups, whole_shards
from ..operators.stats import before
from ..schemas import BASELINE, PRIOR
from .bitio import Fields, Lanes, bit_length, field, joined, pack, ranges, rowwise, sizes

BLOCK = 128
SKIP_BITS = 128  # base_key and max_key of a block


class Blocks:
    """Gaps of blocks one after the other."""

    def __init__(self, gaps: np.ndarray, n: np.ndarray):
        self.g, self.n = np.asarray(gaps, np.int64), np.asarray(n, np.int64)
        self.count = len(self.n)
        self.off = np.append(0, np.cumsum(self.n))
        self.block, self.i = ranges(self.n)
        self.len = bit_length(self.g)
        self.all = np.arange(self.count)

    def table(self, v: np.ndarray, pad: int = 0, fill: int = 0) -> np.ndarray:
        """Values as one row a block."""
        out = np.full((self.count, int(self.n.max(initial=0)) + pad), fill, v.dtype)
        out[self.block, self.i] = v
        return out

    def of(self, v: np.ndarray, how) -> np.ndarray:
        return how.reduceat(v, self.off[:-1]) if self.count else np.zeros(0, v.dtype)


def each_gap(read: Callable[[Lanes, np.ndarray], np.ndarray]):
    """Reader of blocks whose gaps stand one after the other: the i-th gaps of all blocks at once."""

    def run(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
        out = np.zeros((lanes.count, int(n.max(initial=0))), np.int64)
        for i in range(out.shape[1]):
            k = np.flatnonzero(n > i)
            out[k, i] = read(lanes, k)
        return out[ranges(n)]

    return run


# --- codes of one gap ---


def vbyte(b: Blocks, only: np.ndarray | None = None) -> Fields:
    g, block = (b.g, b.block) if only is None else (b.g[only], b.block[only])
    k = np.maximum(-(-bit_length(g) // 7), 1)
    at, j = ranges(k)
    return field(block[at], (g[at] >> (7 * j)) & 127 | ((j < k[at] - 1) << 7), 8)


def vbyte_read(lanes: Lanes, k: np.ndarray) -> np.ndarray:
    out, todo, shift = np.zeros(len(k), np.int64), np.arange(len(k)), 0
    while len(todo):
        x = lanes.take(k[todo], 8)
        out[todo] |= (x & 127) << shift
        todo, shift = todo[x > 127], shift + 7
    return out


def gamma(b: Blocks) -> Fields:
    return rowwise(b.block, (0, b.len - 1), (b.g, b.len))


def gamma_read(lanes: Lanes, k: np.ndarray) -> np.ndarray:
    n = lanes.unary(k)
    return (np.int64(1) << n) | lanes.take(k, n)


def delta_fields(block: np.ndarray, v: np.ndarray) -> Fields:
    n = bit_length(v)
    m = bit_length(n)
    return rowwise(block, (0, m - 1), (n, m), (v & ((np.int64(1) << (n - 1)) - 1), n - 1))


def delta(b: Blocks) -> Fields:
    return delta_fields(b.block, b.g)


def delta_read(lanes: Lanes, k: np.ndarray) -> np.ndarray:
    n = gamma_read(lanes, k) - 1
    return (np.int64(1) << n) | lanes.take(k, n)


# --- codes of a block of gaps ---


def rice(b: Blocks) -> Fields:
    """Bits of the remainder: log2 of the mean gap less one, floored."""
    mean = (b.of(b.g, np.add) - b.n) // b.n
    k = np.maximum(bit_length(mean) - 1, 0)
    own = k[b.block]
    x = b.g - 1
    return joined(field(b.all, k, 6), rowwise(b.block, (1, (x >> own) + 1), (x & ((np.int64(1) << own) - 1), own)))


def rice_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    w = lanes.take(np.arange(lanes.count), 6)
    return each_gap(lambda r, k: (r.unary(k) << w[k] | r.take(k, w[k])) + 1)(lanes, n, ends)


def packed(b: Blocks) -> Fields:
    w = b.of(b.len, np.maximum)
    return joined(field(b.all, w, 6), field(b.block, b.g, w[b.block]))


def packed_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    return lanes.run(n, lanes.take(np.arange(lanes.count), 6))


def _low(b: Blocks, w: np.ndarray) -> tuple[Fields, np.ndarray]:
    """Header and low bits of blocks at widths w, and which gaps are exceptions."""
    own = w[b.block]
    over = b.len > own
    m = np.bincount(b.block[over], minlength=b.count)
    low = b.g & np.where(own < 63, (np.int64(1) << np.minimum(own, 62)) - 1, -1)
    return joined(rowwise(b.all, (w, 6), (m, 8)), field(b.block, low, own)), over


def _low_read(lanes: Lanes, n: np.ndarray):
    k = np.arange(lanes.count)
    w, m = lanes.take(k, 6), lanes.take(k, 8)
    return w, m, lanes.run(n, w)


def _raise(low: np.ndarray, n: np.ndarray, w: np.ndarray, lane: np.ndarray, at: np.ndarray, high: np.ndarray) -> np.ndarray:
    low[(np.cumsum(n) - n)[lane] + at] |= high << w[lane]
    return low


def pfor(b: Blocks) -> Fields:
    """Width of 90 % of the values, the rest patched."""
    order = np.lexsort((b.len, b.block))
    w = b.len[order][b.off[:-1] + np.ceil(0.9 * b.n).astype(np.int64) - 1]
    low, over = _low(b, w)
    e = b.block[over]
    high = b.g[over] >> w[e]
    top = np.zeros(b.count, np.int64)
    np.maximum.at(top, e, bit_length(high))
    return joined(low, field(b.all, top, 6), rowwise(e, (b.i[over], 7), (high, top[e])))


def pfor_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    w, m, low = _low_read(lanes, n)
    top = lanes.take(np.arange(lanes.count), 6)
    at, high = lanes.strided(m, 7 + top, 0, 7), lanes.strided(m, 7 + top, 7, top)
    return _raise(low, n, w, np.repeat(np.arange(lanes.count), m), at, high)


def fastpfor(b: Blocks) -> Fields:
    """Cheapest width; exceptions by width, each group filled up to whole words."""
    top = int(b.len.max(initial=0))
    hist = np.zeros((b.count, top + 1), np.int64)
    np.add.at(hist, (b.block, b.len), 1)
    cost = np.full((b.count, top + 1), np.int64(1) << 60)
    longest = b.of(b.len, np.maximum)
    for w in range(top + 1):
        c = 14 + b.n * w
        for size in range(w + 1, top + 1):
            m = hist[:, size]
            c = c + np.where(m > 0, 14 + -(-m * (7 + size - w) // 32) * 32, 0)
        cost[:, w] = np.where(w <= longest, c, cost[:, w])
    w = cost.argmin(axis=1)
    low, over = _low(b, w)
    e, i = b.block[over], b.i[over]
    high = b.g[over] >> w[e]
    size = bit_length(high)
    group, which, m = np.unique(e * 128 + size, return_inverse=True, return_counts=True)
    ge, gs = group // 128, group % 128
    parts = [  # block, group's width, order in the group, place, value, width
        (ge, gs, 0, 0, gs, 6), (ge, gs, 1, 0, m, 8), (e, size, 2, i, i, 7), (e, size, 3, i, high, size), (ge, gs, 4, 0, 0, -(m * (7 + gs)) % 32),
    ]
    cols = [np.concatenate([np.broadcast_to(np.asarray(p[c], np.int64), np.shape(p[0])) for p in parts]) for c in range(6)]
    order = np.lexsort((cols[3], cols[2], cols[1], cols[0]))
    return joined(low, (cols[4][order], cols[5][order], cols[0][order]))


def fastpfor_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    w, left, low = _low_read(lanes, n)
    left = left.copy()
    while (left > 0).any():
        k = np.flatnonzero(left > 0)
        size, m = lanes.take(k, 6), lanes.take(k, 8)
        lane, j = ranges(m)
        at = lanes.read(lanes.at[k][lane] + 7 * j, 7)
        high = lanes.read(lanes.at[k][lane] + (7 * m)[lane] + size[lane] * j, size[lane])
        low = _raise(low, n, w, k[lane], at, high)
        lanes.at[k] += -(-m * (7 + size) // 32) * 32
        left[k] -= m
    return low


#: How each of the sixteen selectors of Simple16 cuts 28 bits.
S16 = [
    [1] * 28, [2] * 7 + [1] * 14, [1] * 7 + [2] * 7 + [1] * 7, [1] * 14 + [2] * 7, [2] * 14, [4] + [3] * 8, [3] + [4] * 4 + [3] * 3, [4] * 7,
    [5] * 4 + [4] * 2, [4] * 2 + [5] * 4, [6] * 3 + [5] * 2, [5] * 2 + [6] * 3, [7] * 4, [10] + [9] * 2, [14] * 2, [28],
]
_S16_BIG = (1 << 28) - 1
_CUT = np.array([c + [127] * (28 - len(c)) for c in S16])
_MANY = np.array([len(c) for c in S16])
_SHIFT = np.array([[28 - sum(c[: j + 1]) for j in range(len(c))] + [28] * (28 - len(c)) for c in S16])
_MASK = np.array([[(1 << x) - 1 for x in c] + [0] * (28 - len(c)) for c in S16])

#: Narrowest cut for a value of so many bits; one of 28 or more takes a word at least.
_S16_CUT = np.array([0, *[min(x for c in S16 for x in c if x >= k) for k in range(1, 29)]])


def _s16_raw(lane: np.ndarray, v: np.ndarray, lanes: int) -> tuple[np.ndarray, np.ndarray]:
    """Values as a row a lane, wide ones (28 ones or more) as a marker and three words; and their numbers."""
    wide = v >= _S16_BIG
    at, j = ranges(np.where(wide, 4, 1))
    x = v[at]
    raw = np.where(wide[at], np.choose(j, [np.full(len(x), _S16_BIG), x & (_S16_BIG >> 1), (x >> 27) & (_S16_BIG >> 1), x >> 54]), x)
    n = np.bincount(lane[at], minlength=lanes)
    table = np.zeros((lanes, int(n.max(initial=0)) + 28), np.int64)
    table[ranges(n)] = raw
    return table, n


def _s16_words(lane: np.ndarray, v: np.ndarray, lanes: int, sizes_only: bool = False):
    """Words of 32 bits of each lane's values, taken greedily: fields, or the number of words alone."""
    table, n = _s16_raw(lane, v, lanes)
    size = bit_length(table).astype(np.int8)
    at, words, out = np.zeros(lanes, np.int64), np.zeros(lanes, np.int64), []
    while True:
        k = np.flatnonzero(at < n)
        if not len(k):
            break
        cols = at[k][:, None] + np.arange(28)
        own = size[k[:, None], cols]
        s = np.stack([(own <= c).all(axis=1) for c in _CUT.astype(np.int8)]).argmax(axis=0)
        if not sizes_only:
            word = (np.where(_MASK[s] > 0, table[k[:, None], cols], 0) << np.minimum(_SHIFT[s], 27)).sum(axis=1)
            out.append((s << 28 | word, k))
        words[k] += 1
        at[k] += _MANY[s]
    if sizes_only:
        return words
    value = np.concatenate([x for x, _ in out]) if out else np.zeros(0, np.int64)
    return joined(field(np.concatenate([k for _, k in out]) if out else np.zeros(0, np.int64), value, 32))


def _s16_values(lanes: Lanes, n: np.ndarray) -> np.ndarray:
    """The next n values of every lane, lane after lane."""
    out = np.zeros((lanes.count, int(n.max(initial=0)) + 28), np.int64)
    have, skip = np.zeros(lanes.count, np.int64), np.zeros(lanes.count, np.int64)
    while True:
        k = np.flatnonzero(have < n)
        if not len(k):
            return out[ranges(n)]
        word = lanes.take(k, 32)
        s = word >> 28
        v = ((word & _S16_BIG)[:, None] >> np.minimum(_SHIFT[s], 28)) & _MASK[s]
        plain = (skip[k] == 0) & ~((v == _S16_BIG).any(axis=1))
        p = k[plain]
        out[p[:, None], have[p][:, None] + np.arange(28)] = v[plain]
        have[p] += _MANY[s[plain]]
        # A marker takes all of its word; the three words of a wide value follow in further slots.
        for r in np.flatnonzero(~plain).tolist():
            a = k[r]
            for x in v[r, : _MANY[s[r]]].tolist():
                if have[a] >= n[a]:
                    break
                if skip[a]:
                    out[a, have[a]] |= x << (27 * (3 - skip[a]))
                    skip[a] -= 1
                    have[a] += skip[a] == 0
                elif x == _S16_BIG:
                    skip[a], out[a, have[a]] = 3, 0
                else:
                    out[a, have[a]] = x
                    have[a] += 1


def simple16(b: Blocks) -> Fields:
    return _s16_words(b.block, b.g, b.count)


def simple16_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    return _s16_values(lanes, n)


def _exceptions(block: np.ndarray, i: np.ndarray, high: np.ndarray, lanes: int) -> tuple[np.ndarray, np.ndarray]:
    """Steps between exceptions, then their high bits, lane after lane."""
    first = np.append(True, block[1:] != block[:-1]) if len(block) else np.zeros(0, bool)
    step = i - np.where(first, -1, np.append(0, i[:-1]) if len(i) else i)
    lane = np.append(block, block)
    order = np.argsort(lane, kind="stable")
    return lane[order], np.append(step, high)[order]


def _optimal_widths(b: Blocks) -> np.ndarray:
    """Width of fewest bits of each block, the least of several.

    The cuts of a word sum to 28 bits at most and every exception has a step of one bit or
    more, so a width costs no less than its cuts say. Only widths that may still be best are coded, all of them together, a lane each.
    """
    longest = b.of(b.len, np.maximum)
    top = int(longest.max(initial=0))
    if not top:
        return longest
    width = np.arange(top + 1)
    hist = np.bincount(b.block * (top + 1) + b.len, minlength=b.count * (top + 1)).reshape(b.count, top + 1)
    over = b.n[:, None] - np.cumsum(hist, axis=1)  # gaps of more than w bits
    high = hist @ _S16_CUT[np.clip(width[:, None] - width, 0, 28)]  # and the cuts that hold their bits above w
    cost = -(-(over + high) // 28) * 32 + b.n[:, None] * width  # no more than the true bits
    cost[width > longest[:, None]] = np.int64(1) << 40
    known = over == 0
    while True:
        # The least bound of each block is coded; where it is a true cost, no other width is cheaper.
        at = cost.argmin(axis=1)
        todo = np.zeros_like(known)
        todo[b.all, at] = True
        todo &= ~known
        if not todo.any():
            return at
        block, w = np.nonzero(todo)
        own = np.full(b.count, -1)
        own[block] = np.arange(len(block))
        lane = own[b.block]
        x = np.flatnonzero((lane >= 0) & (b.len > w[lane]))
        words = _s16_words(*_exceptions(lane[x], b.i[x], b.g[x] >> w[lane[x]], len(block)), len(block), True)
        cost[block, w] = words * 32 + b.n[block] * w
        known[block, w] = True


def optpfor(b: Blocks) -> Fields:
    """Cheapest width, exceptions by Simple16."""
    w = _optimal_widths(b)
    low, over = _low(b, w)
    e = b.block[over]
    return joined(low, _s16_words(*_exceptions(e, b.i[over], b.g[over] >> w[e], b.count), b.count))


def optpfor_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    w, m, low = _low_read(lanes, n)
    v = _s16_values(lanes, 2 * m)
    lane, j = ranges(2 * m)
    is_step = j < m[lane]
    step, high, own = v[is_step], v[~is_step], np.repeat(np.arange(lanes.count), m)
    total = np.cumsum(step)
    base = np.append(0, total)[np.cumsum(m) - m]
    return _raise(low, n, w, own, total - base[own] - 1, high)


#: Widths of a word's integers in QMX, and one more for long keys.
QMX_WIDTHS = np.array([0, 1, 2, 3, 4, 5, 6, 7, 8, 9, 10, 12, 16, 21, 32, 64])
_QMX_MANY = np.array([256, *(128 // QMX_WIDTHS[1:])])


def qmx(b: Blocks) -> Fields:
    """Words of 128 bits with integers of one width; a byte says width and how many such words follow."""
    v = b.g - 1
    size = b.table(bit_length(v), 256)
    at, words = np.zeros(b.count, np.int64), []
    while True:
        k = np.flatnonzero(at < b.n)
        if not len(k):
            break
        most = np.maximum.accumulate(size[k[:, None], np.minimum(at[k][:, None] + np.arange(256), size.shape[1] - 1)], axis=1)
        fits = np.stack([most[:, m - 1] <= w for w, m in zip(QMX_WIDTHS, _QMX_MANY)])
        s = fits.argmax(axis=0)
        words.append((k, at[k], s, np.minimum(_QMX_MANY[s], b.n[k] - at[k])))
        at[k] += words[-1][3]
    k, first, s, m = (np.concatenate(x) for x in zip(*words))
    order = np.lexsort((first, k))
    k, first, s, m = k[order], first[order], s[order], m[order]
    # Runs of up to 16 words of one width share a header.
    new = np.append(True, (k[1:] != k[:-1]) | (s[1:] != s[:-1]))
    start = np.flatnonzero(new)
    place = np.arange(len(k)) - np.repeat(start, np.diff(np.append(start, len(k))))
    head = place % 16 == 0
    length = np.diff(np.append(np.flatnonzero(head), len(k)))
    run = np.zeros(len(k), np.int64)
    run[head] = length - 1
    word = np.repeat(np.arange(len(k)), m)
    own = b.off[k[word]] + first[word] + ranges(m)[1]
    parts = [(np.arange(len(k)), 0, 0, s, np.where(head, 4, 0)), (np.arange(len(k)), 1, 0, run, np.where(head, 4, 0)), (word, 2, ranges(m)[1], v[own], QMX_WIDTHS[s[word]]), (np.arange(len(k)), 3, 0, 0, np.where(s > 0, 128 - m * QMX_WIDTHS[s], 0))]
    cols = [np.concatenate([np.broadcast_to(np.asarray(p[c], np.int64), p[0].shape) for p in parts]) for c in range(5)]
    order = np.lexsort((cols[2], cols[1], cols[0]))
    return cols[3][order], cols[4][order], k[cols[0][order]]


def qmx_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    out = np.zeros((lanes.count, int(n.max(initial=0)) + 256), np.int64)
    have = np.zeros(lanes.count, np.int64)
    while True:
        k = np.flatnonzero(have < n)
        if not len(k):
            return out[ranges(n)]
        s, left = lanes.take(k, 4), lanes.take(k, 4) + 1
        while len(k):
            m = np.minimum(_QMX_MANY[s], n[k] - have[k])
            lane, j = ranges(m)
            out[k[lane], have[k][lane] + j] = lanes.read(lanes.at[k][lane] + j * QMX_WIDTHS[s[lane]], QMX_WIDTHS[s[lane]]) + 1
            have[k] += m
            lanes.at[k] += np.where(s > 0, 128, 0)
            left = left - 1
            k, s, left = k[left > 0], s[left > 0], left[left > 0]


def bitmap(b: Blocks) -> Fields:
    return field(b.block, 1, b.g)


def bitmap_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    return lanes.ones(n, ends) + 1


def optvbyte(b: Blocks) -> Fields:
    """Least total of parts of 16, 32, 64 or 128 gaps, each by bytes or as a bit vector."""
    units = -(-int(b.n.max(initial=1)) // 16)
    byte = 8 * np.maximum(-(-b.len // 7), 1)
    sums = []
    for x in (byte, b.g):
        t = np.zeros((b.count, units), np.int64)
        np.add.at(t, (b.block, b.i // 16), x)
        sums.append(np.concatenate([np.zeros((b.count, 1), np.int64), np.cumsum(t, axis=1)], axis=1))
    own = -(-b.n // 16)
    best = np.full((b.count, units + 1), np.int64(1) << 60)
    best[:, 0] = 0
    size_of, flag_of = np.zeros((2, b.count, units + 1), np.int64)
    for e in range(1, units + 1):
        for s in range(4):
            a = e - (1 << s)
            if a < 0:
                continue
            code, plain = sums[0][:, e] - sums[0][:, a] + 1, sums[1][:, e] - sums[1][:, a]
            # The last part of a block may be short: its sums stop with the gaps.
            total = best[:, a] + 2 + np.where(plain < code, plain + 1, code)
            better = total < best[:, e]
            best[better, e], size_of[better, e], flag_of[better, e] = total[better], s, (plain < code)[better]
    parts, at, k = [], own.copy(), b.all
    while len(k):
        s, f = size_of[k, at[k]], flag_of[k, at[k]]
        at[k] -= 1 << s
        parts.append((k, at[k].copy(), s, f))
        k = k[at[k] > 0]
    k, first, s, f = (np.concatenate(x) for x in zip(*parts))
    # Part of every gap: the last that starts at or before its unit.
    order = np.lexsort((first, k))
    k, first, s, f = k[order], first[order], s[order], f[order]
    key = k * (units + 1) + first
    part = np.searchsorted(key, b.block * (units + 1) + b.i // 16, "right") - 1
    plain = f[part] > 0
    v, w, p = vbyte(Blocks(b.g, np.ones(len(b.g), np.int64)), np.flatnonzero(~plain))
    cols = [np.concatenate(x) for x in zip((np.arange(len(k)), np.full(len(k), -1), s, np.full(len(k), 2)), (np.arange(len(k)), np.full(len(k), -1), f, np.full(len(k), 1)), (part[plain], np.flatnonzero(plain), np.ones(plain.sum(), np.int64), b.g[plain]), (part[p], p, v, w))]
    order = np.lexsort((cols[1], cols[0]))
    return cols[2][order], cols[3][order], k[cols[0][order]]


def optvbyte_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    out = np.zeros((lanes.count, int(n.max(initial=0))), np.int64)
    have = np.zeros(lanes.count, np.int64)
    while True:
        k = np.flatnonzero(have < n)
        if not len(k):
            return out[ranges(n)]
        m = np.minimum(16 << lanes.take(k, 2), n[k] - have[k])
        flag = lanes.take(k, 1) > 0
        for j in range(int(m.max())):
            for read, of in ((lambda r, q: r.unary(q) + 1, flag), (vbyte_read, ~flag)):
                q = k[of & (m > j)]
                if len(q):
                    out[q, have[q] + j] = read(lanes, q)
        have[k] += m


def _least_binary(v: np.ndarray, size: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """v below size in minimal binary: short codes for the first values. (value, width)."""
    w = np.where(size > 1, bit_length(np.maximum(size - 1, 0)), 0)
    short = (np.int64(1) << w) - size
    low = v < short
    return np.where(size > 1, np.where(low, v, v + short), 0), np.where(size > 1, np.where(low, w - 1, w), 0)


def _halves(a: int, b: int):
    """Middles of the ranges of interpolative coding in the order of the code."""
    if a < b:
        m = (a + b) // 2
        yield a, m, b
        yield from _halves(a, m)
        yield from _halves(m + 1, b)


def interpolative(b: Blocks) -> Fields:
    """Ranges of all blocks level by level; the place of a middle in the order of the code says where its field goes."""
    total = np.cumsum(b.g)
    key = total - np.append(0, total)[b.off[:-1]][b.block]  # keys of a block, counted from its base
    edge = np.insert(key, b.off[:-1], 0)  # one more a block: its base
    first = b.off[:-1] + b.all
    lane, lo, hi, place = b.all, np.zeros(b.count, np.int64), b.n - 1, np.zeros(b.count, np.int64)
    v, w, order = delta_fields(lane, edge[first + b.n])
    parts = [(v, w, order, np.full(len(v), -1))]
    while True:
        inner = lo < hi
        lane, lo, hi, place = lane[inner], lo[inner], hi[inner], place[inner]
        if not len(lane):
            break
        m = (lo + hi) // 2
        least = edge[first[lane] + lo] + 1 + m - lo
        most = edge[first[lane] + hi + 1] - (hi - m)
        v, w = _least_binary(edge[first[lane] + m + 1] - least, most - least + 1)
        parts.append((v, w, lane, place))
        lane, lo, hi, place = (np.concatenate(x) for x in ((lane, lane), (lo, m + 1), (m, hi), (place + 1, place + 1 + m - lo)))
    v, w, lane, place = (np.concatenate(x) for x in zip(*parts))
    order = np.lexsort((place, lane))  # stable: the fields of the last key stay in order
    return v[order], w[order], lane[order]


def interpolative_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    out = np.zeros((lanes.count, int(n.max(initial=0))), np.int64)
    for m0 in np.unique(n):
        lane = np.flatnonzero(n == m0)
        edge = np.zeros((len(lane), m0 + 1), np.int64)
        edge[:, -1] = delta_read(lanes, lane)
        for a, m, z in _halves(0, int(m0) - 1):
            lo, hi = edge[:, a] + 1 + m - a, edge[:, z + 1] - (z - m)
            size = hi - lo + 1
            w = np.where(size > 1, bit_length(np.maximum(size - 1, 0)), 0)
            short = (np.int64(1) << w) - size
            v = lanes.take(lane, np.maximum(w - 1, 0))
            long = (size > 1) & (v >= short)
            v[long] = (v[long] << 1 | lanes.take(lane[long], 1)) - short[long]
            edge[:, m + 1] = np.where(size > 1, v, 0) + lo
        out[lane, :m0] = np.diff(edge, axis=1)
    return out[ranges(n)]


# --- partitioned Elias-Fano ---


def _low_bits(u, n):
    return np.maximum(bit_length(u // n) - 1, 0)


def _partition_bits(u: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Upper bound of a partition's bits, which is exact but for one bit: a run is free, a dense one is a bit vector."""
    low = _low_bits(u, n)
    size = bit_length(u - n + 1)
    head = size + 2 * bit_length(size) - 2
    return head + np.where(u == n, 0, 1 + np.minimum(u, n * low + n + (u >> low)))


def elias_fano_cuts(g: np.ndarray, unit: int = 32, widest: int = 128, overhead: int = SKIP_BITS) -> np.ndarray:
    """Sizes of partitions of least total bits: a shortest path over ends at multiples of `unit` gaps, `widest` units at most."""
    if len(g) <= unit:
        return np.array([len(g)])
    ends = np.append(np.arange(0, len(g), unit), len(g))
    sums = np.append(0, np.cumsum(g))[ends]
    best, back = np.zeros(len(ends)), np.zeros(len(ends), np.int64)
    step = 512
    for first in range(1, len(ends), step):
        # Bits of the partitions of some ends from all their starts at once; the path itself is sequential.
        e = np.arange(first, min(first + step, len(ends)))[:, None]
        a = np.maximum(np.arange(-min(widest, len(ends) - 1), 0) + e, 0)
        bits = overhead + _partition_bits(sums[e] - sums[a], ends[e] - ends[a])
        for k, z in enumerate(e[:, 0].tolist()):
            low = max(0, z - bits.shape[1])
            cost = best[low:z] + bits[k, low - z :]
            at = int(cost.argmin())
            best[z], back[z] = cost[at], low + at
    cuts, e = [len(g)], len(ends) - 1
    while e:
        e = int(back[e])
        cuts.append(int(ends[e]))
    return np.diff(cuts[::-1])


def elias_fano(b: Blocks) -> Fields:
    """A run of keys is free, a dense partition is a bit vector, others split low and high bits."""
    u = b.of(b.g, np.add)
    low = _low_bits(u, b.n)[b.block]
    total = np.cumsum(b.g)
    k = total - np.append(0, total)[b.off[:-1]][b.block] - 1
    high = k >> low
    step = high - np.where(b.i > 0, np.append(0, high[:-1]), 0) + 1
    split = b.n * _low_bits(u, b.n) + b.of(step, np.add)
    run, dense = u == b.n, u < split
    own = ~run[b.block]
    vec = own & dense[b.block]
    ef = own & ~dense[b.block]
    flag = np.flatnonzero(~run)
    return joined(delta_fields(b.all, u - b.n + 1), field(flag, dense[flag], 1), field(b.block[ef], (k & ((np.int64(1) << low) - 1))[ef], low[ef]), field(b.block[vec], 1, b.g[vec]), field(b.block[ef], 1, step[ef]))


def elias_fano_read(lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
    k = np.arange(lanes.count)
    u = delta_read(lanes, k) - 1 + n
    other = np.flatnonzero(u != n)
    dense = np.zeros(lanes.count, bool)
    dense[other] = lanes.take(other, 1) > 0
    low = np.where((u != n) & ~dense, _low_bits(u, n), 0)
    lows = lanes.run(n, low)
    lane, i = ranges(n)
    zeros = np.zeros(len(lane), np.int64)
    own = (u != n)[lane]
    zeros[own] = lanes.ones(np.where(u != n, n, 0), ends)
    # High parts are running sums of zeros within a partition.
    total = np.cumsum(zeros)
    high = total - (np.append(0, total)[np.cumsum(n) - n])[lane]
    key = high << low[lane] | lows
    gap = key - np.where(i > 0, np.append(0, key[:-1]), -1)
    return np.where(own, np.where(dense[lane], zeros + 1, gap), 1)


# --- dictionary of frequent runs ---


class RunDictionary:
    """Codes of 16 bits for frequent runs of 1, 2, 4, 8 or 16 gaps; a gap outside is escaped."""

    def __init__(self, runs: list[tuple[int, ...]]):
        runs = [r for r in runs if r][: (1 << 16) - 1]
        self.size = np.array([0, *map(len, runs)], np.int64)
        self.flat = np.array([x for r in runs for x in r], np.int64)
        self.first = np.cumsum(self.size) - self.size
        self.of = {n: {r: c for c, r in enumerate(runs, 1) if len(r) == n} for n in (16, 8, 4, 2, 1)}

    @staticmethod
    def _hash(g: np.ndarray, n: int) -> np.ndarray:
        h = np.zeros(max(len(g) - n + 1, 0), np.uint64)
        for j in range(n):
            h = (h ^ g[j : j + len(h)].astype(np.uint64)) * np.uint64(0x9E3779B97F4A7C15)
            h ^= h >> np.uint64(29)
        return h

    def encode(self, b: Blocks) -> Fields:
        code, length = np.zeros(len(b.g), np.int64), np.ones(len(b.g), np.int64)
        rest = b.n[b.block] - b.i
        for n, own in sorted(self.of.items()):  # longer runs overwrite shorter ones
            if not own or len(b.g) < n:
                continue
            runs = np.array(list(own), np.int64).reshape(-1, n)
            codes = np.fromiter(own.values(), np.int64, len(own))
            key = np.array([self._hash(r, n)[0] for r in runs])
            order = np.argsort(key)
            h = self._hash(b.g, n)
            at = order[np.minimum(np.searchsorted(key[order], h), len(key) - 1)]
            hit = (key[at] == h) & (rest[: len(h)] >= n)
            pos = np.flatnonzero(hit)
            pos = pos[(b.g[pos[:, None] + np.arange(n)] == runs[at[pos]]).all(axis=1)]
            code[pos], length[pos] = codes[at[pos]], n
        at, taken = b.off[:-1].copy(), []
        while True:
            k = np.flatnonzero(at < b.off[1:])
            if not len(k):
                break
            taken.append(at[k].copy())
            at[k] += length[at[k]]
        p = np.sort(np.concatenate(taken)) if taken else np.zeros(0, np.int64)
        c, g = code[p], b.g[p]
        big = g >= 1 << 31
        return rowwise(b.block[p], (c, 16), (big, np.where(c > 0, 0, 1)), (g, np.where(c > 0, 0, np.where(big, 63, 31))))

    def decode(self, lanes: Lanes, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
        out = np.zeros((lanes.count, int(n.max(initial=0)) + 16), np.int64)
        have = np.zeros(lanes.count, np.int64)
        while True:
            k = np.flatnonzero(have < n)
            if not len(k):
                return out[ranges(n)]
            c = lanes.take(k, 16)
            lit = k[c == 0]
            big = lanes.take(lit, 1)
            out[lit, have[lit]] = lanes.take(lit, np.where(big > 0, 63, 31))
            lane, j = ranges(self.size[c])
            out[k[lane], have[k[lane]] + j] = self.flat[self.first[c[lane]] + j]
            have[k] += np.where(c > 0, self.size[c], 1)


def build_dictionary(postings: DataFrame, sample: int = 20_000) -> RunDictionary:
    """The runs that save most in a hash sample of about `sample` gaps; its share alone bounds the sample, whatever the lists' lengths."""
    n = postings.count()
    share = min(1.0, sample / max(n, 1))
    drawn = lambda block: F.pmod(F.xxhash64("list_id", block), F.lit(1 << 30)) < int(share * (1 << 30)) + 1
    # Keys of the drawn blocks and the one before each.
    near = postings.where(drawn(F.floor(F.col("pos") / BLOCK)) | drawn(F.floor((F.col("pos") + 1) / BLOCK)))
    g = gaps_of(near).withColumn("block", F.floor(F.col("pos") / BLOCK)).where(drawn(F.col("block")))
    rows = g.groupBy("list_id", "block").agg(F.array_sort(F.collect_list(F.struct("pos", "gap"))).alias("g")).select(F.col("g.gap").alias("g")).collect()
    c: Counter = Counter()
    for row in rows:
        for k in (1, 2, 4, 8, 16):
            c.update(tuple(row.g[i : i + k]) for i in range(0, len(row.g) - k + 1, k))
    return RunDictionary([x for x, _ in sorted(c.items(), key=lambda t: (-t[1] * len(t[0]), t[0]))])


@dataclass(frozen=True)
class Codec:
    encode: Callable[[Blocks], Fields]
    decode: Callable[[Lanes, np.ndarray, np.ndarray], np.ndarray]  # lanes, gaps and end bit of each block
    intersect: bool = True
    simd: bool = False
    cuts: Callable[[np.ndarray], np.ndarray] | None = None  # sizes of the blocks of a list's gaps, else 128 each


CODECS: dict[str, Codec] = {
    "bytecode": Codec(vbyte, each_gap(vbyte_read), simd=True),
    "optvbyte": Codec(optvbyte, optvbyte_read, simd=True),
    "bic": Codec(interpolative, interpolative_read),
    "delta": Codec(delta, each_gap(delta_read)),
    "gamma": Codec(gamma, each_gap(gamma_read)),
    "rice": Codec(rice, rice_read),
    "pef": Codec(elias_fano, elias_fano_read, cuts=elias_fano_cuts),
    "fastpfor": Codec(fastpfor, fastpfor_read, intersect=False, simd=True),
    "optpfor": Codec(optpfor, optpfor_read),
    "simple16": Codec(simple16, simple16_read),
    "qmx": Codec(qmx, qmx_read, simd=True),
    "bitpack": Codec(packed, packed_read),
    "pfor": Codec(pfor, pfor_read),
    "plain": Codec(lambda b: field(b.block, b.g, 64), lambda lanes, n, ends: lanes.run(n, np.full(len(n), 64))),
    "bitmap": Codec(bitmap, bitmap_read),
}


def get(name: str, postings: DataFrame | None = None) -> Codec:
    if name == "dint":
        d = build_dictionary(postings)
        return Codec(d.encode, d.decode)
    return CODECS[name]


def encode_blocks(c: Codec, gaps: np.ndarray, n: np.ndarray) -> tuple[list[bytes], np.ndarray]:
    """Payload and bits of blocks of n gaps each."""
    return pack(c.encode(Blocks(gaps, n)), len(n))


def decode_blocks(c: Codec, payloads: list[bytes], n: np.ndarray, bits: np.ndarray) -> np.ndarray:
    lanes = Lanes(payloads)
    return c.decode(lanes, np.asarray(n, np.int64), lanes.first[:-1] + np.asarray(bits, np.int64))


def gaps_of(postings: DataFrame) -> DataFrame:
    """(list_id, pos, key, gap) with gap = key + 1 at the first of a list."""
    return before(postings).select("list_id", "pos", "key", (F.col("key") - F.coalesce("before", F.lit(-1).cast("long"))).alias("gap"))


def encode(postings: DataFrame, codec: str | Codec, at_once: int = 1 << 16) -> DataFrame:
    """(list_id, block_no, s, n, base_key, max_key, payload, bits). base_key and max_key are the skip data.

    Lists are taken in shards of 2^16 keys; blocks of some shards are coded together.
    """
    c = get(codec, postings) if isinstance(codec, str) else codec

    def work(t: pa.Table):
        gap, key, pos = (t.column(x).to_numpy() for x in ("gap", "key", "pos"))
        name, shard = t.column("list_id").combine_chunks().dictionary_encode(), t.column("shard").to_numpy()
        code = name.indices.to_numpy()
        new = np.flatnonzero(np.append(True, (code[1:] != code[:-1]) | (shard[1:] != shard[:-1])))
        n = []
        for a, z in zip(new, np.append(new[1:], len(gap))):
            n.append(c.cuts(gap[a:z]) if c.cuts else np.append(np.full((z - a) // BLOCK, BLOCK), (z - a) % BLOCK or np.zeros(0)).astype(np.int64))
        n = np.concatenate(n).astype(np.int64)
        n = n[n > 0]
        first = np.cumsum(n) - n
        payloads, size = encode_blocks(c, gap, n)
        cols = [name.take(pa.array(first)).cast(pa.string()), pa.array((pos[first] // BLOCK).astype(np.int32)), pa.array(pos[first]), pa.array(n.astype(np.int32)), pa.array(key[first] - gap[first]), pa.array(key[first + n - 1]), pa.array(payloads, pa.binary()), pa.array(size)]
        return pa.RecordBatch.from_arrays(cols, names=[x.split()[0] for x in BASELINE.split(", ")])

    g = gaps_of(postings).withColumn("shard", F.shiftright("pos", 16))
    return g.repartition("list_id", "shard").sortWithinPartitions("list_id", "shard", "pos").mapInArrow(whole_shards(work, at_once), BASELINE)


def coded_sizes(postings: DataFrame, codecs: tuple[str, ...], at_once: int = 1 << 16) -> DataFrame:
    """(list_id, n, a column of bits for each codec): what encode() and size_bits() give, skip data included.

    One shuffle takes all codecs. The fields of a block say its bits, so no payload is
    made: a bitmap, or the unary part of a wide gap, may be far larger than its list.
    """
    chosen = {c: get(c, postings) for c in codecs}
    names = ["list_id", "n", *codecs]

    def work(t: pa.Table):
        name, shard, pos, key = t.column("list_id").combine_chunks().dictionary_encode(), *(t.column(x).to_numpy() for x in ("shard", "pos", "key"))
        code = name.indices.to_numpy()
        new = np.append(True, (code[1:] != code[:-1]) | (shard[1:] != shard[:-1]))
        gap = key - np.where(new, -1, np.append(-1, key[:-1]))
        own = pos >> 16 == shard  # not the key before a shard, which stands first in it
        gap, code, shard = gap[own], code[own], shard[own]
        start = np.flatnonzero(np.append(True, (code[1:] != code[:-1]) | (shard[1:] != shard[:-1]))[: len(gap)])
        long = np.diff(np.append(start, len(gap)))
        count = -(-long // BLOCK)
        n = np.full(int(count.sum()), BLOCK, np.int64)
        n[np.cumsum(count) - 1] = long - (count - 1) * BLOCK
        even = Blocks(gap, n)
        bits = []
        for c in chosen.values():
            b = even if c.cuts is None or not len(gap) else Blocks(gap, np.concatenate([c.cuts(gap[a : a + k]) for a, k in zip(start.tolist(), long.tolist())]))
            each = sizes(c.encode(b), b.count) + SKIP_BITS
            bits.append(np.add.reduceat(each, np.searchsorted(b.off[:-1], start)) if len(start) else each)
        return pa.RecordBatch.from_arrays([name.dictionary.take(pa.array(code[start])).cast(pa.string()), pa.array(long), *map(pa.array, bits)], names=names)

    p = postings.select("list_id", F.shiftright("pos", 16).alias("shard"), "pos", "key")
    # The last key of a full shard leads into the next.
    p = p.unionAll(p.where((F.col("pos") + 1) % (1 << 16) == 0).withColumn("shard", F.col("shard") + 1))
    parts = int(postings.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    made = p.repartition(parts, "list_id", "shard").sortWithinPartitions("list_id", "shard", "pos").mapInArrow(whole_shards(work, at_once), ", ".join(["list_id string", "n long", *[f"`{c}` long" for c in codecs]]))
    return made.groupBy("list_id").agg(F.sum("n").alias("n"), *[F.sum(c).alias(c) for c in codecs])


def _decoded(codec: Codec):
    """Rows with list_id, s, n, base_key, payload, bits -> (list_id, s, pos, key), all blocks of a batch together."""

    def run(batches):
        for b in batches:
            if not b.num_rows:
                continue
            col = lambda x: b.column(b.schema.get_field_index(x))
            s, n, base = (col(x).to_numpy(zero_copy_only=False).astype(np.int64) for x in ("s", "n", "base_key"))
            gap = decode_blocks(codec, col("payload").to_pylist(), n, col("bits").to_numpy(zero_copy_only=False))
            lane, i = ranges(n)
            total = np.cumsum(gap)
            key = total - np.append(0, total)[np.cumsum(n) - n][lane] + base[lane]
            yield pa.RecordBatch.from_arrays([col("list_id").take(pa.array(lane)), pa.array(s[lane]), pa.array(s[lane] + i), pa.array(key)], names=["list_id", "s", "pos", "key"])

    return run


def decode(encoded: DataFrame, codec: str | Codec) -> DataFrame:
    """(list_id, pos, key)."""
    c = CODECS[codec] if isinstance(codec, str) else codec
    return encoded.select("list_id", "s", "n", "base_key", "payload", "bits").mapInArrow(_decoded(c), "list_id string, s long, pos long, key long").drop("s")


def lists(encoded: DataFrame, codec: str | Codec) -> Store:
    """Encoded blocks for the list operators: base_key and max_key skip blocks that cannot hold an answer.

    Keys of a block lie above its base_key, so a block is taken to begin right after it.
    """
    c = CODECS[codec] if isinstance(codec, str) else codec
    frame = encoded.select("list_id", "s", "n", (F.col("base_key") + 1).alias("first_key"), F.col("max_key").alias("last_key"), "base_key", "payload", "bits")
    keys = lambda rows: rows.select("list_id", "s", "n", "base_key", "payload", "bits").mapInArrow(_decoded(c), "list_id string, s long, pos long, key long")
    return Store(frame, keys)


def size_bits(encoded: DataFrame, skip: bool = True) -> DataFrame:
    """(list_id, n, bits) of payloads, with the skip data of blocks unless skip is False."""
    return encoded.groupBy("list_id").agg(F.sum("n").alias("n"), F.sum(F.col("bits") + (SKIP_BITS if skip else 0)).alias("bits"))


# --- sizes as plain expressions ---


def size_formulas(postings: DataFrame) -> DataFrame:
    """(list_id, n, bits of codes that have a closed form), without Python.

    entropy is a bound: order-0 entropy of gap lengths plus the bits below the leading one.
    """
    from ..functions.exprs import bit_length

    g = gaps_of(postings).withColumn("len", bit_length("gap").cast("long")).withColumn("block", F.floor(F.col("pos") / BLOCK))
    lb = bit_length("len").cast("long")
    g = g.withColumn("vb", 8 * F.call_function("div", F.col("len") + 6, F.lit(7))).withColumn("ga", 2 * F.col("len") - 1).withColumn("de", F.col("len") - 1 + 2 * lb - 1)
    blk = g.groupBy("list_id", "block").agg(F.count("*").alias("n"), F.sum("vb").alias("vb"), F.sum("ga").alias("ga"), F.sum("de").alias("de"), F.max("len").alias("w"), F.max("key").alias("last"), F.collect_list("gap").alias("gaps"), F.call_function("div", F.sum("gap") - F.count("*"), F.count("*")).alias("mean"))
    k = F.greatest(bit_length("mean") - 1, F.lit(0))
    blk = blk.withColumn("k", k).withColumn("ri", 6 + F.aggregate("gaps", F.lit(0).cast("long"), lambda a, x: a + F.call_function("div", x - 1, F.call_function("shiftleft", F.lit(1).cast("long"), F.col("k"))) + 1 + F.col("k")))
    return blk.groupBy("list_id").agg(
        F.sum("n").alias("n"), F.sum("vb").alias("bytecode"), F.sum("ga").alias("gamma"), F.sum("de").alias("delta"), F.sum(6 + F.col("n") * F.col("w")).alias("bitpack"), F.sum("ri").alias("rice"), (F.max("last") + 1).alias("bitmap"), (F.sum("n") * 32).alias("plain")
    )


def elias_fano_formula(postings: DataFrame) -> DataFrame:
    """Unpartitioned Elias-Fano of whole lists: n low + n + (U >> low) + 1."""
    s = postings.groupBy("list_id").agg(F.count("*").alias("n"), (F.max("key") + 1).alias("u"))
    from ..functions.exprs import bit_length

    low = F.greatest(bit_length(F.call_function("div", F.col("u"), F.col("n"))) - 1, F.lit(0))
    s = s.withColumn("low", low)
    return s.select("list_id", "n", (F.col("n") * F.col("low") + F.col("n") + F.call_function("div", F.col("u"), F.call_function("shiftleft", F.lit(1).cast("long"), F.col("low"))) + 1).alias("bits"))


def entropy_bound(postings: DataFrame) -> DataFrame:
    """(list_id, n, bits): order-0 entropy of gap lengths and the bits below the leading one."""
    from ..functions.exprs import bit_length

    g = gaps_of(postings).withColumn("len", bit_length("gap"))
    h = g.groupBy("list_id", "len").agg(F.count("*").alias("c"))
    h = h.withColumn("n", F.sum("c").over(Window.partitionBy("list_id")))
    return h.groupBy("list_id").agg(F.max("n").alias("n"), F.sum(F.col("c") * (F.log2(F.col("n") / F.col("c")) + F.col("len") - 1)).alias("bits"))


# --- earlier learned codecs ---


def prior_menu(least: int = 0, most: int = 13) -> list[int]:
    return [(1 << k) - 1 for k in range(least, most, 2)]


class _UnitCosts:
    """Bits of each unit at each bound of the menu: true ones of the bounds that were fitted, of the others no more than the true ones.

    Residuals are known without a fit. A chain of segments starts at least one segment less in a
    unit than the least number that covers keys of the unit, at the same bound or a larger one.
    """

    def __init__(self, keys: np.ndarray, unit: int, b_seg: int):
        self.keys, self.unit, self.b_seg, self.menu = keys, unit, b_seg, prior_menu()
        self.edge = np.arange(0, len(keys), unit)
        size = np.diff(np.append(self.edge, len(keys)))
        self.residuals = size[:, None] * np.array([e.bit_length() + 1 if e else 0 for e in self.menu])
        self.bits, self.starts, self.probed = self.residuals.astype(np.float64), {}, set()
        # Segments lie within those of a larger bound, or of more keys, only where no field can overflow.
        self.nested = int(keys[-1]) - int(keys[0]) + 2 * self.menu[-1] < NARROW.dy
        # The bound nearest to four deviations of the gaps comes first; any other would do.
        near = 4 * float(np.diff(keys).std()) if len(keys) > 1 else 0.0
        self.fit(int(np.abs(np.log2(np.array(self.menu) + 1) - np.log2(near + 1)).argmin()))

    def fit(self, j: int) -> None:
        self.starts[j] = np.array([row[0] for row in optimal(self.keys, 0, self.menu[j])])
        made = np.bincount(self.starts[j] // self.unit, minlength=len(self.edge))
        self.bits[:, j] = made * self.b_seg + self.residuals[:, j]
        self._raise(j, made)

    def refine(self, j: int) -> None:
        """Fits the first half of each unit, and the whole list when the bound is asked for again."""
        keys = self.unit // 2
        if j in self.probed or not self.nested or len(self.keys) <= keys:
            return self.fit(j)
        self.probed.add(j)
        self._raise(j + 1, np.array([len(optimal(self.keys[a : a + keys], 0, self.menu[j])) for a in self.edge.tolist()]))

    def next_to(self, j: int) -> int:
        """The largest bound up to the next fitted one that may be of use: it says most of the smaller ones."""
        least = self.bits[:, list(self.starts)].min(axis=1)
        above = min((k for k in self.starts if k > j), default=j + 1)
        return max(k for k in range(j, above) if k == j or (self.bits[:, k] < least).any())

    def _raise(self, below: int, segments: np.ndarray) -> None:
        if self.nested:
            for j in set(range(below)) - self.starts.keys():
                self.bits[:, j] = np.maximum(self.bits[:, j], np.maximum(segments - 1, 0) * self.b_seg + self.residuals[:, j])

    def path(self, header: int) -> np.ndarray:
        """Place in the menu of each unit's bound, by a shortest path."""
        cost = self.bits
        # A block that begins at a unit starts a segment there.
        enter = header + self.b_seg
        best, back = cost[0] + enter, np.zeros(cost.shape, np.int64)
        for u in range(1, len(cost)):
            k = int(best.argmin())
            change = best[k] + enter
            back[u] = np.where(best <= change, np.arange(len(self.menu)), k)
            best = np.minimum(best, change) + cost[u]
        out = np.zeros(len(cost), np.int64)
        out[-1] = best.argmin()
        for u in range(len(cost) - 1, 0, -1):
            out[u - 1] = back[u][out[u]]
        return out


def _prior_path(keys: np.ndarray, unit: int, b_seg: int, header: int) -> tuple[list[tuple[int, int, int]], _UnitCosts]:
    costs = _UnitCosts(keys, unit, b_seg)
    while True:
        path = costs.path(header)
        # A path of true costs that is least where the others are no more than true is least of all.
        new = set(path.tolist()) - costs.starts.keys()
        if not new:
            break
        costs.refine(costs.next_to(max(new)))
    cut = np.flatnonzero(np.append(True, path[1:] != path[:-1]))
    ends = np.append(costs.edge[cut[1:]], len(keys))
    return [(int(costs.edge[u]), int(z), costs.menu[path[u]]) for u, z in zip(cut, ends)], costs


def prior_segments(keys: np.ndarray, unit: int = 512, b_seg: int = 136, header: int = 40) -> list[tuple[int, int, int]]:
    """(first, end, eps) of least total bits, by a shortest path over units and bounds.

    A node is a unit with the bound it is coded at; an edge to another bound at the next
    unit pays a block header. No variance model is used: each bound that a least path may take
    is fitted once to the whole list, and a unit pays for the segments that start in it.
    """
    return _prior_path(keys, unit, b_seg, header)[0]


def prior_segments_size(keys: np.ndarray, pos0: int) -> tuple[int, int, int]:
    """Blocks, segments and bits of a shard as prior_segmented() would make it."""
    parts, costs = _prior_path(keys, 512, 136, 40)
    segments = 0
    for a, z, e in parts:
        starts = costs.starts[costs.menu.index(e)]
        first, last = np.searchsorted(starts, (a, z))
        # A part that begins where a segment of the whole list does goes on as the list.
        segments += int(last - first) if first < last and starts[first] == a else len(optimal(keys[a:z], pos0 + a, e))
    return len(parts), segments, segments * 136 + sum((z - a) * (e.bit_length() + 1 if e else 0) + 40 for a, z, e in parts)


def prior_segmented(postings: DataFrame) -> DataFrame:
    """Blocks of the first learned list codec: (list_id, s, n, eps, segments, payload): bounds by shortest path, residuals bit-packed by segment."""

    def run(g: pa.Table) -> pa.Table:
        keys, pos0 = g.column("key").to_numpy(), g.column("pos")[0].as_py()
        rows = []
        for a, z, e in prior_segments(keys):
            segs = optimal(keys[a:z], pos0 + a, e)
            r = np.concatenate([keys[s - pos0 : s - pos0 + n] - predict(np.arange(s, s + n), dx, dy, x_lo, y_lo) for s, n, dx, dy, x_lo, y_lo in segs])
            w = e.bit_length() + 1 if e else 0
            payload, _ = pack(field(np.zeros(len(r), np.int64), r + e if w else 0, w), 1)
            rows.append((pos0 + a, z - a, e, [dict(zip(("s", "n", "dx", "dy", "x_lo", "y_lo"), row)) for row in segs], payload[0]))
        c = list(zip(*rows))
        seg = pa.struct([("s", pa.int64()), ("n", pa.int32()), ("dx", pa.int64()), ("dy", pa.int64()), ("x_lo", pa.int64()), ("y_lo", pa.int64())])
        types = [pa.int64(), pa.int32(), pa.int64(), pa.list_(seg), pa.binary()]
        return pa.table([pa.repeat(g.column("list_id")[0], len(rows)), *[pa.array(x, t) for x, t in zip(c, types)]], names=[x.split()[0] for x in PRIOR.split(", ", 5)])

    return map_groups(postings.select("list_id", "pos", "key", F.shiftright("pos", 20).alias("shard")), ["list_id", "shard"], "pos", run, PRIOR)


def prior_segmented_decode(blocks: DataFrame) -> DataFrame:
    """(list_id, pos, key)."""

    def run(batches):
        for b in batches:
            for name, start, n, e, segs, payload in zip(*[b.column(i).to_pylist() for i in range(6)]):
                w = e.bit_length() + 1 if e else 0
                r = Lanes([payload]).run(np.array([n]), np.array([w])) - (e if w else 0)
                key = np.concatenate([predict(np.arange(g["s"], g["s"] + g["n"]), g["dx"], g["dy"], g["x_lo"], g["y_lo"]) for g in segs]) + r
                yield pa.RecordBatch.from_arrays([pa.array([name] * n, pa.string()), pa.array(np.arange(start, start + n)), pa.array(key)], names=["list_id", "pos", "key"])

    return blocks.mapInArrow(run, "list_id string, pos long, key long")


def prior_segments_bits(postings: DataFrame) -> DataFrame:
    """(list_id, n, bits) of the first learned list codec: descriptors, residuals, block headers."""
    width = F.when(F.col("eps") > 0, F.length(F.bin("eps")) + 1).otherwise(0)
    return prior_segmented(postings).groupBy("list_id").agg(F.sum("n").alias("n"), F.sum(F.size("segments") * 136 + F.col("n") * width + 40).cast("long").alias("bits"))


class _LongPart:
    """Sums and convex hull of the keys a..b-1: enough for the line of least squares and its extreme residuals, and joined in time of the hulls."""

    def __init__(self, a: int, b: int, total: int, moment: int, top: list, low: list):
        self.a, self.b, self.total, self.moment, self.top, self.low = a, b, total, moment, top, low

    @classmethod
    def of(cls, keys: np.ndarray, a: int, b: int) -> _LongPart:
        y = keys[a:b].tolist()
        points = list(enumerate(y, a))
        return cls(a, b, sum(y), sum(i * k for i, k in enumerate(y)), cls._hull(points, 1), cls._hull(points, -1))

    @staticmethod
    def _hull(points: list, side: int) -> list:
        out: list = []
        for x, y in points:
            while len(out) > 1 and side * ((out[-1][1] - out[-2][1]) * (x - out[-2][0]) - (y - out[-2][1]) * (out[-1][0] - out[-2][0])) <= 0:
                out.pop()
            out.append((x, y))
        return out

    def joined(self, o: _LongPart) -> _LongPart:
        return _LongPart(self.a, o.b, self.total + o.total, self.moment + o.moment + (o.a - self.a) * o.total, self._hull(self.top + o.top, 1), self._hull(self.low + o.low, -1))

    def line(self) -> tuple[float, float, int, int]:
        n = self.b - self.a
        s, q = n * (n - 1) // 2, (n - 1) * n * (2 * n - 1) // 6
        slope, icept = (n * self.moment - s * self.total) / (n * q - s * s), (self.total * q - s * self.moment) / (n * q - s * s)
        x, y = np.array(self.top + self.low).T
        return _residual_range(y, x - self.a, slope, icept)


def _residual_range(y: np.ndarray, i: np.ndarray, slope: float, icept: float) -> tuple[float, float, int, int]:
    r = y - np.floor(slope * i + icept).astype(np.int64)
    return slope, icept, int(r.min()), int(r.max() - r.min()).bit_length()


def regression_parts(keys: np.ndarray, first: int = 64, long: int = 4096) -> list[tuple[int, int, float, float, int, int]]:
    """(start, end, slope, intercept, least residual, width): least-squares lines over parts joined while bits are saved.

    A part of more than `long` keys is joined by its sums and hull, so a list on one line takes time in proportion to its keys.
    """

    def line(a, b):
        i, y = np.arange(b - a, dtype=np.float64), keys[a:b]
        if b - a < 2:
            return 0.0, float(y[0]), 0, 0
        slope = float(((i - i.mean()) * (y - y.mean())).sum() / ((i - i.mean()) ** 2).sum())
        icept = float(y.mean() - slope * i.mean())
        return _residual_range(y, i, slope, icept)

    def cost(a, b, m):
        return 64 + 64 + 32 + 6 + (b - a) * m[3]

    def whole(part):
        (a, b), m, wide = part
        return (a, b), _residual_range(keys[a:b], np.arange(b - a, dtype=np.float64), *m[:2]) if wide and b - a > long else m

    parts = [(a, min(a + first, len(keys))) for a in range(0, len(keys), first)]
    out: list = []
    for p in parts:
        out.append([p, line(*p), None])
        while len(out) > 1:
            (a, _), m0, _ = left = out[-2]
            (b0, b), m1, _ = right = out[-1]
            wide = None
            if b - a > long:
                for x in (left, right):
                    x[2] = x[2] or _LongPart.of(keys, *x[0])
                wide = left[2].joined(right[2])
            both = wide.line() if wide else line(a, b)
            if cost(a, b, both) > cost(a, b0, m0) + cost(b0, b, m1):
                break
            out[-2:] = [[(a, b), both, wide]]
    return [(a, b, *m) for (a, b), m in map(whole, out)]


def prior_general_size(keys: np.ndarray, pos0: int) -> tuple[int, int, int]:
    """Parts twice, for blocks and segments, and bits of a shard as prior_general() would make it."""
    parts = regression_parts(keys)
    return len(parts), len(parts), sum(64 + 64 + 32 + 6 + (b - a) * width for a, b, _, _, _, width in parts)


def prior_general(postings: DataFrame) -> DataFrame:
    """(list_id, start, n, slope, intercept, least, width, offsets): the later learned codec with parts of variable size."""

    def run(g: pa.Table) -> pa.Table:
        g = g.sort_by("pos")
        keys, pos0 = g.column("key").to_numpy(), g.column("pos")[0].as_py()
        rows = []
        for a, b, slope, icept, least, width in regression_parts(keys):
            r = keys[a:b] - np.floor(slope * np.arange(b - a) + icept).astype(np.int64) - least
            rows.append((pos0 + a, b - a, slope, icept, least, width, r))
        c = list(zip(*rows))
        types = [pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.int64(), pa.int32(), pa.list_(pa.int64())]
        return pa.table([pa.repeat(g.column("list_id")[0], len(rows)), *[pa.array(x, t) for x, t in zip(c, types)]], names=["list_id", "start", "n", "slope", "intercept", "least", "width", "offsets"])

    p = postings.withColumn("shard", F.shiftright("pos", 20))
    return p.groupBy("list_id", "shard").applyInArrow(run, "list_id string, start long, n long, slope double, intercept double, least long, width int, offsets array<long>")


def prior_general_decode(parts: DataFrame) -> DataFrame:
    x = parts.select("list_id", "start", "slope", "intercept", "least", F.posexplode("offsets").alias("i", "r"))
    return x.select("list_id", (F.col("start") + F.col("i")).alias("pos"), (F.floor(F.col("slope") * F.col("i") + F.col("intercept")) + F.col("least") + F.col("r")).cast("long").alias("key"))


def prior_general_bits(parts: DataFrame) -> DataFrame:
    return parts.groupBy("list_id").agg(F.sum("n").alias("n"), F.sum(64 + 64 + 32 + 6 + F.col("n") * F.col("width")).cast("long").alias("bits"))


#: What the list operators take: decode by all; skipping by blocks where base_key and max_key are kept.
LISTED = [k for k in CODECS if k not in ("gamma", "bitpack", "pfor", "plain", "bitmap")] + ["dint"]


def capabilities(spark) -> DataFrame:
    """(codec, decode, intersect, union, simd)."""
    learned = [("lpc", True, True, True, True), ("lpc_rg", True, True, True, True), ("prior_seg", True, False, False, False), ("prior_gen", True, False, False, False), ("dint", True, True, True, False)]
    table = [(k, True, c.intersect, c.intersect, c.simd) for k, c in CODECS.items() if k in LISTED]
    return spark.createDataFrame(sorted(table + learned), "codec string, `decode` boolean, `intersect` boolean, `union` boolean, simd boolean")


__all__ = ["CODECS", "LISTED", "build_dictionary", "capabilities", "coded_sizes", "decode", "decode_blocks", "elias_fano_formula", "encode", "encode_blocks", "entropy_bound", "get", "lists", "size_bits", "size_formulas"]

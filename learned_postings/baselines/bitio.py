"""Bit fields of many blocks at once: whole-array packing, and reading in lanes, one lane a block.

Bits go from the highest of the first byte on; every block starts at a byte.
"""

from __future__ import annotations

import numpy as np

U = np.uint64
#: Fields of blocks in order: values, widths (a width over 64 is that many bits with the value at their end), blocks.
Fields = tuple[np.ndarray, np.ndarray, np.ndarray]


def bit_length(x: np.ndarray) -> np.ndarray:
    x = np.asarray(x).astype(U)
    high = x >> U(32)
    big = high > 0
    return np.where(big, 32, 0) + np.frexp(np.where(big, high, x).astype(np.float64))[1]


def field(block, value, width) -> Fields:
    b = np.asarray(block, np.int64)
    return np.broadcast_to(np.asarray(value, np.int64), b.shape), np.broadcast_to(np.asarray(width, np.int64), b.shape), b


def rowwise(block: np.ndarray, *parts) -> Fields:
    """Fields of items in order, each item the (value, width) pairs of parts one after the other."""
    v = np.stack([np.broadcast_to(np.asarray(x, np.int64), block.shape) for x, _ in parts], 1).ravel()
    w = np.stack([np.broadcast_to(np.asarray(x, np.int64), block.shape) for _, x in parts], 1).ravel()
    return v, w, np.repeat(block, len(parts))


def joined(*parts: Fields) -> Fields:
    """Per block the fields of the parts one after the other."""
    v, w, b = (np.concatenate(x) for x in zip(*parts))
    order = np.argsort(b, kind="stable")
    return v[order], w[order], b[order]


def sizes(fields: Fields, blocks: int) -> np.ndarray:
    return np.bincount(fields[2], fields[1], blocks).astype(np.int64)


def pack(fields: Fields, blocks: int) -> tuple[list[bytes], np.ndarray]:
    """Payload of each block and its bits."""
    v, w, b = fields
    bits = sizes(fields, blocks)
    size = -(-bits // 8)
    first = np.append(0, np.cumsum(size))
    within = np.cumsum(w) - np.append(0, np.cumsum(bits))[b]  # end of a field in its block
    end = first[b] * 8 + within
    keep = (w > 0) & (v != 0)
    v, w, end = v[keep].astype(U), np.minimum(w[keep], 64), end[keep]
    words = np.zeros(int(first[-1]) // 8 + 2, U)
    if len(v):
        start = end - w
        at, off = start >> 6, start & 63
        over = off + w - 64  # bits that belong to the next word
        here = np.where(over > 0, v >> np.maximum(over, 0).astype(U), v << np.maximum(-over, 0).astype(U))
        new = np.flatnonzero(np.append(True, at[1:] != at[:-1]))
        words[at[new]] = np.bitwise_or.reduceat(here, new)
        spill = over > 0
        words[at[spill] + 1] |= v[spill] << (64 - over[spill]).astype(U)
    raw = words.astype(">u8").tobytes()
    return [raw[a:z] for a, z in zip(first[:-1].tolist(), first[1:].tolist())], bits


class Lanes:
    """Readers of all blocks at once; `at` holds each lane's next bit."""

    def __init__(self, payloads: list[bytes]):
        size = np.array([len(p) for p in payloads], np.int64)
        self.first = np.append(0, np.cumsum(size)) * 8
        self.at = self.first[:-1].copy()
        raw = b"".join(payloads) + bytes(24)
        self.data = np.frombuffer(raw, np.uint8)
        self.words = np.ndarray((len(raw) - 8,), ">u8", raw, strides=(1,))
        self.count = len(payloads)

    def peek(self, p: np.ndarray) -> np.ndarray:
        """The 64 bits from each position."""
        byte, r = p >> 3, (p & 7).astype(U)
        return (self.words[byte].astype(U) << r) | (self.data[byte + 8].astype(U) >> (U(8) - r))

    def read(self, p: np.ndarray, w) -> np.ndarray:
        w = np.broadcast_to(np.asarray(w, np.int64), p.shape)
        return np.where(w > 0, self.peek(p) >> np.clip(64 - w, 0, 63).astype(U), U(0)).astype(np.int64)

    def take(self, k: np.ndarray, w) -> np.ndarray:
        """The next w bits of lanes k."""
        out = self.read(self.at[k], w)
        self.at[k] += w
        return out

    def unary(self, k: np.ndarray) -> np.ndarray:
        """Zeros before the next one of lanes k."""
        out = np.zeros(len(k), np.int64)
        todo = np.arange(len(k))
        while len(todo):
            zeros = 64 - bit_length(self.peek(self.at[k[todo]]))
            out[todo] += zeros
            self.at[k[todo]] += np.where(zeros < 64, zeros + 1, 64)
            todo = todo[zeros == 64]
        return out

    def strided(self, n: np.ndarray, stride: np.ndarray, skip, w) -> np.ndarray:
        """Of each lane n fields of w bits, `stride` apart from its position + skip, lane after lane; positions stay."""
        lane, i = ranges(n)
        return self.read(self.at[lane] + i * np.broadcast_to(stride, n.shape)[lane] + np.broadcast_to(skip, n.shape)[lane], np.broadcast_to(w, n.shape)[lane])

    def run(self, n: np.ndarray, w: np.ndarray) -> np.ndarray:
        """The next n fields of w bits of every lane."""
        out = self.strided(n, w, 0, w)
        self.at += n * w
        return out

    def ones(self, n: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Zeros before each of the next n ones of every lane; a lane's bits go up to ends and hold no others."""
        bits = np.flatnonzero(np.unpackbits(self.data))
        lane, i = ranges(n)
        at = bits[np.searchsorted(bits, self.at)[lane] + i] if len(lane) else np.zeros(0, np.int64)
        before = np.where(i > 0, np.append(0, at[:-1]) + 1, self.at[lane]) if len(lane) else at
        self.at = np.where(n > 0, ends, self.at)
        return at - before


def ranges(n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(lane, place in it) of n[lane] items of every lane."""
    lane = np.repeat(np.arange(len(n)), n)
    return lane, np.arange(len(lane)) - np.repeat(np.cumsum(n) - n, n)

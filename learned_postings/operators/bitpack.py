"""Bit packing of integer arrays: sign and magnitude, zigzag, patched frames, segment descriptors."""

from __future__ import annotations

import numpy as np

FRAME = 256
FRAME_HEADER = 6 + 9 + 6  # width, exceptions, their width


def to_bits(values: np.ndarray, width: int) -> np.ndarray:
    """Matrix of bits, most significant first."""
    v = values.astype(np.uint64)
    return ((v[:, None] >> np.arange(width - 1, -1, -1, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8)


def from_bits(bits: np.ndarray, width: int) -> np.ndarray:
    if not width:
        return np.zeros(0, np.int64)
    m = bits.reshape(-1, width).astype(np.uint64)
    return (m << np.arange(width - 1, -1, -1, dtype=np.uint64)).sum(axis=1, dtype=np.uint64).astype(np.int64)


def width_of(eps: int) -> int:
    """Bits of a residual in [-eps, eps]."""
    return int(eps).bit_length() + 1 if eps else 0


def pack_residuals(r: np.ndarray, eps: int) -> bytes:
    """A sign bit and the magnitude of every residual."""
    w = width_of(eps)
    if not w:
        return b""
    return np.packbits(to_bits(np.abs(r) | ((r < 0).astype(np.int64) << (w - 1)), w)).tobytes()


def unpack_residuals(data: bytes, n: int, eps: int) -> np.ndarray:
    w = width_of(eps)
    if not w:
        return np.zeros(n, np.int64)
    v = from_bits(np.unpackbits(np.frombuffer(data, np.uint8), count=n * w), w)
    mag = v & ((1 << (w - 1)) - 1)
    return np.where(v >> (w - 1), -mag, mag)


def residual_at(data: bytes, i: int, eps: int) -> int:
    """One residual, from the bytes that hold it."""
    w = width_of(eps)
    if not w:
        return 0
    a, b = i * w, (i + 1) * w
    v = int.from_bytes(data[a // 8 : -(-b // 8)], "big") >> (-b % 8) & ((1 << w) - 1)
    mag = v & ((1 << (w - 1)) - 1)
    return -mag if v >> (w - 1) else mag


def zigzag(v: np.ndarray) -> np.ndarray:
    return (v << 1) ^ (v >> 63)


def unzigzag(z: np.ndarray) -> np.ndarray:
    return (z >> 1) ^ -(z & 1)


def residual_gaps(r: np.ndarray) -> np.ndarray:
    return np.diff(r, prepend=0)


def bit_lengths(v: np.ndarray) -> np.ndarray:
    """Bits of non-negative integers, exactly."""
    v = v.astype(np.uint64)
    high = v >> np.uint64(32)
    big = high != 0
    return np.where(big, 32, 0) + np.frexp(np.where(big, high, v).astype(np.float64))[1].astype(np.int64)


def frame_plan(lengths: np.ndarray) -> tuple[int, int, int]:
    """Cheapest low width of a frame: (width, exceptions, bits of the frame)."""
    top = int(lengths.max(initial=0))
    n = len(lengths)
    hist = np.bincount(lengths, minlength=top + 1)
    above = n - np.cumsum(hist)  # values longer than b bits
    b = np.arange(top + 1)
    cost = FRAME_HEADER + n * b + above * (8 + top - b)
    k = int(cost.argmin())
    return k, int(above[k]), int(cost[k])


def pfor_encode(v: np.ndarray) -> tuple[bytes, int]:
    """Frames of 256 values: low bits of all, positions and high bits of the few that are longer."""
    parts, bits = [], 0
    for a in range(0, len(v), FRAME):
        f = v[a : a + FRAME]
        lengths = bit_lengths(f)
        b, n_exc, cost = frame_plan(lengths)
        top = int(lengths.max(initial=0))
        at = np.flatnonzero(lengths > b)
        parts += [to_bits(np.array([b]), 6), to_bits(np.array([n_exc]), 9), to_bits(np.array([top - b]), 6)]
        if b:
            parts.append(to_bits(f & ((1 << b) - 1), b))
        if n_exc:
            parts += [to_bits(at, 8), to_bits(f[at] >> b, top - b)]
        bits += cost
    return (np.packbits(np.concatenate([p.ravel() for p in parts])).tobytes() if parts else b""), bits


def pfor_size(v: np.ndarray) -> int:
    """Bits of pfor_encode(), all frames at once."""
    frames = -(-len(v) // FRAME)
    lengths, frame = bit_lengths(v), np.arange(len(v)) // FRAME
    top = int(lengths.max(initial=0))
    hist = np.bincount(frame * (top + 1) + lengths, minlength=frames * (top + 1)).reshape(frames, top + 1)
    n = hist.sum(axis=1, keepdims=True)
    above = n - np.cumsum(hist, axis=1)
    b, most = np.arange(top + 1), np.maximum.reduceat(lengths, np.arange(0, len(v), FRAME))[:, None] if frames else 0
    cost = FRAME_HEADER + n * b + above * (8 + most - b)
    return int(np.where(b <= most, cost, cost.max(initial=0)).min(axis=1).sum()) if frames else 0


def pfor_decode(data: bytes, n: int) -> np.ndarray:
    bits, at, out = np.unpackbits(np.frombuffer(data, np.uint8)), 0, []

    def take(count: int, width: int) -> np.ndarray:
        nonlocal at
        v = from_bits(bits[at : at + count * width], width) if width else np.zeros(count, np.int64)
        at += count * width
        return v

    while n > 0:
        m = min(n, FRAME)
        b, n_exc, rest = int(take(1, 6)[0]), int(take(1, 9)[0]), int(take(1, 6)[0])
        v = take(m, b)
        if n_exc:
            place = take(n_exc, 8)
            v[place] |= take(n_exc, rest) << b
        out.append(v)
        n -= m
    return np.concatenate(out) if out else np.zeros(0, np.int64)


def pack_segment(dx: int, dy: int, x_lo: int, y_lo: int, s: int, eps: int) -> bytes:
    """17 bytes: 24 bits of dy, 16 of dx, 32 each of the biased y_lo, x_lo and s."""
    return b"".join(x.to_bytes(k, "big") for x, k in ((dy, 3), (dx, 2), (y_lo + eps, 4), (x_lo, 4), (s, 4)))


def unpack_segment(data: bytes, eps: int) -> tuple[int, int, int, int, int]:
    f = [int.from_bytes(data[a:b], "big") for a, b in ((0, 3), (3, 5), (5, 9), (9, 13), (13, 17))]
    return f[1], f[0], f[3], f[2] - eps, f[4]

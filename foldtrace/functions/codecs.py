"""Codecs of one buffer of doubles: lossless, error-bounded predictive (relative) and block transform (absolute)."""

from __future__ import annotations

import heapq
import math
import struct
from collections import Counter

import numpy as np
import zstandard


def _squeeze(data: bytes) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(data)


def _open(data: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(data, max_output_size=1 << 30)


def _zigzag(x: np.ndarray) -> np.ndarray:
    return ((x << 1) ^ (x >> 63)).astype(np.uint64)


def _unzigzag(z: np.ndarray) -> np.ndarray:
    return (z >> np.uint64(1)).astype(np.int64) ^ -(z & np.uint64(1)).astype(np.int64)


def pack_ints(x: np.ndarray) -> bytes:
    """Whole numbers as byte planes of their zigzag form, the lowest first, as many as the largest needs."""
    z = _zigzag(x.astype(np.int64))
    planes = max(1, (int(z.max()).bit_length() + 7) // 8) if len(z) else 1
    return bytes([planes]) + z.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :planes].T.tobytes()


def unpack_ints(data: bytes, n: int) -> np.ndarray:
    planes = data[0]
    full = np.zeros((n, 8), dtype=np.uint8)
    full[:, :planes] = np.frombuffer(data, dtype=np.uint8, offset=1, count=planes * n).reshape(planes, n).T
    return _unzigzag(full.reshape(-1).view("<u8"))


def lossless_encode(v: np.ndarray) -> bytes:
    return _squeeze(v.astype("<f8").tobytes())


def lossless_decode(data: bytes, n: int) -> np.ndarray:
    return np.frombuffer(_open(data), dtype="<f8", count=n)


def predictive_encode(v: np.ndarray, rel: float) -> bytes:
    """Logarithms on a grid of step 2 ln(1 + rel): each is within half a step, so values are within rel both ways.
    The grid number before predicts the next. Zeros and signs are bit maps, what can't be kept in bound is raw."""
    step = 2 * math.log1p(rel) * (1 - 1e-9)
    usual = np.isfinite(v) & (v != 0)
    with np.errstate(divide="ignore", invalid="ignore"):
        grid = np.where(usual, np.round(np.log(np.abs(v)) / step), 0).astype(np.int64)
        back = np.exp(grid * step)
        good = usual & (np.abs(back - np.abs(v)) <= rel * np.abs(v))
    grid[~good] = 0
    raw = ~good & (v != 0)
    moves = np.diff(grid, prepend=0)
    body = pack_ints(moves) + np.packbits(v == 0).tobytes() + np.packbits(np.signbit(v)).tobytes() + np.packbits(raw).tobytes() + v[raw].astype("<f8").tobytes()
    return _squeeze(struct.pack("<d", step) + body)


def predictive_decode(data: bytes, n: int) -> np.ndarray:
    d = _open(data)
    step, at = struct.unpack("<d", d[:8])[0], 8
    moves = unpack_ints(d[at:], n)
    at += 1 + d[at] * n
    maps, width = [], -(-n // 8)
    for _ in range(3):
        maps.append(np.unpackbits(np.frombuffer(d, dtype=np.uint8, offset=at, count=width), count=n).astype(bool))
        at += width
    out = np.exp(np.cumsum(moves) * step)
    out[maps[0]] = 0
    out[maps[1]] *= -1
    out[maps[2]] = np.frombuffer(d, dtype="<f8", offset=at)
    return out


def block_encode(v: np.ndarray, tol: float) -> bytes:
    """Blocks of four on a power-of-two grid within tol (lower bit planes are never written), averages and
    differences in two levels, byte planes. Values off the grid's range are raw."""
    unit = 2.0 ** math.floor(math.log2(2 * tol))
    n = len(v)
    padded = np.concatenate([v, np.repeat(v[-1:], -n % 4)]) if n else v
    safe = np.isfinite(padded) & (np.abs(padded) < unit * 2**50)
    whole = np.where(safe, np.round(np.where(safe, padded, 0) / unit), 0).astype(np.int64)
    raw = ~safe | (np.abs(whole * unit - np.where(safe, padded, 0)) > tol)
    a, b, c, d = whole.reshape(-1, 4).T
    d1, d2 = b - a, d - c
    m1, m2 = a + (d1 >> 1), c + (d2 >> 1)
    d3 = m2 - m1
    top = np.diff(m1 + (d3 >> 1), prepend=0)
    body = b"".join(pack_ints(x) for x in (top, d3, d1, d2)) + np.packbits(raw).tobytes() + padded[raw].astype("<f8").tobytes()
    return _squeeze(struct.pack("<d", unit) + body)


def block_decode(data: bytes, n: int) -> np.ndarray:
    raw_data = _open(data)
    unit, at, k = struct.unpack("<d", raw_data[:8])[0], 8, -(-n // 4)
    parts = []
    for _ in range(4):
        parts.append(unpack_ints(raw_data[at:], k))
        at += 1 + raw_data[at] * k
    top, d3, d1, d2 = parts
    m1 = np.cumsum(top) - (d3 >> 1)
    m2 = m1 + d3
    a, c = m1 - (d1 >> 1), m2 - (d2 >> 1)
    out = np.stack([a, a + d1, c, c + d2], axis=1).ravel() * unit
    width = -(-len(out) // 8)
    mask = np.unpackbits(np.frombuffer(raw_data, dtype=np.uint8, offset=at, count=width), count=len(out)).astype(bool)
    out[mask] = np.frombuffer(raw_data, dtype="<f8", offset=at + width)
    return out[:n]


CODECS = {
    "lossless": (lambda v, p: lossless_encode(v), lossless_decode),
    "predictive": (predictive_encode, predictive_decode),
    "block": (block_encode, block_decode),
}


def huffman_lengths(counts: dict[int, int]) -> dict[int, int]:
    """Code length of each symbol."""
    if len(counts) == 1:
        return dict.fromkeys(counts, 1)
    heap = [(n, k, (s,)) for k, (s, n) in enumerate(sorted(counts.items()))]
    heapq.heapify(heap)
    out: Counter = Counter()
    k = len(heap)
    while len(heap) > 1:
        a, b = heapq.heappop(heap), heapq.heappop(heap)
        for s in a[2] + b[2]:
            out[s] += 1
        heapq.heappush(heap, (a[0] + b[0], k, a[2] + b[2]))
        k += 1
    return dict(out)

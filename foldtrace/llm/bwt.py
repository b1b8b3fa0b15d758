"""Suffix order, Burrows-Wheeler transform and threshold-bounded interval expansion with NumPy."""

from __future__ import annotations

import numpy as np


def suffix_order(x: np.ndarray, least: int) -> tuple[np.ndarray, int, np.ndarray]:
    """(order, q, edges): starts of all suffixes of the byte string x, ordered by at least their first ``least``
    bytes (bytes past the end count as 0), and the places of the order where the first q bytes change. The compared
    length triples from 8 until it is enough; q is the longest of them within a fifth of least, or 0."""
    n = len(x)
    padded = np.concatenate([x, np.zeros(8, dtype=np.uint8)])
    key = np.zeros(n, dtype=np.uint64)
    for k in range(8):
        key = key << np.uint64(8) | padded[k : n + k].astype(np.uint64)
    bits = np.uint64((n + 1).bit_length())
    fold = 3 if 3 * int(bits) <= 64 else 2
    length, kept, q = 8, None, 0
    while True:
        order = np.argsort(key)
        s = key[order]
        rank = np.empty(n, dtype=np.uint64)
        rank[order] = np.concatenate([[0], np.cumsum(s[1:] != s[:-1])]).astype(np.uint64)
        if length * 5 <= least:
            kept, q = rank, length
        if length >= least:
            edges = np.zeros(0, dtype=np.int64) if kept is None else np.flatnonzero(np.diff(kept[order])) + 1
            return order, q, edges
        key = rank
        for k in range(1, fold):
            other = np.zeros(n, dtype=np.uint64)
            other[: max(0, n - k * length)] = rank[k * length :] + np.uint64(1)
            key = key << bits | other
        length *= fold


def long_prefixes(x: np.ndarray, order: np.ndarray, q: int, edges: np.ndarray, least: int) -> np.ndarray:
    """For each place i of the suffix order, whether suffixes i - 1 and i share at least ``least`` bytes.

    Breadth first over lengths: an interval of suffixes that begin with a string w is extended to the left by each
    byte that precedes one of them, which gives the interval of each cw from the transform alone. An interval of
    length l that ends before place i settles that i shares l - 1 bytes, if no shorter one did. Only intervals that
    settle a place are extended further; places not settled when ``least`` is reached share more. The first
    intervals are those of all strings of q bytes, whose ends the sort has settled."""
    n = len(x)
    before = np.concatenate([x[-1:], x[:-1]])[order]  # the transform; the first suffix is preceded by the last byte
    by_byte = np.argsort(before, kind="stable")
    step = np.empty(n, dtype=np.int64)
    step[by_byte] = np.arange(n)
    grouped = before[by_byte]
    same = np.flatnonzero(grouped[1:] == grouped[:-1])
    earlier = np.full(n, -1, dtype=np.int64)
    earlier[by_byte[same + 1]] = by_byte[same]
    later = np.full(n, n, dtype=np.int64)
    later[by_byte[same]] = by_byte[same + 1]

    open_ = np.ones(n + 1, dtype=bool)
    open_[edges] = False
    lo, hi = np.concatenate([[0], edges]), np.concatenate([edges, [n]])
    for _ in range(q, least):
        size = hi - lo
        one = size == 1
        new_lo = step[lo[one]]
        new_hi = new_lo + 1
        if not one.all():
            a, b, size = lo[~one], hi[~one], size[~one]
            start = np.cumsum(size) - size
            owner = np.repeat(np.arange(len(a)), size)
            at = np.arange(len(owner)) + (a - start)[owner]
            first = np.flatnonzero(earlier[at] < a[owner])
            last = np.flatnonzero(later[at] >= b[owner])
            begin, end = step[at[first]], step[at[last]] + 1
            # bytes of one interval map to disjoint ranges in byte order, so both sides line up once sorted
            wide = np.int64(n + 2)
            begin = begin[np.argsort(owner[first] * wide + begin)]
            end = end[np.argsort(owner[last] * wide + end)]
            new_lo, new_hi = np.concatenate([new_lo, begin]), np.concatenate([new_hi, end])
        settles = open_[new_hi]
        lo, hi = new_lo[settles], new_hi[settles]
        open_[hi] = False
        if not len(lo):
            break
    shared = open_[:n].copy()
    shared[:1] = False
    return shared


def repeated_starts(parts: list[bytes], least: int) -> list[np.ndarray]:
    """For each UTF-8 string, the starts of those of its substrings of ``least`` bytes that start at another place of
    any of the strings too. Strings are parted by the byte 255, which UTF-8 never uses."""
    x = np.frombuffer(b"\xff".join([*parts, b""]), dtype=np.uint8)
    if len(x) == 0:
        return [np.zeros(0, dtype=np.int64) for _ in parts]
    order, q, edges = suffix_order(x, least)
    shared = long_prefixes(x, order, q, edges, least)
    near = shared | np.concatenate([shared[1:], [False]])
    hit = np.zeros(len(x), dtype=bool)
    hit[order[near]] = True
    out, at = [], 0
    for p in parts:
        starts = max(0, len(p) - least + 1)
        out.append(np.flatnonzero(hit[at : at + starts]))
        at += len(p) + 1
    return out

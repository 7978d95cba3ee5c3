"""Vectorised hashing of words and shingles over Arrow text buffers (no per-word Python)."""
from __future__ import annotations

import numpy as np

U64 = np.uint64
_ODD = U64(0x9E3779B97F4A7C15)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift, multiply)."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> U64(27))
    x = x * U64(0x94D049BB133111EB)
    return x ^ (x >> U64(31))


BLANK = np.zeros(256, bool)
BLANK[[0x20, 9, 10, 11, 12, 13]] = True
_lower = np.arange(256, dtype=np.uint8)
_lower[65:91] += 32
#: A random 64-bit value for each byte, alike for A-Z and a-z.
BYTE_VALUE = mix64((_lower.astype(np.uint64) + U64(1)) * _ODD)
BYTE_VALUE_CASED = mix64((np.arange(256, dtype=np.uint64) + U64(1)) * _ODD)
_powers = np.ones(1, np.uint64)


def powers(n: int) -> np.ndarray:
    """1, P, P^2, ... modulo 2^64 for an odd P, at least ``n`` of them."""
    global _powers
    if len(_powers) < n:
        m = max(n, 2 * len(_powers), 1024)
        p = np.full(m, 0xD6E8FEB86659FD93, np.uint64)
        p[0] = 1
        _powers = np.multiply.accumulate(p)
    return _powers


def words_of(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start, end and document of each word of the concatenated texts."""
    if not len(raw):
        e = np.zeros(0, np.int64)
        return e, e, e
    solid = ~BLANK[raw]
    st, en = solid.copy(), solid.copy()
    st[1:] &= ~solid[:-1]
    en[:-1] &= ~solid[1:]
    nonempty = offsets[:-1] < offsets[1:]
    first, last = offsets[:-1][nonempty], offsets[1:][nonempty] - 1
    st[first] = solid[first]
    en[last] = solid[last]
    starts, ends = np.flatnonzero(st), np.flatnonzero(en) + 1
    return starts, ends, np.searchsorted(offsets, starts, "right") - 1


def span_hashes(raw: np.ndarray, starts: np.ndarray, ends: np.ndarray, fold_case: bool = True) -> np.ndarray:
    """A 64-bit hash of each span; spans are disjoint and ascending."""
    if not len(starts):
        return np.zeros(0, np.uint64)
    lengths = ends - starts
    total = int(lengths.sum())
    at = np.zeros(len(lengths), np.int64)
    np.cumsum(lengths[:-1], out=at[1:])
    inside = np.arange(total) - np.repeat(at, lengths)
    where = np.repeat(starts, lengths) + inside
    table = BYTE_VALUE if fold_case else BYTE_VALUE_CASED
    vals = table[raw[where]] * powers(int(lengths.max()))[inside]
    return mix64(np.add.reduceat(vals, at) + lengths.astype(np.uint64) * _ODD)


def windows_hash(h: np.ndarray, n: int, salt: int = 0) -> np.ndarray:
    """Hash of every run of ``n`` successive values of ``h``; len(h) - n + 1 of them."""
    m = len(h) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint64)
    acc = np.full(m, (salt * 2 + 1) & 0xFFFFFFFFFFFFFFFF, np.uint64)
    for k in range(n):
        acc = acc * U64(0xD1342543DE82EF95) + h[k:k + m]
    return mix64(acc)


def shingle_sets(raw: np.ndarray, offsets: np.ndarray, n: int = 5) -> list[np.ndarray]:
    """Sorted distinct hashed n-word shingles of each text, letter case folded for A-Z.

    A text of fewer than n words is one shingle of all its words; one without words is empty.
    """
    starts, ends, doc = words_of(raw, offsets)
    h = span_hashes(raw, starts, ends)
    bounds = np.searchsorted(doc, np.arange(len(offsets)))
    grams = windows_hash(h, n)
    out = []
    for d in range(len(offsets) - 1):
        a, b = bounds[d], bounds[d + 1]
        if b - a >= n:
            out.append(np.unique(grams[a:b - n + 1]))
        elif b > a:
            out.append(windows_hash(h[a:b], int(b - a), salt=int(b - a)))
        else:
            out.append(np.zeros(0, np.uint64))
    return out

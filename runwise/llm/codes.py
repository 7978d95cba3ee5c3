"""Code points of many texts in one array, lower-cased, with everything but letters as 0."""
from __future__ import annotations

import functools
import sys

import numpy as np


@functools.cache
def letter_table() -> np.ndarray:
    """For each code point its lower-case letter, or 0 where it is no letter."""
    out = np.zeros(sys.maxunicode + 1, np.uint32)
    for c in range(sys.maxunicode + 1):
        ch = chr(c)
        if ch.isalpha():
            low = ch.lower()
            out[c] = ord(low) if len(low) == 1 else c
    return out


def letters(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Letters of the texts, each text preceded by a 0 and the whole followed by one; start offsets.

    Text k is ``codes[off[k]:off[k + 1]]`` (its leading 0 included); codes has one more 0 at its end.
    """
    raw = np.frombuffer(("\n" + "\n".join(texts) + "\n").encode("utf-32-le", "surrogatepass"), np.uint32)
    lengths = np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts))
    off = np.zeros(len(texts) + 1, np.int64)
    np.cumsum(lengths, out=off[1:])
    return letter_table()[raw], off


def mix32(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint32(16))
    x = x * np.uint32(0x7FEB352D)
    x = x ^ (x >> np.uint32(15))
    return x * np.uint32(0x846CA68B)


def gram_hashes(codes: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray]:
    """32-bit hashes of n-grams by start, and which are valid: no blank inside, not all blank.

    A blank may stand first or last, so word starts and ends have grams of their own.
    """
    m = len(codes) - n + 1
    if m <= 0:
        return np.zeros(0, np.uint32), np.zeros(0, bool)
    h = np.full(m, n * 0x01000193, np.uint32)
    for k in range(n):
        h = h * np.uint32(0x9E3779B1) + codes[k:k + m]
    solid = codes != 0
    if n == 1:
        ok = solid[:m].copy()
    elif n == 2:
        ok = solid[:m] | solid[1:1 + m]
    else:
        ok = solid[1:1 + m].copy()
        for k in range(2, n - 1):
            ok &= solid[k:k + m]
    return mix32(h), ok


def without_repeats(codes: np.ndarray, off: np.ndarray) -> np.ndarray:
    """The codes with each word that equals the word before it in its text blanked out; texts start at ``off``."""
    solid = codes != 0
    start = np.flatnonzero(solid[1:] & ~solid[:-1]) + 1
    if len(start) < 2:
        return codes
    word = np.cumsum(np.concatenate([[False], solid[1:] & ~solid[:-1]]))
    inside = (np.arange(len(codes)) - np.concatenate([[0], start])[word]).astype(np.uint32)
    h = np.where(solid, mix32(codes * np.uint32(0x9E3779B1) + inside * np.uint32(0x85EBCA77)), np.uint32(0))
    total = np.add.reduceat(h.astype(np.uint64), start)
    text = np.searchsorted(off, start, "right")
    again = np.concatenate([[False, False], (total[1:] == total[:-1]) & (text[1:] == text[:-1])])
    return np.where(again[word], np.uint32(0), codes)

"""Hashed text features of whole texts, vectorised over code points and words."""

from __future__ import annotations

import sys

import numpy as np
import xxhash

_MIX = np.uint32(0x9E3779B1)
_TABLES: dict[str, np.ndarray] = {}


def _fold() -> np.ndarray:
    """Code point to lower-case code point for letters, blank for all else."""
    if "fold" not in _TABLES:
        fold = np.full(sys.maxunicode + 1, 32, np.uint32)
        for c in (*range(0xD800), *range(0xE000, sys.maxunicode + 1)):
            s = chr(c)
            if s.isalpha():
                low = s.lower()
                fold[c] = ord(low) if len(low) == 1 else c
        _TABLES["fold"] = fold
    return _TABLES["fold"]


def folded(text: str) -> np.ndarray:
    """Lower-case letters of ``text``, each run of other characters one blank."""
    points = _fold()[np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32)]
    blank = points == 32
    keep = ~blank
    keep[1:] |= blank[1:] & ~blank[:-1]
    out = np.empty(int(keep.sum()) + 2, np.uint32)
    out[0] = out[-1] = 32
    out[1:-1] = points[keep]
    return out


def has_letter(points: np.ndarray) -> bool:
    return bool((points != 32).any())


def _scatter(h: np.ndarray, bits: int) -> np.ndarray:
    h = h * _MIX
    h ^= h >> np.uint32(15)
    h *= np.uint32(0x85EBCA6B)
    return h >> np.uint32(32 - bits)


def gram_counts(points: np.ndarray, bits: int, sizes=(1, 2, 3)) -> np.ndarray:
    """Counts of the hashed character n-grams of folded text."""
    total = np.zeros(1 << bits, np.int64)
    h = np.zeros(len(points), np.uint32)
    for n in range(1, max(sizes) + 1):
        if len(points) < n:
            break
        h = h[: len(points) - n + 1] * np.uint32(1000003) + points[n - 1 :]
        if n in sizes:
            total += np.bincount(_scatter(h + np.uint32(n), bits), minlength=1 << bits)
    return total


#: Letters of a word that are hashed side by side with those of all other words.
STRIDE = 48


def word_features(points: np.ndarray, bits: int, stems=(4, 6)) -> np.ndarray:
    """Distinct hashed words of folded text, whole, and their beginnings of given lengths."""
    letter = points != 32
    starts = np.flatnonzero(letter[1:] & ~letter[:-1]) + 1
    if not len(starts):
        return np.zeros(0, np.int64)
    ends = np.flatnonzero(letter[:-1] & ~letter[1:]) + 1
    # hashes of all words at once: letter by letter over those long enough
    length, h = ends - starts, np.zeros(len(starts), np.uint32)
    found, live = [], np.arange(len(starts))
    for k in range(int(min(length.max(), STRIDE))):
        live = live[length[live] > k]
        h[live] = h[live] * np.uint32(1000003) + points[starts[live] + k]
        if k + 1 in stems:
            found.append(_scatter(h[live] + np.uint32(k + 1), bits))
    # the rare longer words: all further letters at once, word by word
    for i in np.flatnonzero(length > STRIDE):
        h[i] ^= np.uint32(xxhash.xxh32_intdigest(points[starts[i] + STRIDE : ends[i]].tobytes()))
    found.append(_scatter(h ^ np.uint32(0x5BD1E995), bits))
    return np.unique(np.concatenate(found)).astype(np.int64)

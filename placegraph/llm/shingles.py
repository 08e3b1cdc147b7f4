"""Hashed word shingles of whole texts, computed for all words of a text at once."""

from __future__ import annotations

import numpy as np
import xxhash

_BASE_INT = 0x9E3779B97F4A7C15
_BASE = np.uint64(_BASE_INT)
_INVERSE = np.uint64(pow(_BASE_INT, -1, 1 << 64))
_POWERS: dict[str, np.ndarray] = {"up": np.ones(1, np.uint64), "down": np.ones(1, np.uint64)}

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, bool)
_BLANK[[0x20, *range(0x09, 0x0E)]] = True


def powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2^64, at least ``n`` of each."""
    if len(_POWERS["up"]) < n:
        size = max(n, 2 * len(_POWERS["up"]), 4096)
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            steps = np.full(size, base, np.uint64)
            steps[0] = 1
            _POWERS[name] = np.multiply.accumulate(steps)
    return _POWERS["up"], _POWERS["down"]


def prefix_hashes(raw: np.ndarray) -> np.ndarray:
    """c with c[j] - c[i] the polynomial hash of bytes i..j-1, still times base^i."""
    up, _ = powers(len(raw) + 1)
    out = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + np.uint64(1)) * up[: len(raw)], out=out[1:])
    return out


def mix(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0xBF58476D1CE4E5B9)
    h = (h ^ (h >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def window_hashes(raw: np.ndarray, width: int) -> np.ndarray:
    """Hash of every run of ``width`` bytes, from those of its halves: no table is needed."""
    h, size = raw.astype(np.uint64) + np.uint64(1), 1
    out, done, bit = None, 0, 1
    while bit <= width:
        if width & bit:
            # what is hashed so far is put behind the run of ``bit`` bytes
            if out is None:
                out = h
            else:
                n = len(h) - done
                out = h[:n] * np.uint64(pow(_BASE_INT, done, 1 << 64)) + out[bit : bit + n]
            done += bit
        bit *= 2
        if bit <= width:
            n = len(h) - size
            h = h[:n] * np.uint64(pow(_BASE_INT, size, 1 << 64)) + h[size:]
            size *= 2
    return mix(out[: len(raw) - width + 1])


#: Bytes hashed at once, and the longest word that is hashed beside others.
BLOCK, LONG = 1 << 16, 1 << 12


def word_hashes(text: str) -> np.ndarray:
    """64-bit hashes of the words (runs of other than blank and U+0009 to U+000D), with
    A-Z in lower case. Words are taken by blocks, so tables stay small for any text."""
    raw = _LOWER[np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)]
    inside = np.zeros(len(raw) + 2, np.int8)
    inside[1:-1] = ~_BLANK[raw]
    edges = np.flatnonzero(np.diff(inside))
    starts, ends = edges[::2], edges[1::2]
    out = np.zeros(len(starts), np.uint64)
    _, down = powers(BLOCK + LONG + 1)
    for low in range(0, len(raw), BLOCK):
        a, b = np.searchsorted(starts, [low, low + BLOCK])
        if a == b:
            continue
        c = prefix_hashes(raw[low : low + BLOCK + LONG])
        first, last = starts[a:b] - low, np.minimum(ends[a:b] - low, len(c) - 1)
        out[a:b] = mix((c[last] - c[first]) * down[first] + (last - first).astype(np.uint64))
    for i in np.flatnonzero(ends - starts > LONG):
        out[i] = xxhash.xxh3_64_intdigest(raw[starts[i] : ends[i]].tobytes())
    return out


def shingle_set(text: str | None, words: int) -> np.ndarray:
    """Sorted distinct hashes of the word shingles; a text of fewer words is one shingle,
    one without words has none."""
    w = word_hashes(text or "")
    if not len(w):
        return w
    k = min(words, len(w))
    h = np.zeros(len(w) - k + 1, np.uint64)
    for j in range(k):
        h = h * np.uint64(0xD6E8FEB86659FD93) + w[j : len(w) - k + 1 + j]
    return np.unique(mix(h + np.uint64(k)))

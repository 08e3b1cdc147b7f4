"""MD5 of many short texts at once, on arrays of machine words."""

from __future__ import annotations

import hashlib
from math import sin

import numpy as np

#: Bytes of a text that one block holds, and texts digested at once (the arrays of more leave a
#: core's cache, those of fewer take longer to call than to compute).
BLOCK, TEXTS = 55, 1 << 15
_MASK = 0xFFFFFFFF
_STATE = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_ADDED = [int(abs(sin(i + 1)) * 2**32) for i in range(64)]
_TURN = [t for row in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for _ in range(4) for t in row]
_LEFT, _RIGHT = ([np.array(x, np.uint32) for x in turns] for turns in (_TURN, [32 - t for t in _TURN]))
_PLUS = [np.array(x, np.uint32) for x in _ADDED]
_WORD = [(i, 5 * i + 1, 3 * i + 5, 7 * i)[i // 16] % 16 for i in range(64)]


class Ends:
    """Texts, at most ``TEXTS`` of them, to be digested after common beginnings."""

    def __init__(self, texts: list[bytes]):
        self.texts = texts
        self.size = np.array([len(x) for x in texts], np.int64)
        self.wide = int(self.size.max(initial=0))
        self.bytes = np.zeros((len(texts), self.wide + 1), np.uint8)
        held = np.arange(self.wide + 1) < self.size[:, None]
        self.bytes[held] = np.frombuffer(b"".join(texts), np.uint8)
        self.bytes[np.arange(len(texts)), self.size] = 0x80
        self.made: dict[int, list] = {}

    def words(self, before: int) -> list:
        """The words of a block whose first ``before`` bytes are left open; 0 where all are."""
        if before not in self.made:
            block = np.zeros((len(self.texts), 64), np.uint8)
            block[:, before : before + self.wide + 1] = self.bytes
            words = np.ascontiguousarray(block.view("<u4").T)
            used = range(before // 4, (before + self.wide) // 4 + 1)
            self.made[before] = [words[k] if k in used else 0 for k in range(14)] + [((before + self.size) * 8).astype(np.uint32), 0]
        return self.made[before]


def draws(start: bytes, ends: Ends, at: np.ndarray | None = None) -> np.ndarray:
    """First seven hex digits of the MD5 of ``start`` and each of the ends (``at`` some of them)."""
    n, before = len(ends.texts) if at is None else len(at), len(start)
    if before + ends.wide > BLOCK:
        some = ends.texts if at is None else [ends.texts[k] for k in at]
        return np.array([int(hashlib.md5(start + x).hexdigest()[:7], 16) for x in some], np.uint32)
    words = [w if isinstance(w, int) or at is None else w[at] for w in ends.words(before)]
    for k in range(-(-before // 4)):
        fixed = int.from_bytes(start[4 * k : 4 * k + 4], "little")
        words[k] = fixed if isinstance(words[k], int) else words[k] | np.uint32(fixed)
    a, b, c, d = _STATE
    step = 0
    while isinstance(words[_WORD[step]], int) and step < 14:  # the same for all texts
        f = (a + (d ^ (b & (c ^ d))) + _ADDED[step] + words[_WORD[step]]) & _MASK
        f = (f << _TURN[step] | f >> (32 - _TURN[step])) & _MASK
        a, b, c, d = d, (b + f) & _MASK, b, c
        step += 1
    a, b, c, d = (np.full(n, x, np.uint32) for x in (a, b, c, d))
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(step, 61):  # the last three steps leave the first word as it is
        if i < 16:
            np.bitwise_xor(c, d, out=f)
            f &= b
            f ^= d
        elif i < 32:
            np.bitwise_xor(b, c, out=f)
            f &= d
            f ^= c
        elif i < 48:
            np.bitwise_xor(b, c, out=f)
            f ^= d
        else:
            np.invert(d, out=f)
            f |= b
            f ^= c
        f += a
        w = words[_WORD[i]]
        if isinstance(w, int):
            f += np.array((_ADDED[i] + w) & _MASK, np.uint32)
        else:
            f += _PLUS[i]
            f += w
        np.left_shift(f, _LEFT[i], out=t)
        f >>= _RIGHT[i]
        f |= t
        f += b
        a, b, c, d, f = d, f, b, c, a
    return (b + np.uint32(_STATE[0])).byteswap() >> np.uint32(4)

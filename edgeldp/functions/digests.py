"""The md5 uniforms of many pairs at once, for layouts that draw one for each pair.

Row by row, the messages ``seed|tag|u|v`` of one u differ in the digits of v alone, so the steps of
the digest run on arrays.  The draws are those of ``Prf.uniform``.
"""

from __future__ import annotations

import hashlib
import math
import struct

import numpy as np

#: Messages that pass the steps together; the arrays stay in a core's cache.
CHUNK = 32768
_MASK = 0xFFFFFFFF
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_SINES = tuple(int(abs(math.sin(i + 1)) * 2**32) for i in range(64))
_TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_WORDS = tuple((i, (5 * i + 1) % 16, (3 * i + 5) % 16, 7 * i % 16)[i // 16] for i in range(64))
#: The first word of the digest is complete after this many steps.
_STEPS = 61
_LEFT = tuple(np.array(_TURNS[i // 16][i % 4], np.uint32) for i in range(64))
_RIGHT = tuple(np.array(32 - _TURNS[i // 16][i % 4], np.uint32) for i in range(64))


def limit(eps: float) -> int:
    """A uniform is below the flip probability if its 52 bits are below this number."""
    return math.ceil(1 / (1 + math.exp(eps)) * 2**52)


def bits52(text: bytes) -> int:
    return int(hashlib.md5(text).hexdigest()[:13], 16)


class PairDraws:
    """Draws of pairs (u, v) with v in first..last."""

    def __init__(self, seed: int, tag: str, first: int, last: int):
        self.head, self.first, self.last = f"{seed}|{tag}|", first, last
        self._digits: dict[tuple[int, int], np.ndarray] = {}
        self._room = np.empty((6, CHUNK), np.uint32)

    def _table(self, shift: int, digits: int) -> tuple[int, np.ndarray]:
        """The first number of so many digits, and the words of all, each after ``shift`` bytes and with the mark of the end."""
        low = max(self.first, 10 ** (digits - 1))
        if (shift, digits) not in self._digits:
            v = np.arange(low, min(self.last, 10**digits - 1) + 1, dtype=np.int64)
            text = np.zeros((len(v), 4 * ((shift + digits) // 4 + 1)), np.uint8)
            for k in range(digits):
                text[:, shift + digits - 1 - k] = 48 + v // 10**k % 10
            text[:, shift + digits] = 0x80
            self._digits[shift, digits] = np.ascontiguousarray(text.view("<u4").T)
        return low, self._digits[shift, digits]

    def high(self, u: int, v: int):
        """First number and upper 32 of 52 bits of runs of the pairs (u, v..last)."""
        while v <= self.last:
            digits = len(str(v))
            end = min(self.last, 10**digits - 1, v + CHUNK - 1)
            yield v, self._run(f"{self.head}{u}|".encode(), digits, v, end)
            v = end + 1

    def _run(self, head: bytes, digits: int, v: int, end: int) -> np.ndarray:
        size, count = len(head) + digits, end - v + 1
        if size > 55:
            raise ValueError("a message has to fit one block")
        words = list(struct.unpack("<16I", (head + bytes(56 - len(head))) + struct.pack("<Q", 8 * size)))
        low, table = self._table(len(head) % 4, digits)
        at = len(head) // 4
        moving = {at + k: table[k, v - low : end - low + 1] for k in range(len(table))}
        a, b, c, d, t, s = (x[:count] for x in self._room)
        if words[at]:
            moving[at] = np.bitwise_or(moving[at], np.uint32(words[at]))
        one = _START
        for i in range(at):  # the same for all
            mix = (one[1] & one[2]) | (~one[1] & one[3])
            x = (one[0] + mix + _SINES[i] + words[i]) & _MASK
            turn = _TURNS[0][i % 4]
            one = (one[3], (one[1] + (x << turn | x >> 32 - turn)) & _MASK, one[1], one[2])
        for x, start in zip((a, b, c, d), one):
            x.fill(start)
        for i in range(at, _STEPS):
            if i < 16:
                np.bitwise_xor(c, d, out=t)
                np.bitwise_and(t, b, out=t)
                np.bitwise_xor(t, d, out=t)
            elif i < 32:
                np.bitwise_xor(b, c, out=t)
                np.bitwise_and(t, d, out=t)
                np.bitwise_xor(t, c, out=t)
            elif i < 48:
                np.bitwise_xor(b, c, out=t)
                np.bitwise_xor(t, d, out=t)
            else:
                np.invert(d, out=t)
                np.bitwise_or(t, b, out=t)
                np.bitwise_xor(t, c, out=t)
            np.add(t, a, out=t)
            w = _WORDS[i]
            if w in moving:
                np.add(t, moving[w], out=t)
                np.add(t, np.array(_SINES[i], np.uint32), out=t)
            else:
                np.add(t, np.array((_SINES[i] + words[w]) & _MASK, np.uint32), out=t)
            np.left_shift(t, _LEFT[i], out=s)
            np.right_shift(t, _RIGHT[i], out=t)
            np.bitwise_or(t, s, out=t)
            np.add(t, b, out=a)
            a, b, c, d = d, a, b, c
        np.add(b, np.uint32(_START[0]), out=s)
        return s.byteswap(inplace=True)

    def below(self, u: int, v: int, high: np.ndarray, bound: int) -> np.ndarray:
        """Whether the draws of (u, v), (u, v + 1), ... are below the bound of 52 bits."""
        top = bound >> 20
        if top > _MASK:
            return np.ones(len(high), bool)
        out = high < np.uint32(top)
        tie = high == np.uint32(top)
        if tie.any():
            for k in np.flatnonzero(tie).tolist():
                out[k] = bits52(f"{self.head}{u}|{v + k}".encode()) < bound
        return out

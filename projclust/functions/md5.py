"""MD5 of many short strings at once: ``<number>:<tag>`` for an array of numbers.

All digests of an array are computed side by side, step by step, as operations on 32-bit
words; a library call for each string costs about ten times as much.
"""

from __future__ import annotations

import math

import numpy as np

_SINES = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_SHIFTS = [(s, 32 - s) for four in ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21)) for s in four * 4]
_SHIFTS = [(np.uint32(s), np.uint32(t)) for s, t in _SHIFTS]
_PLACES = [*range(16), *[(5 * i + 1) % 16 for i in range(16)], *[(3 * i + 5) % 16 for i in range(16)], *[7 * i % 16 for i in range(16)]]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)


class Numbered:
    """Numbers as text with a colon, laid out once for the digests under several tags."""

    def __init__(self, ids: np.ndarray):
        self.n, self.groups = len(ids), []
        text = ids.astype(np.int64).astype("S20")
        raw = np.frombuffer(text.tobytes(), np.uint8).reshape(-1, 20)
        lengths = np.count_nonzero(raw, axis=1)
        for length in np.unique(lengths).tolist():
            rows = np.flatnonzero(lengths == length)
            block = np.zeros((len(rows), 24), np.uint8)
            block[:, :length], block[:, length] = raw[rows, :length], ord(":")
            words = np.ascontiguousarray(block.view("<u4").T).astype(np.uint32)
            self.groups.append((rows, length + 1, words[: length // 4 + 1]))

    def pieces(self, tag: str) -> list[np.ndarray]:
        """The four 32-bit quarters of each digest's hex digits, as unsigned numbers."""
        if len(self.groups) == 1:
            return _digests(*self.groups[0][1:], tag.encode())
        out = [np.empty(self.n, np.uint32) for _ in range(4)]
        for rows, head, words in self.groups:
            for whole, part in zip(out, _digests(head, words, tag.encode()), strict=True):
                whole[rows] = part
        return out


def _digests(head: int, words: np.ndarray, tag: bytes) -> list[np.ndarray]:
    """Digests of strings whose first ``head`` bytes are in ``words`` and that end in ``tag``."""
    if head + len(tag) > 55:
        raise ValueError("a tag must leave the string within one block")
    tail = np.frombuffer((bytes(head) + tag + b"\x80").ljust(56, b"\0") + (8 * (head + len(tag))).to_bytes(8, "little"), "<u4").tolist()
    n = words.shape[1]
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    f, g = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i, (place, (left, right)) in enumerate(zip(_PLACES, _SHIFTS, strict=True)):
        if i < 16:
            np.bitwise_xor(c, d, out=f)
            np.bitwise_and(f, b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif i < 32:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_and(f, d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif i < 48:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_xor(f, d, out=f)
        else:
            np.invert(d, out=f)
            np.bitwise_or(f, b, out=f)
            np.bitwise_xor(f, c, out=f)
        np.add(f, a, out=f)
        np.add(f, np.uint32((_SINES[i] + tail[place]) & 0xFFFFFFFF), out=f)
        if place < len(words):
            np.add(f, words[place], out=f)
        np.left_shift(f, left, out=g)
        np.right_shift(f, right, out=f)
        np.bitwise_or(f, g, out=f)
        np.add(f, b, out=f)
        a, b, c, d, f = d, f, b, c, a
    return [np.add(x, np.uint32(s), out=x).byteswap() for x, s in zip((a, b, c, d), _START, strict=True)]

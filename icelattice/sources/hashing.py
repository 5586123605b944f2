"""MD5 of many short texts at once, in numpy: one block for each text and salt, 32-bit words side by side."""

from __future__ import annotations

import hashlib
import math
from collections.abc import Sequence

import numpy as np

#: Texts hashed together: the words of a step stay in a core's cache.
CHUNK = 8192
#: Bytes of a block besides the mark behind the text and the length.
_ROOM = 55

_TURNS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_SINES = [int(abs(math.sin(i + 1)) * 4294967296) for i in range(64)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_WORD = [(i, 5 * i + 1, 3 * i + 5, 7 * i)[i // 16] % 16 for i in range(64)]


def _first_words(words: Sequence[np.ndarray | None]) -> np.ndarray:
    """The first of the four words of each block's digest; a word of the blocks is None where it is 0 in all."""
    n = next(len(x) for x in words if x is not None)
    a, b, c, d = (np.full(n, x, np.uint32) for x in _START)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(61):  # the last three steps do not touch the first word
        kind = i // 16
        if kind == 0:
            np.bitwise_xor(c, d, out=f)
            np.bitwise_and(f, b, out=f)
            np.bitwise_xor(f, d, out=f)
        elif kind == 1:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_and(f, d, out=f)
            np.bitwise_xor(f, c, out=f)
        elif kind == 2:
            np.bitwise_xor(b, c, out=f)
            np.bitwise_xor(f, d, out=f)
        else:
            np.invert(d, out=f)
            np.bitwise_or(f, b, out=f)
            np.bitwise_xor(f, c, out=f)
        np.add(f, a, out=f)
        np.add(f, np.uint32(_SINES[i]), out=f)
        if words[_WORD[i]] is not None:
            np.add(f, words[_WORD[i]], out=f)
        s = _TURNS[kind][i % 4]
        np.left_shift(f, np.uint32(s), out=t)
        np.right_shift(f, np.uint32(32 - s), out=f)
        np.bitwise_or(f, t, out=f)
        np.add(f, b, out=f)
        a, b, c, d, f = d, f, b, c, a  # the old first word's place is free
    return b + np.uint32(_START[0])


def md5_slots(data: np.ndarray, ends: np.ndarray, salts: Sequence[bytes]) -> list[np.ndarray]:
    """For each salt, the digest's first 32 bits modulo 4096 of every text with the salt behind it.

    data: the bytes of all texts, one after the other; ends: their offsets, one more than texts.
    """
    n = len(ends) - 1
    out = [np.empty(n, np.int64) for _ in salts]
    turns = sorted(range(len(salts)), key=lambda j: len(salts[j]))  # a longer salt covers the bytes of the one before
    for lo in range(0, n, CHUNK):
        hi = min(lo + CHUNK, n)
        size = np.diff(ends[lo : hi + 1])
        longest = max((len(s) for s in salts), default=0)
        short = size + longest <= _ROOM
        for i in (lo + np.flatnonzero(~short)).tolist():
            text = data[ends[i] : ends[i + 1]].tobytes()
            for j, salt in enumerate(salts):
                out[j][i] = int(hashlib.md5(text + salt).hexdigest()[:8], 16) % 4096
        at = np.flatnonzero(short)
        if not len(at):
            continue
        texts = data[ends[lo] : ends[hi]]
        if len(at) < hi - lo:
            texts, size = texts[np.repeat(short, size)], size[at]
        block = np.zeros((len(at), 64), np.uint8)
        block[np.arange(64) < size[:, None]] = texts
        flat, row = block.reshape(-1), np.arange(len(at)) * 64 + size
        for j in turns:
            salt = salts[j]
            for k, byte in enumerate((*salt, 0x80)):
                flat[row + k] = byte
            used = (int(size.max()) + len(salt)) // 4 + 1
            words = np.ascontiguousarray(block.view("<u4")[:, :used].T)
            length = ((size + len(salt)) * 8).astype(np.uint32)
            first = _first_words([*words, *[None] * (14 - used), length, None])
            out[j][lo + at] = ((first >> np.uint32(8)) & np.uint32(0xF00)) | (first >> np.uint32(24))
    return out

"""MD5 of a prefix and a whole number's digits, many at once: the draws of `draws.py` where vertices are numpy arrays."""

from __future__ import annotations

import hashlib
import math

import numpy as np

#: Numbers that a step works on: what a step keeps of them stays near the processor.
STEP = 1 << 13
_SHIFTS = ((7, 12, 17, 22), (5, 9, 14, 20), (4, 11, 16, 23), (6, 10, 15, 21))
_ADDED = [int(abs(math.sin(i + 1)) * 2**32) for i in range(64)]
_PLACES = [i if i < 16 else (5 * i + 1) % 16 if i < 32 else (3 * i + 5) % 16 if i < 48 else 7 * i % 16 for i in range(64)]
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_MASK = (1 << 32) - 1


def _two_words(prefix: bytes, numbers: np.ndarray, digits: int) -> tuple[np.ndarray, np.ndarray]:
    """The digest's first two words, for numbers of so many digits."""
    size = len(prefix) + digits
    fixed = bytearray(64)
    fixed[:size], fixed[size], fixed[56:64] = prefix + bytes(digits), 128, (8 * size).to_bytes(8, "little")
    words: list = [int.from_bytes(fixed[4 * i : 4 * i + 4], "little") for i in range(16)]
    left = numbers.astype(np.uint64)
    for at in range(size - 1, len(prefix) - 1, -1):
        left, before = left // 10, left
        words[at // 4] = words[at // 4] + ((before - 10 * left + 48).astype(np.uint32) << np.uint32(8 * (at % 4)))
    words = [w if isinstance(w, int) else w.astype(np.uint32) for w in words]
    a, b, c, d = (np.full(len(numbers), x, np.uint32) for x in _START)
    for i in range(64):
        if i < 16:
            f = d ^ (b & (c ^ d))
        elif i < 32:
            f = c ^ (d & (b ^ c))
        elif i < 48:
            f = b ^ c ^ d
        else:
            f = c ^ (b | ~d)
        f += a
        word = words[_PLACES[i]]
        if isinstance(word, int):
            f += np.uint32((word + _ADDED[i]) & _MASK)
        else:
            f += word
            f += np.uint32(_ADDED[i])
        turn = _SHIFTS[i // 16][i % 4]
        f = (f << np.uint32(turn)) | (f >> np.uint32(32 - turn))
        f += b
        a, b, c, d = d, f, b, c
    return a + np.uint32(_START[0]), b + np.uint32(_START[1])


def first_48(prefix: str, numbers: np.ndarray) -> np.ndarray:
    """The first 48 bits of the MD5 of prefix + str(number), for each number."""
    own, numbers = prefix.encode(), np.asarray(numbers, np.int64)
    out = np.empty(len(numbers), np.int64)
    most = 55 - len(own)  # digits that one block of the digest has room for
    digits = np.searchsorted(np.array([10**i for i in range(1, 19)]), numbers, side="right") + 1
    plain = (numbers >= 0) & (digits <= most)
    for i in np.flatnonzero(~plain).tolist():
        out[i] = int(hashlib.md5(own + str(int(numbers[i])).encode()).hexdigest()[:12], 16)
    for k in np.unique(digits[plain]).tolist():
        which = np.flatnonzero(plain & (digits == k))
        for at in range(0, len(which), STEP):
            here = which[at : at + STEP]
            a, b = (x.byteswap().astype(np.int64) for x in _two_words(own, numbers[here], k))
            out[here] = a << 16 | b >> 16
    return out

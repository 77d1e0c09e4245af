"""64-bit hashes of words, of runs of words, and of sets of them."""

from __future__ import annotations

import numpy as np
import xxhash

from graphletlab.llm.batches import TwoAges

#: Distinct words that a worker keeps hashed, in each of two ages. A miss costs little more than a hit, so few are enough.
CACHE_ENTRIES = 60_000
_MULTIPLIER, _STEP = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xC2B2AE3D27D4EB4F)
_SHIFT = np.uint64(29)


class WordHashes:
    """Hashes of words in a row; recurring words are looked up."""

    def __init__(self):
        self.cached = TwoAges(lambda w: xxhash.xxh3_64_intdigest(w).to_bytes(8, "little"), CACHE_ENTRIES).__getitem__

    def __call__(self, words: list[bytes]) -> np.ndarray:
        return np.frombuffer(b"".join(map(self.cached, words)), "<u8")


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * _MULTIPLIER
    return h ^ (h >> _SHIFT)


def runs(words: np.ndarray, n: int) -> np.ndarray:
    """A hash for each run of n words."""
    size = len(words) - n + 1
    if size <= 0:
        return np.zeros(0, np.uint64)
    h = np.full(size, n, np.uint64)
    for j in range(n):
        h = (h ^ words[j : size + j]) * _STEP
        h ^= h >> _SHIFT
    return mixed(h)


def signed(h: int) -> int:
    """Unsigned 64 bits as Spark's bigint."""
    return h - (1 << 64) if h >> 63 else h


def halves(digest: bytes) -> tuple[int, int]:
    """128 bits as two bigints."""
    return int.from_bytes(digest[:8], "little", signed=True), int.from_bytes(digest[8:16], "little", signed=True)

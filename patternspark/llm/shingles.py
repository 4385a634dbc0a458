"""Hashes of words and word shingles, and caches that are bounded by bytes."""

from __future__ import annotations

from collections.abc import Callable
from sys import getsizeof

import numpy as np
import xxhash

#: Bytes that one cache of a Python worker may hold, and the largest entry that it keeps.
CACHE_BYTES, ENTRY_BYTES = 16 << 20, 4096
#: What a dictionary needs for an entry beside its key and value.
SLOT_BYTES = 104
_MULTIPLIERS = np.array([2 * xxhash.xxh64_intdigest(b"shingle", i) % 2**64 + 1 for i in range(64)], np.uint64)


class Bounded(dict):
    """Values made from keys; emptied when its entries pass ``most`` bytes. Large entries are not kept."""

    def __init__(self, make: Callable, most: int = CACHE_BYTES):
        self.make, self.most, self.held = make, most, 0

    def __missing__(self, key):
        value = self.make(key)
        size = getsizeof(key) + getsizeof(value) + SLOT_BYTES
        if size > ENTRY_BYTES:
            return value
        if self.held + size > self.most:
            self.clear()
            self.held = 0
        self.held += size
        self[key] = value
        return value


def word_hashes() -> Bounded:
    return Bounded(xxhash.xxh64_intdigest)


def shingle_hashes(tokens: list[bytes], words: int, hashes: Bounded) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of ``words`` tokens; a shorter text is one shingle."""
    if not tokens:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(hashes.__getitem__, tokens), np.uint64, len(tokens))
    width = min(words, len(h))
    n = len(h) - width + 1
    mixed = np.full(n, width, np.uint64)
    for i in range(width):
        mixed += h[i : i + n] * _MULTIPLIERS[i]
    for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
        mixed = (mixed ^ (mixed >> np.uint64(shift))) * np.uint64(factor)
    mixed ^= mixed >> np.uint64(31)
    return np.unique(mixed)

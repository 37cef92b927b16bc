"""Word shingles of whole texts as sorted arrays of distinct 64-bit hashes.

Words are runs of anything but ASCII white space, after folding A-Z. A text with fewer words than a shingle has is one shingle; a
text without words has none. Hashes stand for shingles: two different shingles of a compared pair agree with a
probability of 2**-64.
"""

from __future__ import annotations

import numpy as np
import xxhash

from .common import BoundedCache, claim

WORDS = 5
_ODD = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3)]
word_hashes = BoundedCache(500_000, xxhash.xxh3_64_intdigest)
_empty = np.empty(0, np.uint64)


def mixed(h: np.ndarray) -> np.ndarray:
    """Spreads sums of products over all bits, in place."""
    h ^= h >> np.uint64(32)
    h *= np.uint64(0xD6E8FEB86659FD93)
    h ^= h >> np.uint64(32)
    return h


def make_room() -> None:
    """Bounds the cache of word hashes. Functions of tasks use this one, as they carry copies of a module's variables."""
    claim("shingles", word_hashes.clear)
    word_hashes.room()


def words_of(text: str | None) -> np.ndarray:
    """The hash of each word, in order."""
    words = (text or "").encode().lower().split()
    return np.fromiter(map(word_hashes.__getitem__, words), np.uint64, len(words))


def shingles(text: str | None, size: int = WORDS) -> np.ndarray:
    """The text's distinct shingles, sorted."""
    w = words_of(text)
    if len(w) == 0:
        return _empty
    if len(w) < size:
        return mixed(np.array([xxhash.xxh3_64_intdigest(w.tobytes(), seed=len(w))], np.uint64))
    h = w[: len(w) - size + 1] * _ODD[0]
    for i in range(1, size):
        h += w[i : len(w) - size + 1 + i] * _ODD[i]
    mixed(h)
    h.sort()
    return h[np.r_[True, h[1:] != h[:-1]]]

"""Word shingles as sorted arrays of 64-bit hashes."""

from __future__ import annotations

import numpy as np
import xxhash

#: A-Z to a-z, every other byte unchanged; bytes.split() then cuts at the white space 0x20 and 0x09-0x0D.
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
CACHED_WORDS = 250_000
_GOLD = np.uint64(0x9E3779B97F4A7C15)
_MIX = np.uint64(0xBF58476D1CE4E5B9)
_words: dict[bytes, int] = {}


def mixed(h: np.ndarray) -> np.ndarray:
    """A bijection on 64 bits that spreads every input bit."""
    h = (h ^ (h >> np.uint64(30))) * _MIX
    return h ^ (h >> np.uint64(27))


def forget_words() -> None:
    _words.clear()


def word_hashes(text: bytes | None) -> np.ndarray:
    words = text.translate(LOWER).split() if text else []
    try:
        return np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))
    except KeyError:
        if len(_words) > CACHED_WORDS:
            _words.clear()
        for w in set(words):
            if w not in _words:
                _words[w] = xxhash.xxh3_64_intdigest(w)
        return np.fromiter(map(_words.__getitem__, words), np.uint64, len(words))


def shingle_set(text: bytes | None, size: int) -> np.ndarray:
    """Distinct shingles, ascending; a text of fewer words is one shingle, one without words none."""
    words = word_hashes(text)
    size = min(size, len(words))
    if not size:
        return np.empty(0, np.uint64)
    n = len(words) - size + 1
    h = np.full(n, size, np.uint64)
    for j in range(size):
        h = mixed(h * _GOLD + words[j : j + n])
    h.sort()
    return h[np.concatenate(([True], h[1:] != h[:-1]))]

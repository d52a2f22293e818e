"""Byte-pair merges of many words at once.

All words of a batch stand in one array of token ids. In each round every word merges its adjacent pair of least rank,
wherever it stands in the word, until no word has a pair left. This gives the ids of merging one pair at a time
provided no merge can create a pair of lesser rank than its own, which ``of_file`` checks; the number of rounds is
bounded by the longest word, not by the number of words.
"""

from __future__ import annotations

import json

import numpy as np

NONE = np.int32(np.iinfo(np.int32).max)
_FACTOR = np.uint64(0x9E3779B97F4A7C15)
_TABLE_BITS = 18
WORK = 200_000


def byte_letters() -> list[str]:
    """The printable stand-in of every byte in byte-level vocabularies: itself, or the next free code point from 256."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in own else chr(next(spare)) for b in range(256)]


class Merges:
    def __init__(self, inner: np.ndarray, final: np.ndarray, pairs: list[tuple[int, int]], made: list[int]):
        self.inner, self.final = inner, final  # id of a byte inside a word and at its end
        self.made = np.array(made, np.int32)
        self.keys = np.full(1 << _TABLE_BITS, -1, np.int64)
        self.ranks = np.full(1 << _TABLE_BITS, NONE, np.int32)
        mask = (1 << _TABLE_BITS) - 1
        for rank, (a, b) in enumerate(pairs):
            at = self._slot(np.array([(a << 20) | b], np.int64)).item()
            while self.keys[at] >= 0:
                at = (at + 1) & mask
            self.keys[at], self.ranks[at] = (a << 20) | b, rank

    @classmethod
    def of_file(cls, path: str, suffix: str = "</w>") -> Merges | None:
        """The merges of a byte-level vocabulary with word ends; None if they can't be made in rounds."""
        with open(path, encoding="utf-8") as f:
            model = json.load(f)["model"]
        vocabulary = model["vocab"]
        letters = byte_letters()
        if model.get("end_of_word_suffix") != suffix or any(x + e not in vocabulary for x in letters for e in ("", suffix)):
            return None
        known = {vocabulary[x + e] for x in letters for e in ("", suffix)}
        pairs, made = [], []
        for pair in model["merges"]:
            left, right = pair if isinstance(pair, list) else pair.split(" ")
            a, b, out = vocabulary[left], vocabulary[right], vocabulary[left + right]
            if a not in known or b not in known or out in known:
                return None
            known.add(out)
            pairs.append((a, b))
            made.append(out)
        if max(known) >= 1 << 20 or len(pairs) > 1 << (_TABLE_BITS - 1):
            return None
        return cls(np.array([vocabulary[x] for x in letters], np.int32), np.array([vocabulary[x + suffix] for x in letters], np.int32), pairs, made)

    @staticmethod
    def _slot(key: np.ndarray) -> np.ndarray:
        return ((key.view(np.uint64) * _FACTOR) >> np.uint64(64 - _TABLE_BITS)).astype(np.int64)

    def rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = (a.astype(np.int64) << 20) | b
        at = self._slot(key)
        found = self.keys[at]
        out = np.where(found == key, self.ranks[at], NONE)
        left = np.flatnonzero((found != key) & (found >= 0))
        while len(left):
            at[left] = (at[left] + 1) & ((1 << _TABLE_BITS) - 1)
            found = self.keys[at[left]]
            hit = found == key[left]
            out[left[hit]] = self.ranks[at[left[hit]]]
            left = left[~hit & (found >= 0)]
        return out

    def encode(self, words: list[bytes]) -> list[bytes]:
        """Little-endian 32-bit ids of each word; words must not be empty."""
        if not words:
            return []
        ids, counts = self.flat(np.frombuffer(b"".join(words), np.uint8), np.fromiter(map(len, words), np.int64, len(words)))
        raw = ids.tobytes()
        cuts = [0, *(4 * np.cumsum(counts)).tolist()]
        return [raw[a:b] for a, b in zip(cuts, cuts[1:])]

    def flat(self, raw: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words, ids in each word) for words of the given sizes that stand one after the other in raw."""
        parts = []
        ends = np.cumsum(sizes)
        low = 0
        while low < len(sizes):  # some words at a time: their arrays stay in the processor's caches
            high = max(low + 1, int(np.searchsorted(ends, (ends[low - 1] if low else 0) + WORK)))
            parts.append(self._flat(raw[ends[low] - sizes[low] : ends[high - 1]], sizes[low:high]))
            low = high
        if not parts:
            return np.zeros(0, "<u4"), np.zeros(0, np.int64)
        return np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])

    def _flat(self, raw: np.ndarray, sizes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        ends = np.cumsum(sizes)
        ids = self.inner[raw]
        ids[ends - 1] = self.final[raw[ends - 1]]
        word = np.repeat(np.arange(len(sizes), dtype=np.int32), sizes)
        rank = np.full(len(ids), NONE, np.int32)
        same = word[1:] == word[:-1]
        rank[:-1][same] = self.rank(ids[:-1][same], ids[1:][same])
        done_ids, done_words = [], []
        while len(ids):
            starts = np.flatnonzero(np.concatenate(([True], word[1:] != word[:-1])))
            best = np.minimum.reduceat(rank, starts)
            counts = np.diff(np.append(starts, len(ids)))
            each = np.repeat(best, counts)
            if (best == NONE).any():
                ready = each == NONE
                done_ids.append(ids[ready])
                done_words.append(word[ready])
                ids, word, rank, each = ids[~ready], word[~ready], rank[~ready], each[~ready]
                if not len(ids):
                    break
            hit = rank == each
            twice = np.flatnonzero(hit[1:] & hit[:-1])
            if len(twice):  # a pair of two equal tokens in a run of them: every other place, from the left
                at = np.arange(len(hit))
                begin = np.maximum.accumulate(np.where(hit & ~np.concatenate(([False], hit[:-1])), at, -1))
                hit &= (at - begin) % 2 == 0
            where = np.flatnonzero(hit)
            ids[where] = self.made[rank[where]]
            keep = np.ones(len(ids), bool)
            keep[where + 1] = False
            ids, word, rank = ids[keep], word[keep], rank[keep]
            where -= np.arange(len(where))  # each merge before it took one place away
            rank[where] = NONE
            touched = np.concatenate((where, where[where > 0] - 1))
            touched = touched[touched + 1 < len(ids)]
            inside = word[touched] == word[touched + 1]
            rank[touched[~inside]] = NONE
            touched = touched[inside]
            rank[touched] = self.rank(ids[touched], ids[touched + 1])
        ids, word = np.concatenate(done_ids), np.concatenate(done_words)
        order = np.argsort(word, kind="stable")
        return ids[order].astype("<u4"), np.bincount(word, minlength=len(sizes))

"""Suffix sorting of a text block with a difference-cover sample, one suffix bucket at a time.

Positions whose residue modulo ``PERIOD`` lies in ``COVER`` form the sample; any two residues have a shift of less than
PERIOD that brings both into it. The sample's suffixes are ranked first, by doubling: a sample position plus a multiple
of PERIOD is a sample position again. All other suffixes are then sorted bucket by bucket, by their first PERIOD
bytes; longer ties are resolved by the ranks of the sample positions their shift leads to. Only one bucket's arrays
are alive at a time, beside the block and the ranks.
"""

from __future__ import annotations

import numpy as np

# Every difference modulo 7 occurs between two members of the cover.
PERIOD = 7
COVER = (0, 1, 3)
BUCKET = 200_000

_SHIFT = [[next(d for d in range(PERIOD) if (a + d) % PERIOD in COVER and (b + d) % PERIOD in COVER) for b in range(PERIOD)] for a in range(PERIOD)]


def _heads(text: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The first PERIOD bytes from each position, as one number."""
    out = np.zeros(len(at), np.uint64)
    for d in range(PERIOD):
        out = (out << np.uint64(8)) | text[at + d]
    return out


def _names(keys: np.ndarray) -> np.ndarray:
    return np.unique(keys, return_inverse=True)[1].astype(np.int64)


def sample_ranks(text: np.ndarray, depth: int) -> np.ndarray:
    """Rank of every sample suffix, by at least ``depth`` bytes; -1 elsewhere. ``text`` must be padded by 2 * depth."""
    ranks = np.full(len(text), -1, np.int64)
    at = np.flatnonzero(np.isin(np.arange(len(text) - PERIOD) % PERIOD, COVER))
    ranks[at] = _names(_heads(text, at))
    known = PERIOD
    while known < depth:
        beyond = np.minimum(at + known, len(ranks) - 1)
        after = np.where(at + known < len(ranks), ranks[beyond], -1) + 1
        ranks[at] = _names(ranks[at] * (len(at) + 2) + after)
        known *= 2
    return ranks


def sorted_bucket(at: np.ndarray, heads: np.ndarray, ranks: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(order, tie group of each in that order) of the suffixes at ``at``, whose heads are ascending."""
    group = np.cumsum(np.concatenate(([0], (heads[1:] != heads[:-1]).astype(np.int64))))
    size = int(ranks.max()) + 2
    residue = at % PERIOD
    own = [np.flatnonzero(residue == r) for r in range(PERIOD)]
    less = np.zeros(len(at), np.int64)
    for b in range(PERIOD):
        if not len(own[b]):
            continue
        for shift in sorted({_SHIFT[a][b] for a in range(PERIOD) if len(own[a])}):
            theirs = np.sort(group[own[b]] * size + ranks[at[own[b]] + shift])
            for a in range(PERIOD):
                if len(own[a]) and _SHIFT[a][b] == shift:
                    first = group[own[a]] * size
                    less[own[a]] += np.searchsorted(theirs, first + ranks[at[own[a]] + shift]) - np.searchsorted(theirs, first)
    order = np.argsort(group * (len(at) + 1) + less, kind="stable")
    return order, group[order]


def classes(block: bytes, starts: np.ndarray, length: int) -> np.ndarray:
    """A number for each start; two starts have the same one just if their ``length`` bytes are equal.

    Equal prefixes are neighbours in suffix order, so classes are the runs of neighbours with a long common prefix.
    """
    text = np.concatenate([np.frombuffer(block, np.uint8), np.zeros(4 * length, np.uint8)])
    ranks = sample_ranks(text, length)
    heads = _heads(text, starts)
    by_head = np.argsort(heads, kind="stable")
    out = np.empty(len(starts), np.int64)
    used, low = 0, 0
    span = np.arange(length)
    while low < len(starts):
        high = min(low + BUCKET, len(starts))
        if high < len(starts):  # a bucket ends where the head changes
            last = heads[by_head[high - 1]]
            high = low + int(np.searchsorted(heads[by_head[low:]], last, "right"))
        own = by_head[low:high]
        at = starts[own]
        order, group = sorted_bucket(at, heads[own], ranks)
        at = at[order]
        same = group[1:] == group[:-1]
        near = np.flatnonzero(same)
        for k in range(0, len(near), 50_000):
            some = near[k : k + 50_000]
            same[some] = (text[at[some][:, None] + span] == text[at[some + 1][:, None] + span]).all(1)
        label = used + np.concatenate(([0], np.cumsum(~same)))
        out[own[order]] = label
        used = int(label[-1]) + 1
        low = high
    return out

"""Sets of word shingles as sorted 64-bit hashes, computed for many texts at once."""

from __future__ import annotations

import numpy as np

_P = np.uint64(0x9E3779B97F4A7C15)
_LOW = np.arange(256, dtype=np.uint8)
_LOW[65:91] += 32
_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def mix(x: np.ndarray) -> np.ndarray:
    """A bijection on 64-bit values that spreads all bits."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_BYTE = mix(np.arange(1, 257, dtype=np.uint64) * _P)


def word_hashes(raw: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hash of each word (ASCII lower case, cut at ASCII white space) and the number of the text it stands in."""
    if not len(raw):
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    inside = ~_SPACE[raw]
    edge = np.zeros(len(raw) + 1, bool)
    edge[at] = True  # no word crosses from one text into the next
    begins = inside.copy()
    begins[1:] &= ~inside[:-1] | edge[1:-1]
    starts = np.flatnonzero(begins)
    if not len(starts):
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    gaps = np.diff(np.r_[starts, len(raw)])
    place = np.arange(starts[0], len(raw), dtype=np.int64) - np.repeat(starts, gaps)
    powers = np.ones(int(gaps.max()), np.uint64)
    powers[1:] = _P
    powers = np.multiply.accumulate(powers)
    value = _BYTE[_LOW[raw[starts[0] :]]] * powers[place]
    value[~inside[starts[0] :]] = 0
    words = mix(np.add.reduceat(value, starts - starts[0]))
    return words, np.searchsorted(at, starts, side="right") - 1


def shingle_sets(raw: np.ndarray, at: np.ndarray, k: int) -> list[np.ndarray]:
    """For each text the sorted distinct hashes of its k-word shingles; of a shorter text, of all its words as one."""
    words, owner = word_hashes(raw, at)
    n = len(at) - 1
    counts = np.bincount(owner, minlength=n) if len(owner) else np.zeros(n, np.int64)
    ends = np.cumsum(counts)
    grams = np.empty(0, np.uint64)
    if len(words) >= k:
        grams = words[: len(words) - k + 1]
        for j in range(1, k):
            grams = mix(grams * np.uint64(3) + words[j : len(words) - k + 1 + j])
    out = []
    none = np.empty(0, np.uint64)
    for a, b in zip((ends - counts).tolist(), ends.tolist(), strict=True):
        if b - a >= k:
            own = np.sort(grams[a : b - k + 1])
            out.append(own[np.r_[True, own[1:] != own[:-1]]])
        elif b > a:
            one = words[a : a + 1]
            for j in range(a + 1, b):
                one = mix(one * np.uint64(3) + words[j : j + 1])
            out.append(mix(one + np.uint64(b - a)))
        else:
            out.append(none)
    return out

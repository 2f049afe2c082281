"""Word shingles as sets of 64-bit hashes, one-permutation MinHash with optimal densification, and exact set similarity."""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import xxhash

# Odd multipliers of the mixing hash.
_GOLD, _MIX1, _MIX2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)
_STEP = np.uint64(0xD6E8FEB86659FD93)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * _MIX1
    x = (x ^ (x >> np.uint64(27))) * _MIX2
    return x ^ (x >> np.uint64(31))


def shingle_set(text: str | None, size: int = 5) -> np.ndarray:
    """Sorted hashes of the distinct shingles of a text: A-Z lower-cased, words cut at the six ASCII gap characters.

    A text of fewer words is one shingle; a text without words, or null, has none.
    """
    words = text.encode("utf-8", "surrogatepass").lower().split() if text else []
    if not words:
        return np.zeros(0, np.uint64)
    digest = xxhash.xxh3_64_intdigest
    h = np.fromiter((digest(w) for w in words), np.uint64, len(words))
    k = min(size, len(h))
    n = len(h) - k + 1
    out = np.full(n, min(len(h), size), np.uint64) * _GOLD
    for j in range(k):
        out = mix(out * _STEP + h[j : j + n])
    return np.unique(out)


@lru_cache(maxsize=8)
def _turns(bins: int, block: int = 256) -> np.ndarray:
    """[b, v]: the attempt at which empty bin b first probes bin v. The probed bin is a universal hash of (bin, attempt); attempts
    go on until every bin has probed every other, so no set is so small that a bin finds no lender."""
    first, begin = np.full((bins, bins), -1, np.int32), 0
    while (first < 0).any():
        tries = np.arange(begin + block, begin, -1, dtype=np.int64)  # the last of repeated places stays: the earliest attempt
        at = np.arange(bins, dtype=np.uint64)[:, None] * _GOLD + tries.astype(np.uint64)[None, :] * _STEP
        seen = np.full((bins, bins), -1, np.int32)
        np.put_along_axis(seen, (mix(at) % np.uint64(bins)).astype(np.int64), np.broadcast_to(tries.astype(np.int32), at.shape), axis=1)
        first = np.where(first < 0, seen, first)
        begin += block
    return first


def signature(values: np.ndarray, bins: int) -> np.ndarray:
    """One-permutation MinHash: the least hash in each bin; an empty bin takes that of the first filled bin it probes."""
    values = mix(values ^ _GOLD)
    values.sort()
    where = (values % np.uint64(bins)).astype(np.int64)
    out = np.zeros(bins, np.uint64)
    filled = np.zeros(bins, bool)
    out[where[::-1]] = values[::-1]  # the last of repeated places stays: the least value
    filled[where] = True
    lenders, empty = np.flatnonzero(filled), np.flatnonzero(~filled)
    if len(lenders) and len(empty):
        out[empty] = out[lenders[_turns(bins)[np.ix_(empty, lenders)].argmin(axis=1)]]
    return out


def bucket_keys(sig: np.ndarray, rows: int) -> np.ndarray:
    """One 64-bit key for each band of `rows` signature values; the band's number is part of it."""
    bands = sig.reshape(-1, rows)
    key = np.arange(len(bands), dtype=np.uint64) * _GOLD
    for j in range(rows):
        key = mix(key * _STEP + bands[:, j])
    return key


def common(a: np.ndarray, b: np.ndarray) -> int:
    """Size of the intersection of two sorted sets."""
    if len(a) > len(b):
        a, b = b, a
    if not len(a):
        return 0
    at = np.searchsorted(b, a)
    at[at == len(b)] = 0
    return int(np.count_nonzero(b[at] == a))


def similar(a: np.ndarray, b: np.ndarray, percent: int) -> bool:
    """Whether two sorted sets share `percent` of their union or more; their sizes alone may rule it out."""
    if 100 * min(len(a), len(b)) < percent * max(len(a), len(b)):
        return False
    shared = common(a, b)
    return 100 * shared >= percent * (len(a) + len(b) - shared)

"""Suffix sorting by a difference cover modulo 3: sort sampled triples, recurse on their names, merge the rest."""

from __future__ import annotations

import numpy as np

LARGEST = (1 << 21) - 3  # three names fit in 64 bits


def _names(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> tuple[np.ndarray, np.ndarray, bool]:
    """Order of the triples, the rank (from 1) of each, and whether all differ."""
    key = (a.astype(np.uint64) << np.uint64(42)) | (b.astype(np.uint64) << np.uint64(21)) | c.astype(np.uint64)
    order = np.argsort(key, kind="stable")
    key = key[order]
    new = np.append(True, key[1:] != key[:-1])
    rank = np.empty(len(order), np.int64)
    rank[order] = np.cumsum(new)
    return order, rank, bool(new.all())


def suffix_array(text: np.ndarray) -> np.ndarray:
    """Suffixes of positive numbers below 2**21, at most LARGEST of them; a shorter suffix comes before its continuations."""
    n = len(text)
    if n < 3:
        return np.array(sorted(range(n), key=lambda i: text[i:].tolist()), np.int64)
    padded = np.append(text.astype(np.int64), [0, 0, 0])
    # a sample place at the very end keeps the two halves of the recursion apart
    one = np.arange(1, n + (n % 3 == 1), 3)
    two = np.arange(2, n, 3)
    sample = np.append(one, two)
    order, rank, differ = _names(padded[sample], padded[sample + 1], padded[sample + 2])
    if not differ:
        order = suffix_array(rank)
        rank = np.empty(len(order), np.int64)
        rank[order] = np.arange(1, len(order) + 1)
    place = np.zeros(n + 3, np.int64)  # rank of each sampled suffix; 0 beyond the end
    place[sample] = rank
    sampled = sample[order]
    sampled = sampled[sampled < n]
    rest = np.arange(0, n, 3)
    # the rest by its first sign and the rank of the suffix after it
    rest = rest[np.argsort((padded[rest] << 32) | place[rest + 1], kind="stable")]
    # how many of the rest come before each sampled suffix: compare by one sign, or by two, down to sampled ranks
    kind = sampled % 3
    before = np.empty(len(sampled), np.int64)
    s = sampled[kind == 1]
    before[kind == 1] = np.searchsorted((padded[rest] << 32) | place[rest + 1], (padded[s] << 32) | place[s + 1])
    s = sampled[kind == 2]
    wide = (padded[rest] << 42) | (padded[rest + 1] << 21) | place[rest + 2]
    before[kind == 2] = np.searchsorted(wide, (padded[s] << 42) | (padded[s + 1] << 21) | place[s + 2])
    out = np.empty(n, np.int64)
    at = np.arange(len(sampled)) + before
    out[at] = sampled
    free = np.ones(n, bool)
    free[at] = False
    out[free] = rest
    return out

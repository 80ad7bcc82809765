"""An FM-index over a sequence of words in runs: suffix array, wavelet matrix over its BWT, backward search, sampled positions."""

from __future__ import annotations

import numpy as np

SAMPLE = 8


def suffix_array(symbols: np.ndarray) -> np.ndarray:
    """Suffixes of a sequence whose separators (symbol 0) are all told apart by their place; by doubling, only over what is still tied."""
    n = len(symbols)
    gap = symbols == 0
    rank = np.where(gap, np.cumsum(gap) - 1, symbols.astype(np.int64) + int(gap.sum()))
    order = np.argsort(rank, kind="stable")
    size = 1
    while True:
        sorted_rank = rank[order]
        head = np.append(True, sorted_rank[1:] != sorted_rank[:-1])
        group = np.flatnonzero(head)[np.cumsum(head) - 1]  # each group is named by its first place
        rank = np.empty(n, np.int64)
        rank[order] = group
        alone = head & np.append(head[1:], True)
        tied = np.flatnonzero(~alone)
        if not len(tied):
            return order
        spot = order[tied]
        ahead = np.where(spot + size < n, rank[np.minimum(spot + size, n - 1)], -1)
        sub = np.lexsort((ahead, group[tied]))
        order[tied] = spot[sub]
        # names that tell the new order apart, still inside the group's places
        g, a = group[tied][sub], ahead[sub]
        fresh = np.append(True, (g[1:] != g[:-1]) | (a[1:] != a[:-1]))
        rank[order[tied]] = tied[np.flatnonzero(fresh)][np.cumsum(fresh) - 1]
        size *= 2


class Bits:
    """A bit vector with ranks: packed words and a running count for each."""

    def __init__(self, bits: np.ndarray):
        pad = np.zeros(-(-(len(bits) + 1) // 64) * 64, np.uint8)
        pad[: len(bits)] = bits
        self.words = np.packbits(pad, bitorder="little").view(np.uint64)
        self.before = np.append(0, np.cumsum(np.bitwise_count(self.words))).astype(np.int64)
        self.zeros = len(bits) - int(self.before[-1])

    def rank(self, i: np.ndarray) -> np.ndarray:
        """Ones before place i."""
        word = i >> 6
        mask = (np.uint64(1) << (i & 63).astype(np.uint64)) - np.uint64(1)
        return self.before[word] + np.bitwise_count(self.words[word] & mask)

    def get(self, i: np.ndarray) -> np.ndarray:
        return (self.words[i >> 6] >> (i & 63).astype(np.uint64)) & np.uint64(1) == 1


class FMIndex:
    """symbols: word numbers from 1, with a 0 after each run."""

    def __init__(self, symbols: np.ndarray, sample: int = SAMPLE):
        order = suffix_array(symbols)
        bwt = symbols[order - 1]
        top = int(symbols.max(initial=0))
        self.first = np.append(0, np.cumsum(np.bincount(symbols, minlength=top + 1)))
        self.levels: list[Bits] = []
        left = bwt
        self.shifts = range(max(1, top.bit_length()) - 1, -1, -1)
        for shift in self.shifts:
            bit = (left >> shift) & 1
            self.levels.append(Bits(bit.astype(np.uint8)))
            left = np.concatenate([left[bit == 0], left[bit == 1]])
        # the place of each symbol's first row in the last level
        self.origin = self._walk(np.arange(top + 1), np.zeros(top + 1, np.int64))
        run_start = np.append(True, symbols[:-1] == 0)
        kept = (order % sample == 0) | run_start[order]
        self.marked = Bits(kept.astype(np.uint8))
        self.places = order[kept]

    def _walk(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        for shift, bits in zip(self.shifts, self.levels):
            ones = bits.rank(i)
            i = np.where((symbol >> shift) & 1 == 1, bits.zeros + ones, i - ones)
        return i

    def step(self, symbol: np.ndarray, i: np.ndarray) -> np.ndarray:
        """Rows that begin with symbol and go on with one of the first i rows: where they end."""
        return self.first[symbol] + self._walk(symbol, i) - self.origin[symbol]

    def search(self, windows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Row ranges of the windows, each a row of word numbers; a 0 or an unknown word occurs nowhere."""
        low = np.zeros(len(windows), np.int64)
        high = np.full(len(windows), self.marked.zeros + int(self.marked.before[-1]), np.int64)
        known = (windows > 0) & (windows < len(self.first) - 1)
        alive = np.flatnonzero(known.all(1))
        high[~known.all(1)] = 0
        for at in range(windows.shape[1] - 1, -1, -1):
            c = windows[alive, at]
            low[alive], high[alive] = self.step(c, low[alive]), self.step(c, high[alive])
            alive = alive[low[alive] < high[alive]]
            if not len(alive):
                break
        return low, np.maximum(low, high)

    def locate(self, rows: np.ndarray) -> np.ndarray:
        """Places in the sequence of rows of the suffix array."""
        out, steps = np.empty(len(rows), np.int64), 0
        left, at = np.arange(len(rows)), rows.astype(np.int64)
        while len(left):
            hit = self.marked.get(at)
            out[left[hit]] = self.places[self.marked.rank(at[hit])] + steps
            left, at = left[~hit], at[~hit]
            i, symbol = at, np.zeros(len(at), np.int64)
            for bits in self.levels:
                bit, ones = bits.get(i), bits.rank(i)
                symbol = symbol * 2 + bit
                i = np.where(bit, bits.zeros + ones, i - ones)
            at = self.first[symbol] + i - self.origin[symbol]
            steps += 1
        return out

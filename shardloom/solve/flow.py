"""Relocation as a minimum-cost flow, with whole numbers of nodes.

All wishes are granted first.  That may overfill some shards and empty others.  Undoing a move
of gain g sends a node back at the price g; the cheapest chains of undone (and redone) moves
from overfull shards to shards with room are applied until all sizes fit.  No residual arc is
cheaper than zero at the start and each chain is a shortest one, so the result is optimal; all
capacities are whole, so flows are too.

A hub stands for the slack of the bounds: a shard may take a node from it or give one to it
while its size stays inside its bounds.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from ..sizing import Bounds
from ..utility import Steps

_EPS = 1e-9


@dataclass
class Solution:
    flows: dict[tuple[int, int], int]
    utility: float
    prices: dict[int, float]
    chains: int = 0
    forced: dict[tuple[int, int], int] = field(default_factory=dict)


class Infeasible(ValueError):
    """No choice of prefixes meets the bounds."""


class _Queues:
    """Steps of all pairs; a pointer in each pair tells how far its prefix goes."""

    def __init__(self, steps: Steps, place: dict[int, int]):
        n = len(place)
        self.gains: dict[tuple[int, int], list[float]] = {}
        self.counts: dict[tuple[int, int], list[int]] = {}
        for i, j, gain, count in sorted(steps, key=lambda s: (s[0], s[1], -s[2])):
            pair = place[i], place[j]
            self.gains.setdefault(pair, []).append(float(gain))
            self.counts.setdefault(pair, []).append(int(count))
        self.moved = {p: list(c) for p, c in self.counts.items()}
        self.open = {p: len(c) for p, c in self.counts.items()}  # the first step that isn't full
        self.undo = np.full((n + 1, n + 1), np.inf)  # [j, i]: price of sending one back from j to i
        self.redo = np.full((n + 1, n + 1), np.inf)  # [i, j]: (negative) price of granting one more
        for pair in self.counts:
            self.refresh(pair)

    def _ends(self, pair) -> tuple[int, int]:
        """The last step with moved members and the first with others."""
        k, moved = self.open[pair], self.moved[pair]
        if k == len(moved):
            return k - 1, -1
        return (k if moved[k] else k - 1), k

    def refresh(self, pair) -> None:
        last, free = self._ends(pair)
        i, j = pair
        self.undo[j, i] = self.gains[pair][last] if last >= 0 else np.inf
        self.redo[i, j] = -self.gains[pair][free] if free >= 0 else np.inf

    def room(self, u: int, v: int, undo: bool) -> int:
        if undo:
            last, _ = self._ends((v, u))
            return self.moved[v, u][last]
        _, free = self._ends((u, v))
        return self.counts[u, v][free] - self.moved[u, v][free]

    def shift(self, u: int, v: int, undo: bool, amount: int) -> None:
        pair = (v, u) if undo else (u, v)
        last, free = self._ends(pair)
        k, moved, counts = last if undo else free, self.moved[pair], self.counts[pair]
        moved[k] += -amount if undo else amount
        self.open[pair] = k if moved[k] < counts[k] else k + 1
        self.refresh(pair)


def _shortest(cost: np.ndarray, start: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distances from the cheapest of the starts (values of `start`), and the node before each; prices may be negative, cycles not."""
    dist, before = start.copy(), np.full(len(start), -1)
    for _ in range(len(start) + 1):
        through = dist[:, None] + cost
        near = through.argmin(0)
        best = through[near, np.arange(len(dist))]
        better = best < dist - _EPS
        if not better.any():
            return dist, before
        dist[better], before[better] = best[better], near[better]
    raise RuntimeError("a cycle of negative price")


def solve(steps: Steps, sizes: dict[int, int], bounds: Bounds, repair: bool = False) -> Solution:
    shards = [s for s, _, _ in bounds]
    place = {s: k for k, s in enumerate(shards)}
    n, hub = len(shards), len(shards)
    lo, hi = np.array([b[1] for b in bounds], np.int64), np.array([b[2] for b in bounds], np.int64)
    q = _Queues([s for s in steps if s[3] > 0], place)
    occupied = np.array([sizes.get(s, 0) for s in shards], np.int64)
    for (i, j), moved in q.moved.items():
        occupied[i] -= sum(moved)
        occupied[j] += sum(moved)
    if not lo.sum() <= occupied.sum() <= hi.sum():
        raise Infeasible("the bounds don't hold this many nodes")
    slack = np.clip(occupied, lo, hi)
    excess = np.append(occupied - slack, (slack - occupied).sum())
    chains = 0
    forced: dict[tuple[int, int], int] = {}
    steep = 1.0 + 2 * max([abs(s[2]) for s in steps], default=1.0) * (n + 1)
    while (excess > 0).any():
        cost = np.minimum(q.undo, q.redo)
        cost[:hub, hub] = np.where(slack < hi, 0.0, np.inf)
        cost[hub, :hub] = np.where(slack > lo, 0.0, np.inf)
        if repair:  # any node may be moved, at a price above all gains
            cost[:hub, :hub] = np.minimum(cost[:hub, :hub], np.where(np.eye(n, dtype=bool), np.inf, steep))
        dist, before = _shortest(cost, np.where(excess > 0, 0.0, np.inf))
        goals = np.flatnonzero((excess < 0) & np.isfinite(dist))
        if not len(goals):
            raise Infeasible("the queues can't bring all sizes inside the bounds")
        v = int(goals[dist[goals].argmin()])
        path, goal = [], v
        while before[v] >= 0 and not (excess[v] > 0 and dist[v] == 0 and before[v] < 0):
            path.append((int(before[v]), v))
            v = int(before[v])
        amount = int(min(excess[v], -excess[goal]))
        plan = []
        for a, b in path:
            if b == hub:
                plan.append((a, b, "in", int(hi[a] - slack[a])))
            elif a == hub:
                plan.append((a, b, "out", int(slack[b] - lo[b])))
            elif repair and min(q.undo[a, b], q.redo[a, b]) > cost[a, b]:
                plan.append((a, b, "force", int(occupied.sum())))
            else:
                undo = bool(q.undo[a, b] <= q.redo[a, b])
                plan.append((a, b, "undo" if undo else "redo", q.room(a, b, undo)))
        amount = min([amount, *[p[3] for p in plan]])
        for a, b, kind, _ in plan:
            if kind == "in":
                slack[a] += amount
            elif kind == "out":
                slack[b] -= amount
            elif kind == "force":
                forced[shards[a], shards[b]] = forced.get((shards[a], shards[b]), 0) + amount
            else:
                q.shift(a, b, kind == "undo", amount)
        excess[v] -= amount
        excess[goal] += amount
        chains += 1
    cost = np.minimum(q.undo, q.redo)
    cost[:hub, hub] = np.where(slack < hi, 0.0, np.inf)
    cost[hub, :hub] = np.where(slack > lo, 0.0, np.inf)
    dist, _ = _shortest(cost, np.zeros(n + 1)) if not forced else (np.zeros(n + 1), None)
    flows = {(shards[i], shards[j]): sum(m) for (i, j), m in q.moved.items() if sum(m)}
    utility = sum(g * m for p in q.moved for g, m in zip(q.gains[p], q.moved[p]))
    return Solution(flows, utility, {s: float(dist[hub] - dist[place[s]]) for s in shards}, chains, forced)

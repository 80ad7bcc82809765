"""The linear programme written out: one flow x and one utility z for each ordered pair of shards.

Rows: 0 <= x and x <= queue length for each pair; two size rows for each shard, with its net
inflow between (bound - size); and z <= line(x) for each line of a ladder.  The explicit form
is for counting and for cross-checks on a few shards; `flow` solves the same problem.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from ..sizing import Bounds
from ..utility import Steps
from .flow import Infeasible, Solution


@dataclass
class LinearProgram:
    """maximise c . v with A v <= b, v = all x, then all z; A in compressed rows."""

    pairs: list[tuple[int, int]]
    c: np.ndarray
    data: np.ndarray
    columns: np.ndarray
    starts: np.ndarray
    b: np.ndarray

    def counts(self) -> tuple[int, int]:
        """(variables, constraints)"""
        return len(self.c), len(self.b)

    def dense(self) -> np.ndarray:
        a = np.zeros((len(self.b), len(self.c)))
        rows = np.repeat(np.arange(len(self.b)), np.diff(self.starts))
        a[rows, self.columns] = self.data
        return a


def predict(n_shards: int, gains_per_pair: int) -> tuple[int, int]:
    """Size of the programme if every pair has this many distinct gains."""
    pairs = n_shards * (n_shards - 1)
    return 2 * pairs, 2 * n_shards * n_shards + gains_per_pair * pairs


def build(steps: Steps, sizes: dict[int, int], bounds: Bounds) -> LinearProgram:
    shards = [s for s, _, _ in bounds]
    pairs = [(i, j) for i in shards for j in shards if i != j]
    number = {p: k for k, p in enumerate(pairs)}
    n = len(pairs)
    rows: list[tuple[dict[int, float], float]] = []
    queues: dict[tuple[int, int], list[tuple[float, int]]] = {}
    for i, j, gain, count in steps:
        queues.setdefault((i, j), []).append((gain, count))
    for p in pairs:
        rows.append(({number[p]: -1.0}, 0.0))
        rows.append(({number[p]: 1.0}, float(sum(c for _, c in queues.get(p, ())))))
    for s, lo, hi in bounds:
        inflow = {number[p]: (1.0 if p[1] == s else -1.0) for p in pairs if s in p}
        rows.append((inflow, float(hi - sizes.get(s, 0))))
        rows.append(({k: -v for k, v in inflow.items()}, float(sizes.get(s, 0) - lo)))
    for p in pairs:
        x = u = 0.0
        for gain, count in sorted(queues.get(p, ()), reverse=True):
            rows.append(({number[p]: -float(gain), n + number[p]: 1.0}, u - gain * x))
            x, u = x + count, u + gain * count
    starts = np.cumsum([0, *[len(r) for r, _ in rows]])
    return LinearProgram(pairs, np.append(np.zeros(n), np.ones(n)), np.array([v for r, _ in rows for v in r.values()]), np.array([k for r, _ in rows for k in r]), starts, np.array([b for _, b in rows]))


def simplex(a: np.ndarray, b: np.ndarray, c: np.ndarray) -> np.ndarray:
    """maximise c . v with a v <= b, v >= 0, by a dense tableau in two phases with the smallest-index rule."""
    m, n = a.shape
    sign = np.where(b < 0, -1.0, 1.0)
    bad = np.flatnonzero(b < 0)
    t = np.zeros((m, n + m + len(bad) + 1))
    t[:, :n], t[:, n : n + m], t[:, -1] = a * sign[:, None], np.diag(sign), b * sign
    basis = np.arange(n, n + m)
    for k, r in enumerate(bad):
        t[r, n + m + k] = 1.0
        basis[r] = n + m + k

    def pivot(cost: np.ndarray, width: int) -> None:
        while True:
            reduced = cost[:width] - cost[basis] @ t[:, :width]
            enter = np.flatnonzero(reduced > 1e-9)
            if not len(enter):
                return
            e = enter[0]
            col = t[:, e]
            able = np.flatnonzero(col > 1e-9)
            if not len(able):
                raise ValueError("unbounded")
            ratio = t[able, -1] / col[able]
            ties = able[ratio <= ratio.min() + 1e-12]
            r = ties[basis[ties].argmin()]
            t[r] /= t[r, e]
            others = np.arange(m) != r
            t[others] -= np.outer(t[others, e], t[r])
            basis[r] = e

    if len(bad):
        cost = np.zeros(t.shape[1])
        cost[n + m : -1] = -1.0
        pivot(cost, n + m + len(bad))
        if (t[basis >= n + m, -1] > 1e-7).any():
            raise Infeasible("the queues can't bring all sizes inside the bounds")
    cost = np.zeros(t.shape[1])
    cost[:n] = c
    pivot(cost, n + m)
    v = np.zeros(n + m + len(bad))
    v[basis] = t[:, -1]
    return v[:n]


def solve(steps: Steps, sizes: dict[int, int], bounds: Bounds) -> Solution:
    """For up to 8 shards.  Ladders without lines keep z at 0."""
    if len(bounds) > 8:
        raise ValueError("the explicit programme is for up to 8 shards; use the flow")
    lp = build(steps, sizes, bounds)
    n = len(lp.pairs)
    empty = np.zeros((0, 2 * n))
    have = {(i, j) for i, j, _, _ in steps}
    idle = [k for k, p in enumerate(lp.pairs) if p not in have]
    cap = np.vstack([empty, *[np.eye(2 * n)[n + k] for k in idle]])
    v = simplex(np.vstack([lp.dense(), cap]), np.append(lp.b, np.zeros(len(idle))), lp.c)
    flows = {p: int(round(v[k])) for k, p in enumerate(lp.pairs) if round(v[k])}
    return Solution(flows, float(lp.c @ v), {s: 0.0 for s, _, _ in bounds})

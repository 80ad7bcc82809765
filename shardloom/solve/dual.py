"""Prices of shards: a proof that flows are best, independent of how they were found."""

from __future__ import annotations

from itertools import product

from ..sizing import Bounds
from ..utility import Steps, value


def bound(steps: Steps, sizes: dict[int, int], bounds: Bounds, prices: dict[int, float]) -> float:
    """No feasible relocation gains more than this, whatever the prices."""
    total = sum(count * max(0.0, gain - (prices[j] - prices[i])) for i, j, gain, count in steps)
    for s, lo, hi in bounds:
        total += max(prices[s], 0) * (hi - sizes.get(s, 0)) + min(prices[s], 0) * (lo - sizes.get(s, 0))
    return total


def certificate(flows: dict[tuple[int, int], int], steps: Steps, sizes: dict[int, int], bounds: Bounds, prices: dict[int, float]) -> tuple[float, int]:
    """(gap, violation): the bound less the utility of the flows, and by how many nodes the worst bound is broken.  (0, 0) proves the optimum."""
    worst = 0
    for s, lo, hi in bounds:
        end = sizes.get(s, 0) + sum(x for (_, j), x in flows.items() if j == s) - sum(x for (i, _), x in flows.items() if i == s)
        worst = max(worst, lo - end, end - hi)
    capacity: dict[tuple[int, int], int] = {}
    for i, j, _, count in steps:
        capacity[i, j] = capacity.get((i, j), 0) + count
    worst = max([worst, *[x - capacity.get(p, 0) for p, x in flows.items()]])
    return bound(steps, sizes, bounds, prices) - value(steps, flows), worst


def least_bound(steps: Steps, sizes: dict[int, int], bounds: Bounds) -> float:
    """The smallest bound over whole prices; equals the optimum for whole gains.  For a few shards.

    A price difference is at most the gains along a chain of shards.
    """
    top = int(max([s[2] for s in steps], default=0)) * (len(bounds) - 1)
    shards = [s for s, _, _ in bounds]
    return min(bound(steps, sizes, bounds, dict(zip(shards, p))) for p in product(range(-top, top + 1), repeat=len(shards)))

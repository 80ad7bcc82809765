"""The constrained relocation problem: how long a prefix of each queue moves, within size bounds."""

from __future__ import annotations

from ..sizing import Bounds
from ..utility import Steps
from . import dual, flow, program

__all__ = ["dual", "flow", "program", "relocate"]


def relocate(steps: Steps, sizes: dict[int, int], bounds: Bounds, method: str = "flow", repair: bool = False) -> flow.Solution:
    """Flows (i, j) -> x that gain most; sizes end inside the bounds.  method is "flow" or, for a few shards, "program"."""
    if method == "flow":
        return flow.solve(steps, sizes, bounds, repair)
    if method == "program":
        return program.solve(steps, sizes, bounds)
    raise ValueError(f"unknown method {method}")

"""Size-bounded label propagation.

One round: ballots (the one pass over all edges), preferences, their histogram, the relocation problem on the
driver, thresholds, and the move.  The driver gets one row for each (from, to, gain) and sends
back one threshold for each pair; neither grows with the graph.  With `head` the first members of
each queue are averaged before any row reaches the driver.  Preferences and the new map are
written to the shared folder, so a round has no lineage before it and survives lost executors.

Locality costs no pass: the votes that nodes find at home are twice the local edges of the map
that the round starts from.  Only the last map of a run is measured by a join of its own.
Sizes after a move follow from the flows, and the last map's are counted.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import ballots, metrics, preference, queues, rank, relocate, session, solve, utility
from .graph import dense, model
from .sizing import Bounds


@dataclass
class Config:
    """head: members of each queue whose gains are averaged (0: none).  More than steps_limit ladder steps are refused; set head then.

    send: edges are held by node, and a map of up to SENT nodes goes to all executors, so a round doesn't deal the edges
    out again; that costs the driver memory for the map.
    """

    min_gain: int = 1
    tie: str = "stay"
    head: int = 0
    method: str = "flow"
    repair: bool = False
    steps_limit: int = 2_000_000
    send: bool = False


SENT = 1 << 21


class TooManySteps(ValueError):
    """The ladders don't fit on the driver; averaging their heads (Config.head) makes them shorter."""


@dataclass
class Round:
    """hist holds the ladder steps that were solved: averaged ones if there is a head.  at_home: votes at home before the round."""

    shard_map: DataFrame
    wanting: int
    moved: int
    predicted: float
    steps: int
    solution: solve.flow.Solution
    hist: utility.Steps
    sizes: dict[int, int]
    at_home: int = 0
    seconds: dict[str, float] = field(default_factory=dict)


def sizes_of(shard_map: DataFrame) -> dict[int, int]:
    return {r["shard"]: r["count"] for r in shard_map.groupBy("shard").count().collect()}


def _sent(shard_map: DataFrame, nodes: int, cfg: Config) -> DataFrame:
    return F.broadcast(shard_map) if cfg.send and nodes <= SENT else shard_map


def prefer(graph: DataFrame, shard_map: DataFrame, cfg: Config, nodes: int = SENT + 1) -> DataFrame:
    """Preferences from symmetric edges, from adjacency chunks if they have a column nbrs, or from kept bits."""
    tally = dense.tally if dense.is_linked(graph) else ballots.tally_push if "nbrs" in graph.columns else ballots.tally
    return preference.preferences(tally(graph, _sent(shard_map, nodes, cfg)), shard_map, cfg.tie != "go" and cfg.min_gain > 0, cfg.tie)


def _collected(hist: DataFrame, limit: int) -> utility.Steps:
    rows = hist.select("i", "j", "gain", "cnt").limit(limit + 1).collect()
    if len(rows) > limit:
        raise TooManySteps(f"more than {limit} ladder steps: set head, or raise steps_limit")
    return [(r["i"], r["j"], r["gain"], r["cnt"]) for r in rows]


def round(graph: DataFrame, shard_map: DataFrame, bounds: Bounds, cfg: Config | None = None, sizes: dict[int, int] | None = None, span: tuple[int, int] | None = None) -> Round:  # noqa: A001
    """One round.  sizes of the shards and the span of ids are counted unless they are given."""
    cfg = cfg or Config()
    clock, seconds = time.perf_counter(), {}

    def lap(name: str) -> None:
        nonlocal clock
        seconds[name] = time.perf_counter() - clock
        clock = time.perf_counter()

    if sizes is None:
        sizes = sizes_of(shard_map)
    preferred = session.commit(prefer(graph, shard_map, cfg, sum(sizes.values())), name="preferences")
    lap("wishes")
    wants = preference.wanting(cfg.min_gain)
    wishes = preferred.where(wants).select("node", "i", "j", "gain")
    if cfg.head:
        hist = session.commit(queues.histogram(wishes), name="histogram")
        steps = _collected(queues.smoothed(hist, cfg.head), cfg.steps_limit)
        at_home = preferred.agg(F.sum("stay")).first()[0] or 0
    else:
        # one job: the steps, and in the rows without j the votes at home of those that stay
        j, gain = F.when(wants, F.col("j")).alias("j"), F.when(wants, F.col("gain")).alias("gain")
        grouped = preferred.groupBy("i", j, gain).agg(F.count(F.lit(1)).alias("cnt"), F.sum("stay").alias("stay"))
        rows = grouped.limit(cfg.steps_limit + len(bounds) + 1).collect()
        steps = [(r["i"], r["j"], r["gain"], r["cnt"]) for r in rows if r["j"] is not None]
        if len(steps) > cfg.steps_limit:
            raise TooManySteps(f"more than {cfg.steps_limit} ladder steps: set head, or raise steps_limit")
        at_home = sum(r["stay"] for r in rows)
    lap("histogram")
    found = solve.relocate(steps, sizes, bounds, cfg.method, cfg.repair)
    cuts = relocate.cuts(found.flows, hist) if cfg.head else relocate.thresholds(found.flows, steps)
    predicted = queues.value(hist, found.flows) if cfg.head else utility.value(steps, found.flows)
    lap("solve")
    moved = relocate.movers(wishes, cuts, span, None if cfg.head else relocate.crowd(cuts, steps))
    if found.forced:
        moved = moved.union(_forced(shard_map, moved, found.forced))
    new = session.commit(relocate.apply(shard_map, moved), name="map")
    lap("move")
    n = sum(found.flows.values()) + sum(found.forced.values())
    return Round(new, sum(s[3] for s in steps), n, predicted, len(steps), found, steps, sizes, at_home, seconds)


def moved_sizes(sizes: dict[int, int], found: solve.flow.Solution) -> dict[int, int]:
    """Sizes after the flows."""
    out = dict(sizes)
    for flows in (found.flows, found.forced):
        for (i, j), x in flows.items():
            out[i] = out.get(i, 0) - x
            out[j] = out.get(j, 0) + x
    return out


def _forced(shard_map: DataFrame, moved: DataFrame, forced: dict[tuple[int, int], int]) -> DataFrame:
    """Nodes that have to leave though they don't wish to: by id, from those that stay."""
    spark = shard_map.sparkSession
    cuts, at = [], {}
    for (i, j), x in sorted(forced.items()):
        cuts.append((i, j, at.get(i, 0), at.get(i, 0) + x))
        at[i] = at.get(i, 0) + x
    staying = shard_map.join(moved.select("node"), "node", "left_anti").where(F.col("shard").isin(*at))
    placed = rank.ranked(staying, ["shard"], "node", "_r")
    frame = spark.createDataFrame(cuts, "i int, j int, _a long, _b long")
    return placed.join(F.broadcast(frame), (placed["shard"] == frame["i"]) & (F.col("_r") > F.col("_a")) & (F.col("_r") <= F.col("_b"))).select("node", "i", "j")


def _by_node(edges: DataFrame) -> DataFrame:
    """Both directions of each edge, those of a node together, so that votes are counted before they are shuffled; a hub may be many files."""
    return model.symmetric(edges).hint("rebalance", F.col("src"))


@dataclass
class Run:
    shard_map: DataFrame
    history: list[dict]

    def frame(self, spark) -> DataFrame:
        from .schema import HISTORY

        names = [x.split()[0] for x in HISTORY.split(", ")]
        return spark.createDataFrame([tuple(h[n] for n in names) for h in self.history], HISTORY)


def run(edges: DataFrame, init: DataFrame, bounds: Bounds, rounds: int = 8, restraint: tuple[int, ...] = (), cfg: Config | None = None, least_moved: float = 0.0, least_growth: float | None = None, graph: DataFrame | None = None) -> Run:
    """Rounds until `rounds`, or the share of movers is at most least_moved, or locality grew by less than least_growth in the round before.

    restraint holds the smallest gains of the first rounds, e.g. (2, 2).  graph is a prepared
    symmetric edge table or adjacency; by default it is made from edges once.  edges may be kept bits (`dense.linked`).
    """
    cfg = cfg or Config()
    if graph is None:
        graph = edges if dense.is_linked(edges) else session.commit(_by_node(edges) if cfg.send else model.symmetric(edges), name="symmetric")
    shard_map = session.commit(init.select("node", "shard"), name="map")
    sizes = sizes_of(shard_map)
    n, span = sum(sizes.values()), rank.span_of(shard_map, "node")
    total = metrics.edge_count(edges, shard_map) if least_growth is not None else 0
    history = [{"round": 0, "wanting": 0, "moved": 0, "predicted": 0.0, "violations": metrics.violations(sizes, bounds), "seconds": {}}]
    local = []  # local edges of each map but the last, from the votes of the round that starts there
    for k in range(rounds):
        gain = restraint[k] if k < len(restraint) else cfg.min_gain
        r = round(graph, shard_map, bounds, Config(**{**cfg.__dict__, "min_gain": gain}), sizes, span)
        local.append(r.at_home // 2)
        sizes = moved_sizes(sizes, r.solution)
        history.append({"round": k + 1, "wanting": r.wanting, "moved": r.moved, "predicted": float(r.predicted), "violations": metrics.violations(sizes, bounds), "seconds": r.seconds})
        shard_map = r.shard_map
        if k + 1 >= len(restraint) and (r.moved <= least_moved * n or least_growth is not None and len(local) > 1 and local[-1] - local[-2] < least_growth * total):
            break
    last, edge_count = metrics.local_count(edges, _sent(shard_map, n, cfg))
    for h, now, before in zip(history, [*local, last], [(local or [last])[0], *local]):
        h |= {"realised": now - before, "locality": now / max(1, edge_count)}
    history[-1]["violations"] = metrics.violations(sizes_of(shard_map), bounds)
    return Run(shard_map, history)

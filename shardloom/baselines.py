"""What size-bounded propagation is compared with."""

from __future__ import annotations

from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import ballots, preference, session
from .graph import model


def plain_lp(edges: DataFrame, init: DataFrame, rounds: int) -> DataFrame:
    """Every node adopts the plurality of its neighbours, without bounds; ties stay, then go to the smallest label."""
    sym = session.commit(model.symmetric(edges), name="symmetric")
    now = init
    for _ in range(rounds):
        now = session.commit(preference.pluralities(ballots.tally(sym, now), now), name="labels")
    return now


def _vote(sym: DataFrame, labels: DataFrame) -> DataFrame:
    """(node, label): the plurality among the neighbours with a label; ties go to the smallest.  Labels may be any long."""
    far = labels.select(F.col("node").alias("dst"), "label")
    votes = sym.join(far, "dst").groupBy(F.col("src").alias("node"), "label").agg(F.count(F.lit(1)).alias("n"))
    return votes.groupBy("node").agg(F.min(F.struct((-F.col("n")).alias("n"), "label")).alias("m")).select("node", F.col("m.label").alias("label"))


def community_lp(edges: DataFrame, rounds: int) -> DataFrame:
    """(node, label): each node starts with a label of its own."""
    sym = session.commit(model.symmetric(edges), name="symmetric")
    now = model.nodes_of(edges).select("node", F.col("node").alias("label"))
    for _ in range(rounds):
        now = session.commit(_vote(sym, now), name="labels")
    return now


def seeded_lp(edges: DataFrame, seeds: DataFrame, rounds: int) -> DataFrame:
    """(node, label): seeds keep their label, others adopt the plurality of neighbours that have one."""
    sym = session.commit(model.symmetric(edges), name="symmetric")
    fixed = seeds.select("node", F.col("label").cast("long").alias("label"))
    now = fixed
    for _ in range(rounds):
        voted = _vote(sym, now).join(fixed.select("node"), "node", "left_anti")
        now = session.commit(voted.union(fixed), name="labels")
    return now


def penalised_lp(edges: DataFrame, init: DataFrame, rounds: int, weight: float) -> DataFrame:
    """Votes less weight times the shard's size decide, so large shards repel; bounds are not kept."""
    sym = session.commit(model.symmetric(edges), name="symmetric")
    now = init
    for _ in range(rounds):
        size = now.groupBy("shard").agg(F.count(F.lit(1)).alias("_size"))
        own = now.select("node", "shard", F.lit(0).cast("long").alias("votes"))
        votes = ballots.tally(sym, now).union(own).groupBy("node", "shard").agg(F.sum("votes").alias("votes"))
        scored = votes.join(F.broadcast(size), "shard").select("node", "shard", (F.col("votes") - F.lit(weight) * F.col("_size")).alias("score"))
        best = scored.groupBy("node").agg(F.min(F.struct((-F.col("score")).alias("s"), "shard")).alias("m"))
        now = session.commit(best.select("node", F.col("m.shard").alias("shard")), name="labels")
    return now


def stream_greedy(adj: DataFrame, n_shards: int, capacity: int, parts: int = 1) -> DataFrame:
    """One pass over adjacency lists: each node goes where most of its placed neighbours are, weighed by the room left there.

    parts=1 is the sequential method.  With more parts, hashed slices of the nodes are placed
    side by side, each with its share of the capacity and its own view of what is placed.
    """
    share = -(-capacity // parts)

    def place(pdf: pd.DataFrame) -> pd.DataFrame:
        load, where, out = [0] * n_shards, {}, []
        for node, nbrs in sorted(pdf.groupby("node")["nbrs"].agg(lambda x: [v for c in x for v in c]).items()):
            seen = [0] * n_shards
            for v in nbrs:
                if v in where:
                    seen[where[v]] += 1
            if min(load) >= share:
                raise ValueError(f"{n_shards} shards of {capacity} nodes are full")
            s = max((k for k in range(n_shards) if load[k] < share), key=lambda k: (seen[k] * (1 - load[k] / share), -load[k], -k))
            load[s] += 1
            where[node] = s
            out.append((node, s))
        return pd.DataFrame(out, columns=["node", "shard"])

    part = F.pmod(F.xxhash64("node"), F.lit(parts)).cast("int")
    return adj.select("node", "nbrs", part.alias("_part")).groupBy("_part").applyInPandas(lambda pdf: place(pdf), "node long, shard int")


def exact_bisection(edges: DataFrame, most: int = 16) -> tuple[int, set[int]]:
    """The fewest edges between two halves, and one half, by trying all; for up to `most` nodes."""
    pairs = [(r["src"], r["dst"]) for r in edges.limit(most * most).collect()]
    nodes = sorted({v for p in pairs for v in p})
    if len(nodes) > most:
        raise ValueError(f"more than {most} nodes")
    return min(((sum((a in half) != (b in half) for a, b in pairs), sorted(half)) for half in map(set, combinations(nodes, len(nodes) // 2))), key=lambda x: x)

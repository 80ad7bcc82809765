"""Questions about runs: slack, smoothing, loads, volatility."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import solve, utility
from .sizing import Bounds
from .utility import Steps


def slack(steps: Steps, sizes: dict[int, int], bounds: Bounds) -> list[dict]:
    """Utility and movers with all wishes and with those of gain 2 or more: nodes that gain little still make room for others."""
    out = []
    for name, least in (("all", 1), ("gain_2_or_more", 2)):
        some = [s for s in steps if s[2] >= least]
        found = solve.relocate(some, sizes, bounds)
        out.append({"wishes": name, "wanting": sum(s[3] for s in some), "moved": sum(found.flows.values()), "utility": found.utility})
    return out


def smoothing_loss(steps: Steps, sizes: dict[int, int], bounds: Bounds, heads: list[int]) -> list[dict]:
    """Steps saved and true utility lost by averaging heads; bounds hold in either case."""
    exact = solve.relocate(steps, sizes, bounds)
    out = []
    for head in heads:
        smooth = utility.smooth_head(steps, head)
        found = solve.relocate(smooth, sizes, bounds)
        true = utility.value(steps, found.flows)
        out.append({"head": head, "steps": len(smooth), "steps_exact": len(steps), "utility": true, "loss": exact.utility - true})
    return out


def utility_curve(steps: Steps, i: int, j: int, head: int, moved: int) -> list[dict]:
    """The ladder of one queue, exact and averaged, at each of its members, and whether the cut lies there."""
    queue = [s for s in steps if s[:2] == (i, j)]
    total = sum(s[3] for s in queue)
    smooth = utility.smooth_head(queue, head)
    return [{"x": x, "exact": utility.value(queue, {(i, j): x}), "smoothed": utility.value(smooth, {(i, j): x}), "cut": x == moved} for x in range(total + 1)]


def volatility(log: DataFrame, group: str | None, bucket: str) -> DataFrame:
    """Peak over mean traffic per time bucket, for each group or for the whole log (ts, group)."""
    keys = [group] if group else []
    per = log.groupBy(*keys, F.window("ts", bucket).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return per.groupBy(*keys).agg(F.count(F.lit(1)).alias("buckets"), F.max("n").alias("peak"), (F.max("n") / F.avg("n")).alias("peak_over_mean"))


def machine_load(queries: DataFrame, shard_map: DataFrame, bucket: str = "1 day", replicas: int = 1) -> DataFrame:
    """Queries of each machine, their share of the mean, and the peak bucket over the machine's own mean."""
    met = queries.join(shard_map, "node").groupBy("shard", F.window("ts", bucket).alias("w")).agg((F.count(F.lit(1)) / replicas).alias("n"))
    per = met.groupBy("shard").agg(F.sum("n").alias("queries"), (F.max("n") / F.avg("n")).alias("peak_over_mean"))
    return per.crossJoin(per.agg(F.avg("queries").alias("_m"))).select("shard", "queries", (F.col("queries") / F.col("_m")).alias("times_mean"), "peak_over_mean")


def component_sizes(edges: DataFrame, shard_map: DataFrame, rounds: int = 50) -> DataFrame:
    """(shard, component, nodes) of the graph's local edges: how many pieces a shard falls into."""
    from . import session
    from .graph import model

    sym = session.commit(model.symmetric(model.filter_edges(edges, shard_map, "local")), name="local")
    label = session.commit(shard_map.select("node", F.col("node").alias("label")), name="labels")
    for _ in range(rounds):
        near = sym.join(label.select(F.col("node").alias("dst"), "label"), "dst").groupBy(F.col("src").alias("node")).agg(F.min("label").alias("near"))
        via = label.join(near, "node", "left").select("node", F.col("label").alias("was"), F.least("label", F.coalesce("near", "label")).alias("via"))
        jump = label.select(F.col("node").alias("via"), F.col("label").alias("far"))
        new = session.commit(via.join(jump, "via").select("node", "was", F.least("via", "far").alias("label")), name="labels")
        done = new.where("was <> label").limit(1).count() == 0
        label = new.select("node", "label")
        if done:
            break
    return label.join(shard_map, "node").groupBy("shard", F.col("label").alias("component")).agg(F.count(F.lit(1)).alias("nodes"))

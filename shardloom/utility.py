"""Utility ladders: cumulated gain of the first x members of a queue, concave and piecewise linear."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

Steps = list[tuple[int, int, float, int]]  # i, j, gain, count


def ladders(hist: DataFrame) -> DataFrame:
    """(i, j, step, slope, intercept, x_to, u_to): the lines of each queue, best gain first."""
    order = Window.partitionBy("i", "j").orderBy(F.desc("gain"))
    upto = order.rowsBetween(Window.unboundedPreceding, 0)
    x, u = F.sum("cnt").over(upto), F.sum(F.col("gain") * F.col("cnt")).over(upto)
    return hist.select(
        "i", "j", F.row_number().over(order).alias("step"), F.col("gain").cast("double").alias("slope"),
        (u - F.col("gain") * x).cast("double").alias("intercept"), x.alias("x_to"), u.cast("double").alias("u_to"),
    )


def evaluate(lines: DataFrame, flows: DataFrame) -> DataFrame:
    """(i, j, x, utility): the lowest line at x; no line means nothing to move."""
    met = flows.join(lines, ["i", "j"], "left")
    return met.groupBy("i", "j", "x").agg(F.coalesce(F.min(F.col("slope") * F.col("x") + F.col("intercept")), F.lit(0.0)).alias("utility"))


def smooth_head(steps: Steps, head: int) -> Steps:
    """Replaces the gains of the first `head` members of each queue by their mean; the step astride is shortened."""
    if head <= 0:
        return steps
    queues: dict[tuple[int, int], list[tuple[float, int]]] = {}
    for i, j, gain, count in steps:
        queues.setdefault((i, j), []).append((gain, count))
    out: Steps = []
    for (i, j), queue in sorted(queues.items()):
        queue.sort(key=lambda s: -s[0])
        total = sum(c for _, c in queue)
        c = min(head, total)
        left, gained, rest = c, 0.0, []
        for gain, count in queue:
            used = min(left, count)
            gained += gain * used
            left -= used
            if count > used:
                rest.append((gain, count - used))
        out.append((i, j, gained / c, c))
        out += [(i, j, gain, count) for gain, count in rest]
    return out


def value(steps: Steps, flows: dict[tuple[int, int], int]) -> float:
    """Utility of moving the first flows[i, j] members of each queue."""
    total = 0.0
    left = dict(flows)
    for i, j, gain, count in sorted(steps, key=lambda s: (s[0], s[1], -s[2])):
        used = min(left.get((i, j), 0), count)
        total += gain * used
        if used:
            left[i, j] -= used
    return total

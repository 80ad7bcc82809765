"""Thresholds of queues, and the step that moves their prefixes."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import rank
from .utility import Steps

Thresholds = list[tuple[int, int, float, int]]
ONE_TASK = 500_000


def thresholds(flows: dict[tuple[int, int], int], steps: Steps) -> Thresholds:
    """(i, j, cut_gain, ties): members above cut_gain move, and the first `ties` of those at it."""
    queues: dict[tuple[int, int], list[tuple[float, int]]] = {}
    for i, j, gain, count in steps:
        if (i, j) in flows:
            queues.setdefault((i, j), []).append((gain, count))
    out = []
    for (i, j), x in sorted(flows.items()):
        left = x
        for gain, count in sorted(queues.get((i, j), ()), reverse=True):
            if left <= count:
                if x:
                    out.append((i, j, float(gain), left))
                break
            left -= count
    return out


def cuts(flows: dict[tuple[int, int], int], hist: DataFrame) -> Thresholds:
    """The same thresholds from a histogram that stays in Spark; the driver gets one row for each pair."""
    if not flows:
        return []
    wanted = hist.sparkSession.createDataFrame([(i, j, int(x)) for (i, j), x in sorted(flows.items()) if x], "i int, j int, x long")
    upto = Window.partitionBy("i", "j").orderBy(F.desc("gain")).rowsBetween(Window.unboundedPreceding, 0)
    met = hist.join(F.broadcast(wanted), ["i", "j"]).withColumn("upto", F.sum("cnt").over(upto))
    at = met.where((F.col("upto") - F.col("cnt") < F.col("x")) & (F.col("x") <= F.col("upto")))
    return [(r["i"], r["j"], float(r["gain"]), r["ties"]) for r in at.select("i", "j", "gain", (F.col("x") - F.col("upto") + F.col("cnt")).alias("ties")).orderBy("i", "j").collect()]


def crowd(cuts: Thresholds, steps: Steps) -> int:
    """Members of the largest step at a cut."""
    count = {(i, j, float(gain)): n for i, j, gain, n in steps}
    return max((count[i, j, gain] for i, j, gain, _ in cuts), default=0)


def movers(wishes: DataFrame, cuts: Thresholds, span: tuple[int, int] | None = None, largest: int | None = None) -> DataFrame:
    """(node, i, j) of the nodes that move.  Only those at a cut are ranked, by their id.

    span holds the smallest and the largest id, if they are known.  A pair is ranked in one task only
    if it is known that no pair has more than ONE_TASK members at its cut (largest); else in stretches.
    """
    spark: SparkSession = wishes.sparkSession
    if not cuts:
        return wishes.select("node", "i", "j").limit(0)
    frame = spark.createDataFrame(cuts, "i int, j int, cut_gain double, ties long")
    met = wishes.join(F.broadcast(frame), ["i", "j"])
    above = met.where(F.col("gain") > F.col("cut_gain")).select("node", "i", "j")
    tied = met.where(F.col("gain") == F.col("cut_gain"))
    if largest is not None and largest <= ONE_TASK:
        place = F.row_number().over(Window.partitionBy("i", "j").orderBy("node"))
        return above.union(tied.withColumn("_rank", place).where(F.col("_rank") <= F.col("ties")).select("node", "i", "j"))
    return above.union(rank.take_exact(tied, ["i", "j"], "ties", "node", span).select("node", "i", "j"))


def apply(shard_map: DataFrame, moved: DataFrame) -> DataFrame:
    """The shard map after the moves."""
    return shard_map.join(moved.select("node", "j"), "node", "left").select("node", F.coalesce("j", "shard").alias("shard"))

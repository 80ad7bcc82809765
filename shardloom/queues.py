"""Queues of wishes between two shards."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def histogram(wishes: DataFrame) -> DataFrame:
    """(i, j, gain, cnt): all that the relocation programme needs, whatever the number of nodes."""
    return wishes.groupBy("i", "j", "gain").agg(F.count(F.lit(1)).alias("cnt"))


def smoothed(hist: DataFrame, head: int) -> DataFrame:
    """(i, j, gain, cnt) with the gains of the first `head` members of each queue averaged; the step astride is cut in two.

    Done before the driver sees a row, which is what averaging is for.
    """
    order = Window.partitionBy("i", "j").orderBy(F.desc("gain"))
    upto = F.sum("cnt").over(order.rowsBetween(Window.unboundedPreceding, 0))
    inside = F.least(F.col("cnt"), F.greatest(F.lit(head) - (F.col("upto") - F.col("cnt")), F.lit(0)))
    cut = hist.withColumn("upto", upto).withColumn("inside", inside)
    mean = cut.groupBy("i", "j").agg((F.sum(F.col("gain") * F.col("inside")) / F.sum("inside")).alias("gain"), F.sum("inside").alias("cnt"))
    rest = cut.where(F.col("cnt") > F.col("inside")).select("i", "j", F.col("gain").cast("double").alias("gain"), (F.col("cnt") - F.col("inside")).alias("cnt"))
    return mean.unionByName(rest)


def value(hist: DataFrame, flows: dict[tuple[int, int], int]) -> float:
    """Utility of moving the first flows[i, j] members of each queue, from a histogram that stays in Spark."""
    if not flows:
        return 0.0
    wanted = hist.sparkSession.createDataFrame([(i, j, int(x)) for (i, j), x in flows.items()], "i int, j int, x long")
    upto = F.sum("cnt").over(Window.partitionBy("i", "j").orderBy(F.desc("gain")).rowsBetween(Window.unboundedPreceding, 0))
    met = hist.withColumn("upto", upto).join(F.broadcast(wanted), ["i", "j"])
    taken = F.least(F.col("cnt"), F.greatest(F.col("x") - (F.col("upto") - F.col("cnt")), F.lit(0)))
    return float(met.agg(F.sum(F.col("gain") * taken)).first()[0] or 0.0)


def ranked(wishes: DataFrame) -> DataFrame:
    """Explicit order of each queue; for tests and small queues, as it sorts the nodes."""
    return wishes.withColumn("place", F.row_number().over(Window.partitionBy("i", "j").orderBy(F.desc("gain"), "node")))

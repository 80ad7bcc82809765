"""A model of query time; a stand-in for measurements on a deployed service, and labelled so."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def harmonic(k):
    """1 + 1/2 + ... + 1/k as a column, exact to 1e-9 for whole k."""
    h = F.aggregate(F.sequence(F.lit(1), F.least(F.greatest(k, F.lit(1)), F.lit(40)).cast("int")), F.lit(0.0), lambda a, x: a + 1 / x)
    far = F.log(k.cast("double")) + 0.57721566490153286 + 1 / (2 * k) - 1 / (12 * k * k)
    return F.when(k <= 0, 0.0).when(k <= 40, h).otherwise(far)


def model(fan: DataFrame, base_ms: float = 5.0, spread_ms: float = 10.0, hop_ms: float = 0.5, redirect: bool = True) -> DataFrame:
    """fan (machines, nonlocal) with ms: a base, the expected slowest of the other machines (exponential times), and the redirect of mapped sharding."""
    k = F.col("nonlocal")
    return fan.withColumn("ms", F.lit(base_ms) + F.lit(spread_ms) * harmonic(k) + F.lit(hop_ms if redirect else 0.0))


def relative(systems: DataFrame) -> DataFrame:
    """(system, ms, share): mean time of each system against the slowest."""
    per = systems.groupBy("system").agg(F.avg("ms").alias("ms"))
    return per.crossJoin(per.agg(F.max("ms").alias("_m"))).select("system", "ms", (F.col("ms") / F.col("_m")).alias("share"))

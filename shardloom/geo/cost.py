"""Cities of nodes, their population, mean degree, position and cost."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

EARTH_KM = 6371.0
SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]


def locate(customer: DataFrame) -> DataFrame:
    """(node, city, country, region, lat, lon) of customers; a city is a market segment of a nation, on a made-up map."""
    seg = F.array_position(F.array(*[F.lit(s) for s in SEGMENTS]), F.col("c_mktsegment")).cast("int") - 1
    n = F.col("c_nationkey")
    return customer.select(
        F.col("c_custkey").alias("node"), (5 * n + seg).cast("int").alias("city"), n.cast("int").alias("country"), (n % 5).cast("int").alias("region"),
        (F.lit(-60.0) + 8 * ((7 * n) % 16) + seg).alias("lat"), (F.lit(-180.0) + 72 * (n % 5) + 14 * F.floor(n / 5) + 2.5 * seg).alias("lon"),
    )


def haversine_km(lat1, lon1, lat2, lon2):
    """Great-circle distance; of Columns, or of numpy arrays."""
    if isinstance(lat1, Column) or isinstance(lat2, Column):
        r, s, c, a, q = F.radians, F.sin, F.cos, F.asin, F.sqrt
        as_col = lambda x: x if isinstance(x, Column) else F.lit(x)
        lat1, lon1, lat2, lon2 = map(as_col, (lat1, lon1, lat2, lon2))
        low = lambda x: F.least(F.lit(1.0), x)
    else:
        r, s, c, a, q = np.radians, np.sin, np.cos, np.arcsin, np.sqrt
        low = lambda x: np.minimum(1.0, x)
    u, v = s(r(lat2 - lat1) / 2), s(r(lon2 - lon1) / 2)
    return 2 * EARTH_KM * a(low(q(u * u + c(r(lat1)) * c(r(lat2)) * v * v)))


def city_stats(located: DataFrame, degrees: DataFrame) -> DataFrame:
    """(city, country, region, pop, avg_deg, lat, lon); nodes without edges have degree 0."""
    d = located.join(degrees, "node", "left").withColumn("degree", F.coalesce("degree", F.lit(0)))
    return d.groupBy("city").agg(
        F.min("country").alias("country"), F.min("region").alias("region"), F.count(F.lit(1)).alias("pop"),
        (F.sum("degree") / F.count(F.lit(1))).alias("avg_deg"), F.min("lat").alias("lat"), F.min("lon").alias("lon"),
    )


def cost(stats: DataFrame, lam: float | None = None) -> DataFrame:
    """stats with cost = pop (1 + lam avg_deg); lam is one over the graph's mean degree by default, and 0 counts people only."""
    if lam is None:
        r = stats.agg(F.sum(F.col("pop") * F.col("avg_deg")).alias("d"), F.sum("pop").alias("n")).first()
        lam = (r["n"] / r["d"]) if r["d"] else 0.0
    return stats.withColumn("cost", F.col("pop") * (1 + F.lit(lam) * F.col("avg_deg")))

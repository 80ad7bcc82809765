"""The SQL front door: functions, table functions and views."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from .geo.fill import City, fill
from .serve.occupancy import law


def shard_of(node: pd.Series, n: pd.Series) -> pd.Series:
    """The shard of an id under modulus sharding."""
    return (node % n).astype("int32")


def occupancy_mean(m: pd.Series, d: pd.Series) -> pd.Series:
    """Mean number of m machines that d draws hit."""
    return m * (1 - (1 - 1 / m) ** d)


def ladder_utility(gain: pd.Series, cnt: pd.Series, x: pd.Series) -> float:
    """Utility of the first x members of the queue made of the grouped rows."""
    left, total = float(x.iloc[0]) if len(x) else 0.0, 0.0
    for g, c in sorted(zip(gain, cnt), reverse=True):
        used = min(left, c)
        total, left = total + g * used, left - used
    return total


class RadialFillRows:
    """radial_fill_rows(TABLE(cities) WITH SINGLE PARTITION, n): city rows are few, and the fill needs them all."""

    def __init__(self):
        self.cities, self.n = [], 1

    def eval(self, row, n: int):
        self.cities.append(City(row["city"], row["country"], row["cost"], row["lat"], row["lon"], row["pop"]))
        self.n = n

    def terminate(self):
        portions, _ = fill(sorted(self.cities, key=lambda c: c.city), self.n) if self.cities else ([], [])
        for p in portions:
            yield p.city, p.shard, p.frac, p.cum_lo, p.cum_hi


class LadderLines:
    """ladder_lines(TABLE(hist) PARTITION BY (i, j)): the lines of each queue."""

    def __init__(self):
        self.steps = []

    def eval(self, row):
        self.steps.append((float(row["gain"]), int(row["cnt"])))

    def terminate(self):
        x = u = 0.0
        for gain, count in sorted(self.steps, reverse=True):
            yield gain, u - gain * x, int(x + count)
            x, u = x + count, u + gain * count


class OccupancyLaw:
    """occupancy_law(m, d)"""

    def eval(self, m: int, d: int):
        for k, p in enumerate(law(m, d)[d].tolist()):
            if p > 0:
                yield k, p


def register(spark: SparkSession) -> None:
    """Makes all functions known to the session's SQL."""
    for f, kind in ((shard_of, "int"), (occupancy_mean, "double"), (ladder_utility, "double")):
        spark.udf.register(f.__name__, pandas_udf(f, kind))
    for name, c, kind in (
        ("radial_fill_rows", RadialFillRows, "city int, shard int, frac double, cum_lo double, cum_hi double"),
        ("ladder_lines", LadderLines, "slope double, intercept double, x_to long"),
        ("occupancy_law", OccupancyLaw, "k int, p double"),
    ):
        spark.udtf.register(name, udtf(c, returnType=kind))


def views(edges: DataFrame, shard_map: DataFrame) -> None:
    """Temp views edges, shard_map and shard_matrix."""
    from .metrics import matrix

    edges.createOrReplaceTempView("edges")
    shard_map.createOrReplaceTempView("shard_map")
    matrix(edges, shard_map).createOrReplaceTempView("shard_matrix")


def locality_between(spark: SparkSession, low: int, high: int) -> DataFrame:
    """A parameterised statement over the views: locality of the edges with src in [low, high)."""
    return spark.sql(
        "SELECT count(*) AS edges, avg(CAST(a.shard = b.shard AS DOUBLE)) AS locality FROM edges e JOIN shard_map a ON e.src = a.node JOIN shard_map b ON e.dst = b.node WHERE e.src >= :low AND e.src < :high",
        args={"low": low, "high": high},
    )

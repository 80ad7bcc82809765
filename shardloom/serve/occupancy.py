"""How many of m machines d random draws hit."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import rank


def hit_prob(m, d) -> Column:
    """Chance that a machine holds one of d neighbours; m times that is the mean."""
    m, d = (x if isinstance(x, Column) else F.lit(x) for x in (m, d))
    return 1 - F.pow(1 - 1 / m, d)


def law(m: int, d_max: int, nonlocal_only: bool = False) -> np.ndarray:
    """p[d, k]: chance that d draws hit k machines, or k machines other than the own one."""
    p = np.zeros((d_max + 1, m + 1))
    p[0, 0] = 1
    k = np.arange(m + 1)
    fresh = np.maximum((m - 1 - k if nonlocal_only else m - k) / m, 0)
    for d in range(d_max):
        p[d + 1] = p[d] * (1 - fresh)
        p[d + 1, 1:] += p[d, :-1] * fresh[:-1]
    return p


def exact(spark: SparkSession, m: int, d_max: int, nonlocal_only: bool = False) -> DataFrame:
    """(d, k, p) for chances above 0."""
    p = law(m, d_max, nonlocal_only)
    d, k = np.nonzero(p > 0)
    return spark.createDataFrame(list(zip(d.tolist(), k.tolist(), p[d, k].tolist())), "d int, k int, p double")


def recursive(spark: SparkSession, m: int, d_max: int) -> DataFrame:
    """The same law as `exact`, by recursion in SQL; for d_max below the recursion limit of 100."""
    return spark.sql(
        """WITH RECURSIVE step(d, k, p) AS (
             SELECT 0, array(0), array(CAST(1 AS DOUBLE))
             UNION ALL
             SELECT d + 1, sequence(0, d + 1), transform(sequence(0, d + 1), k -> coalesce(try_element_at(p, k + 1) * k / :m, 0D) + IF(k > 0, coalesce(try_element_at(p, k) * greatest(:m - k + 1, 0) / :m, 0D), 0D))
             FROM step WHERE d < :top)
           SELECT d, e.k, e.p FROM step LATERAL VIEW explode(arrays_zip(k, p)) AS e WHERE e.p > 0""",
        args={"m": m, "top": d_max},
    )


def simulate(trials: DataFrame, m: int, degrees: list[int], seed: int = 0) -> DataFrame:
    """(d, k, share) by one trial of each degree for each node of `trials`: draws are arithmetic hashes of node, degree and number, the same in every engine."""
    wide = max(degrees) + 1

    def machine(i: Column) -> Column:
        number = F.pmod((F.col("node") * wide + F.col("d")) * wide + i, F.lit(1 << 31))
        # two turns, so that neighbouring numbers have nothing in common
        return F.pmod(F.floor(rank.hashed(F.floor(rank.hashed(number, seed) / 7)) / 65536), F.lit(m))

    per = trials.select("node", F.explode(F.array(*[F.lit(d) for d in degrees])).alias("d")).select("d", F.size(F.array_distinct(F.transform(F.sequence(F.lit(1), F.col("d")), machine))).cast("long").alias("k"))
    counted = per.groupBy("d", "k").agg(F.count(F.lit(1)).alias("n"))
    return counted.crossJoin(trials.agg(F.count(F.lit(1)).alias("_t"))).select("d", "k", (F.col("n") / F.col("_t")).alias("share"))


def mixture(dist: DataFrame, degrees: DataFrame) -> DataFrame:
    """(k, p) over a law of degrees (degree, weight): of nodes, or of queries."""
    w = degrees.crossJoin(degrees.agg(F.sum("weight").alias("_t")))
    return dist.join(w, dist["d"] == w["degree"]).groupBy("k").agg(F.sum(F.col("p") * F.col("weight") / F.col("_t")).alias("p"))


def modulus_fanout(hist: DataFrame, m: int, nonlocal_only: bool = True) -> DataFrame:
    """The fan-out law of modulus sharding over a degree histogram (degree, weight); the driver gets the largest degree."""
    top = hist.agg(F.max("degree")).first()[0] or 0
    return mixture(exact(hist.sparkSession, m, int(top), nonlocal_only), hist)


def distance(measured: DataFrame, law: DataFrame) -> DataFrame:
    """(distance): total variation between a measured histogram (machines, queries) and a law (k, p); 0 is equal, 1 is disjoint."""
    share = measured.crossJoin(measured.agg(F.sum("queries").alias("_t"))).select(F.col("machines").cast("int").alias("k"), (F.col("queries") / F.col("_t")).alias("o"))
    met = law.select("k", "p").join(share, "k", "full")
    return met.agg((F.sum(F.abs(F.coalesce("p", F.lit(0.0)) - F.coalesce("o", F.lit(0.0)))) / 2).alias("distance"))

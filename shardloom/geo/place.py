"""Nodes from a city map."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .. import rank


def place(located: DataFrame, city_map: DataFrame, seed: int = 0, exact: bool = False) -> DataFrame:
    """(node, shard).  Whole cities go where the map says; nodes of a split city by a hashed number, or by exact quotas."""
    if exact:
        n = located.groupBy("city").agg(F.count(F.lit(1)).alias("_n"))
        cuts = city_map.join(n, "city").select("city", "shard", F.floor(F.col("cum_lo") * F.col("_n") + 0.5).alias("_a"), F.floor(F.col("cum_hi") * F.col("_n") + 0.5).alias("_b"))
        r = rank.ranked(located.select("node", "city"), ["city"], "node", "_r").withColumnRenamed("city", "_city")
        return r.join(F.broadcast(cuts), (F.col("_city") == F.col("city")) & (F.col("_r") > F.col("_a")) & (F.col("_r") <= F.col("_b"))).select("node", "shard")
    u = located.select("node", "city", rank.uniform("node", seed).alias("_u"))
    # the last portion of a city ends at 1, above every u
    return rank.interval_lookup(u, "city", "_u", city_map.select("city", "shard", "cum_lo", "cum_hi")).select("node", "shard")


def place_new(arrivals: DataFrame, city_map: DataFrame, seed: int = 0) -> DataFrame:
    """Shards of later arrivals (a stream or a table with node and city), by the same law as `place`."""
    u = arrivals.withColumn("_u", rank.uniform("node", seed))
    return rank.interval_lookup(u, "city", "_u", city_map.select("city", "shard", "cum_lo", "cum_hi")).drop("_u", "cum_lo", "cum_hi")


def drift(old_map: DataFrame, new_cities: DataFrame) -> DataFrame:
    """What the old map costs now: (shard, cost, times_mean), and cities that the map doesn't know in shard -1."""
    known = new_cities.select("city", "cost").join(old_map.select("city", "shard", "frac"), "city", "left")
    per = known.groupBy(F.coalesce("shard", F.lit(-1)).alias("shard")).agg(F.sum(F.coalesce("frac", F.lit(1.0)) * F.col("cost")).alias("cost"))
    return per.crossJoin(per.agg(F.avg("cost").alias("_m"))).select("shard", "cost", (F.col("cost") / F.col("_m")).alias("times_mean"))

"""Dealing virtual shards to machines from west to east."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def main_cities(city_map: DataFrame, cities: DataFrame) -> DataFrame:
    """(vshard, city, lon, region): the most populated city that a shard holds a part of."""
    met = city_map.join(cities.select("city", "pop", "lon", "region"), "city")
    best = met.groupBy("shard").agg(F.max(F.struct("pop", (-F.col("city")).alias("_c"), "lon", "region")).alias("m"))
    return best.select(F.col("shard").alias("vshard"), (-F.col("m._c")).alias("city"), F.col("m.lon").alias("lon"), F.col("m.region").alias("region"))


def deal_cyclic(mains: DataFrame, n_machines: int) -> DataFrame:
    """(vshard, machine): neighbours by longitude go to different machines, so their peaks don't meet.  One row for each virtual shard."""
    place = F.row_number().over(Window.orderBy("lon", "vshard")) - 1
    return mains.select("vshard", (place % n_machines).cast("int").alias("machine"))


def deal_blocks(mains: DataFrame, machines: dict[int, list[int]], rack_of_region: dict[int, int], balance_region: int) -> DataFrame:
    """(vshard, machine, rack): regions keep to their rack, the balancing region fills the rack with fewer shards, and each rack deals cyclically."""
    spark = mains.sparkSession
    rows = sorted((r["lon"], r["vshard"], r["region"]) for r in mains.collect())
    block: dict[int, list[int]] = {rack: [v for _, v, g in rows if g != balance_region and rack_of_region[g] == rack] for rack in machines}
    for _, v, g in rows:
        if g == balance_region:
            rack = min(machines, key=lambda k: (len(block[k]) / len(machines[k]), k))
            block[rack].append(v)
    where = {v: lon for lon, v, _ in rows}
    out = []
    for rack, vshards in block.items():
        for k, v in enumerate(sorted(vshards, key=lambda v: (where[v], v))):
            out.append((v, machines[rack][k % len(machines[rack])], rack))
    return spark.createDataFrame(out, "vshard int, machine int, rack int")


def to_machines(shard_map: DataFrame, dealt: DataFrame) -> DataFrame:
    """A map of virtual shards as a map of machines."""
    d = F.broadcast(dealt.select(F.col("vshard").alias("shard"), "machine"))
    return shard_map.join(d, "shard").select("node", F.col("machine").alias("shard"))

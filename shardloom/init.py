"""Initial shard maps (node, shard)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import rank
from .sizing import Bounds


def modulus(nodes: DataFrame, n_shards: int) -> DataFrame:
    return nodes.select("node", F.pmod("node", F.lit(n_shards)).cast("int").alias("shard"))


def hashed(nodes: DataFrame, n_shards: int, seed: int = 0) -> DataFrame:
    return nodes.select("node", F.pmod(F.floor(rank.hashed("node", seed) / 65536), F.lit(n_shards)).cast("int").alias("shard"))


def quotas(n_nodes: int, bounds: Bounds) -> list[int]:
    """Sizes inside the bounds that sum to n_nodes: the lower bounds, and the rest dealt out by the room above them."""
    size = [lo for _, lo, _ in bounds]
    room = [hi - lo for _, lo, hi in bounds]
    left, total = n_nodes - sum(size), sum(room)
    if not 0 <= left <= total:
        raise ValueError("no sharding of this many nodes fits the bounds")
    done = 0
    for k, r in enumerate(room):
        done += r
        upto = left * done // total if total else 0
        size[k] += upto - (sum(size[:k]) - sum(lo for _, lo, _ in bounds[:k]))
    return size


def random_proportional(nodes: DataFrame, bounds: Bounds, seed: int = 0) -> DataFrame:
    """A random map with exact sizes inside the bounds: nodes in the order of a hash, cut by quotas."""
    spark = nodes.sparkSession
    n = nodes.count()
    size = quotas(n, bounds)
    cuts, at = [], 0
    for (s, _, _), k in zip(bounds, size):
        cuts.append((0, s, at, at + k))
        at += k
    # a unique number in hash order: the hash above, the id below
    shuffled = nodes.select("node", F.lit(0).alias("_k"), (rank.hashed("node", seed) * F.lit(2147483648) + F.pmod("node", F.lit(2147483648))).alias("_o"))
    placed = rank.ranked(shuffled, ["_k"], "_o", "_r")
    frame = spark.createDataFrame(cuts, "_k int, shard int, _a long, _b long")
    return placed.join(F.broadcast(frame), (placed["_k"] == frame["_k"]) & (F.col("_r") > F.col("_a")) & (F.col("_r") <= F.col("_b"))).select("node", "shard")


def by_attribute(nodes: DataFrame, col: str, n_shards: int) -> DataFrame:
    """Values of an attribute kept whole: the largest are dealt to the shards to and fro, then the next.

    Ranks of the values come from a distributed sort, so there may be millions of them (hosts, addresses).
    """
    sized = nodes.groupBy(col).agg(F.count(F.lit(1)).alias("_n"))
    placed = rank.dealt(sized, [F.desc("_n"), F.col(col).asc_nulls_first()], "_r").withColumn("_r", F.col("_r") - 1)
    turn, seat = F.floor(F.col("_r") / n_shards), F.col("_r") % n_shards
    shard = F.when(turn % 2 == 0, seat).otherwise(n_shards - 1 - seat).cast("int")
    return nodes.join(placed.select(F.col(col).alias("_v"), shard.alias("shard")), nodes[col].eqNullSafe(F.col("_v"))).select("node", "shard")

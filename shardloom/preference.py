"""Wishes (node, i, j, gain): the shard j where a node of shard i has most neighbours, and how many more than at home."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_SHARDS = 1 << 21


def preferences(ballots: DataFrame, shard_map: DataFrame, home_first: bool = True, tie: str = "stay") -> DataFrame:
    """(node, i, j, gain, stay) of every node with neighbours: its best shard j, what j has more than home, and its votes at home.

    One aggregate of longs for each node: votes, a bit for ties, and the shard are packed in one
    number.  Ties go to the home shard if home_first, else to another one; then to the smallest shard,
    or to a hashed choice if tie is "hash".  Hashed ties and votes that are no whole numbers can't be
    packed; they go through an aggregate of structs.
    """
    both = ballots.join(shard_map.select("node", F.col("shard").alias("home")), "node")
    at_home = F.col("shard") == F.col("home")
    first = at_home if home_first else ~at_home
    whole = dict(ballots.dtypes)["votes"] in ("bigint", "int", "smallint", "tinyint")
    stay = F.coalesce(F.sum(F.when(at_home, F.col("votes"))), F.lit(0)).alias("stay")
    if tie == "hash" or not whole:
        order = F.xxhash64("node", "shard") if tie == "hash" else -F.col("shard")
        top = F.max(F.struct("votes", first.cast("int").alias("first"), order.alias("order"), "shard")).alias("top")
        best = both.groupBy("node", "home").agg(top, stay)
        return best.select("node", F.col("home").alias("i"), F.col("top.shard").alias("j"), (F.col("top.votes") - F.col("stay")).alias("gain"), "stay")
    packed = F.col("votes") * (2 * _SHARDS) + first.cast("long") * _SHARDS + (F.lit(_SHARDS - 1) - F.col("shard"))
    best = both.groupBy("node", "home").agg(F.max(packed).alias("top"), stay)
    j = (F.lit(_SHARDS - 1) - F.pmod("top", F.lit(_SHARDS))).cast("int")
    return best.select("node", F.col("home").alias("i"), j.alias("j"), (F.floor(F.col("top") / (2 * _SHARDS)) - F.col("stay")).cast("long").alias("gain"), "stay")


def wanting(min_gain: int):
    """Whether a row of `preferences` is a wish."""
    return (F.col("i") != F.col("j")) & (F.col("gain") >= min_gain)


def wishes(ballots: DataFrame, shard_map: DataFrame, min_gain: int = 1, tie: str = "stay") -> DataFrame:
    """(node, i, j, gain) of the nodes that gain min_gain or more elsewhere; ties go to the home shard unless tie is "go" or min_gain is 0."""
    return preferences(ballots, shard_map, tie != "go" and min_gain > 0, tie).where(wanting(min_gain)).select("node", "i", "j", "gain")


def pluralities(ballots: DataFrame, shard_map: DataFrame) -> DataFrame:
    """(node, shard): where each node with neighbours would go; ties stay, then go to the smallest."""
    moved = wishes(ballots, shard_map, min_gain=1)
    return shard_map.join(moved.select("node", "j"), "node", "left").select("node", F.coalesce("j", "shard").alias("shard"))

"""Ballots (node, shard, votes): how many neighbours of a node live in a shard.

The pass over all edges.  Both forms count with a partial aggregate before the exchange, so
what is shuffled is at most one row for each node, shard and map task.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def tally(sym: DataFrame, shard_map: DataFrame, weight_col: str | None = None) -> DataFrame:
    """From symmetric edges (src, dst): each edge fetches the shard of its far end."""
    far = shard_map.select(F.col("node").alias("dst"), "shard")
    votes = F.sum(weight_col) if weight_col else F.count(F.lit(1))
    return sym.join(far, "dst").groupBy(F.col("src").alias("node"), "shard").agg(votes.alias("votes"))


def tally_push(adj: DataFrame, shard_map: DataFrame) -> DataFrame:
    """From adjacency chunks: each node's shard is joined once a chunk and sent along the list."""
    sent = adj.join(shard_map, "node").select("shard", F.explode("nbrs").alias("to"))
    return sent.groupBy(F.col("to").alias("node"), "shard").agg(F.count(F.lit(1)).alias("votes"))


def apply_delta(state: DataFrame, moves: DataFrame, adj: DataFrame) -> DataFrame:
    """Ballots after moves (node, i, j), from those before: only neighbours of movers change."""
    told = adj.join(moves.select("node", "i", "j"), "node").select(F.explode("nbrs").alias("to"), "i", "j")
    change = told.select("to", F.explode(F.array(F.struct(F.col("i").alias("shard"), F.lit(-1).cast("long").alias("votes")), F.struct(F.col("j").alias("shard"), F.lit(1).cast("long").alias("votes")))).alias("c"))
    rows = state.select("node", "shard", "votes").union(change.select("to", "c.shard", "c.votes"))
    return rows.groupBy("node", "shard").agg(F.sum("votes").alias("votes")).where("votes <> 0")

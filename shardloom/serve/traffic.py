"""Bytes between machines, memory on machines."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

ID_BYTES = 8
HEADER = 16


def node_pull(sym: DataFrame, degrees: DataFrame, shard_map: DataFrame, header: int = HEADER, id_bytes: int = ID_BYTES) -> DataFrame:
    """(node, home, machine, bytes): what one query of a node pulls from each other machine; made once for a map."""
    size = degrees.select(F.col("node").alias("dst"), (F.lit(header) + F.lit(id_bytes) * F.col("degree")).alias("b"))
    far = shard_map.select(F.col("node").alias("dst"), F.col("shard").alias("machine"))
    home = shard_map.select(F.col("node").alias("src"), F.col("shard").alias("home"))
    # the lists' sizes and places are joined in one go, and summed before the home is known
    per = sym.join(size.join(far, "dst"), "dst").groupBy("src", "machine").agg(F.sum("b").alias("bytes"))
    return per.join(home, "src").where("machine <> home").select(F.col("src").alias("node"), "home", "machine", "bytes")


def traffic(queries: DataFrame, pull: DataFrame, bucket: str = "1 day") -> DataFrame:
    """(bucket, machine, bytes): each remote list is charged to both of its ends."""
    asked = queries.groupBy("node", F.window("ts", bucket)["start"].alias("bucket")).agg(F.count(F.lit(1)).alias("n"))
    sent = asked.join(pull, "node").select("bucket", (F.col("n") * F.col("bytes")).alias("b"), F.explode(F.array("home", "machine")).alias("machine"))
    return sent.groupBy("bucket", "machine").agg(F.sum("b").alias("bytes"))


def series(per_bucket: DataFrame, machines: int) -> DataFrame:
    """(bucket, mean_machine, max_machine): bytes of the mean and the busiest machine over time."""
    return per_bucket.groupBy("bucket").agg((F.sum("bytes") / F.lit(machines)).alias("mean_machine"), F.max("bytes").alias("max_machine"))


def summary(per_bucket: DataFrame, machines: int, trim: float = 0.0) -> DataFrame:
    """Mean and largest machine, averaged over buckets; `trim` leaves out that share of the busiest and idlest buckets."""
    per = series(per_bucket, machines)
    if trim:
        ends = per.agg(F.expr(f"percentile(mean_machine, {trim})").alias("a"), F.expr(f"percentile(mean_machine, {1 - trim})").alias("b"))
        per = per.crossJoin(ends).where(F.col("mean_machine").between(F.col("a"), F.col("b")))
    return per.agg(F.count(F.lit(1)).alias("buckets"), F.avg("mean_machine").alias("mean_machine"), F.avg("max_machine").alias("max_machine"))


def report(per_bucket: DataFrame, rack_of: DataFrame) -> DataFrame:
    """Bytes by rack and machine with subtotals and the grand total (rollup)."""
    met = per_bucket.join(F.broadcast(rack_of.select(F.col("shard").alias("machine"), "rack")), "machine")
    return met.rollup("rack", "machine").agg(F.sum("bytes").alias("bytes"), F.grouping_id().alias("level"))


def memory(shard_map: DataFrame, degrees: DataFrame, n_nodes: int, node_bytes: int = 24, list_bytes: int = 16, map_bytes: int = 12, mapped: bool = True, spares: int = 0) -> DataFrame:
    """(shard, bytes): mirrored node data, own lists, and the mirrored shard map unless the id tells the shard."""
    fixed = n_nodes * (node_bytes + (map_bytes if mapped else 0))
    own = shard_map.join(degrees, "node", "left").groupBy("shard").agg(F.sum(F.lit(list_bytes) + F.lit(ID_BYTES) * F.coalesce("degree", F.lit(0))).alias("lists"))
    return own.select("shard", "lists", (F.lit(fixed) + F.col("lists")).alias("bytes"), F.lit(spares).alias("spares"))

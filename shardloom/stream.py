"""Structured Streaming forms of the serving measures.  Each takes a streaming DataFrame and gives one."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout


def fanout(queries: DataFrame, node_fanout: DataFrame, window: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Queries and machines touched per tumbling window; queries (ts, node), joined to the static per-node fan-out."""
    met = queries.withWatermark("ts", late).join(node_fanout.select("node", "machines", "nonlocal"), "node")
    per = met.groupBy(F.window("ts", window)).agg(F.count(F.lit(1)).alias("queries"), F.sum("machines").alias("machines"), F.sum("nonlocal").alias("nonlocal"))
    return per.select(F.col("window.start").alias("start"), "queries", "machines", "nonlocal")


def traffic(queries: DataFrame, node_bytes: DataFrame, window: str = "2 hours", slide: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Bytes pulled per sliding window; node_bytes (node, bytes) is static."""
    met = queries.withWatermark("ts", late).join(node_bytes, "node")
    return met.groupBy(F.window("ts", window, slide)).agg(F.count(F.lit(1)).alias("queries"), F.sum("bytes").alias("bytes")).select(F.col("window.start").alias("start"), "queries", "bytes")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    """Visits of each node: (node, start, finish, n)."""
    per = events.withWatermark("ts", late).groupBy("node", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return per.select("node", F.col("w.start").alias("start"), F.col("w.end").alias("finish"), "n")


def dedup(events: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each event_id once, if repeats arrive within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def regenerate(events: DataFrame, ttl_seconds: int, late: str = "10 minutes") -> DataFrame:
    """(node, ts): when a node's suggestions have to be made anew, as none were made in the last ttl_seconds.

    The state of a node is the time of its last regeneration; it ends with its time to live.
    """

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        last = state.get[0] if state.exists else None
        made = []
        for ts in sorted(t for pdf in batches for t in pdf["ts"]):
            at = int(ts.timestamp() * 1_000_000)
            if last is None or at - last >= ttl_seconds * 1_000_000:
                last = at
                made.append(ts)
        state.update((last,))
        state.setTimeoutTimestamp(max(last // 1000 + ttl_seconds * 1000, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame({"node": [key[0]] * len(made), "ts": made})

    return events.select("node", "ts").withWatermark("ts", late).groupBy("node").applyInPandasWithState(step, "node long, ts timestamp", "last long", "append", GroupStateTimeout.EventTimeTimeout)


def match(queries: DataFrame, replies: DataFrame, within: str = "10 seconds", late: str = "1 minute") -> DataFrame:
    """Queries with the replies that came within a time: (query_id, ts, reply_ts, ms)."""
    q = queries.select("query_id", "ts").withWatermark("ts", late)
    r = replies.select(F.col("query_id").alias("_q"), F.col("ts").alias("reply_ts")).withWatermark("reply_ts", late)
    on = (F.col("query_id") == F.col("_q")) & (F.col("reply_ts") >= F.col("ts")) & (F.col("reply_ts") <= F.col("ts") + F.expr(f"INTERVAL {within}"))
    return q.join(r, on).select("query_id", "ts", "reply_ts", ((F.unix_micros("reply_ts") - F.unix_micros("ts")) / 1000).alias("ms"))


def ballots(edge_stream: DataFrame, shard_map: DataFrame) -> DataFrame:
    """Votes added by arriving edges, in update mode: (node, shard, votes); a sink merges them into stored ballots."""
    ways = F.array(F.struct(F.col("src").alias("node"), F.col("dst").alias("far")), F.struct(F.col("dst").alias("node"), F.col("src").alias("far")))
    sym = edge_stream.select(F.explode(ways).alias("e")).select("e.node", "e.far")
    far = shard_map.select(F.col("node").alias("far"), "shard")
    return sym.join(far, "far").groupBy("node", "shard").agg(F.count(F.lit(1)).alias("votes"))


def merge_ballots(path: str):
    """A foreachBatch sink for `ballots`: totals of a batch replace stored ones; each batch is a new version, so a retry changes nothing."""

    def merge(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        rows = batch.select("node", "shard", "votes")
        if batch_id > 0:
            old = spark.read.schema("node long, shard int, votes long").parquet(f"{path}/version={batch_id - 1}")
            rows = rows.union(old.join(rows, ["node", "shard"], "left_anti"))
        rows.write.mode("overwrite").parquet(f"{path}/version={batch_id}")

    return merge


def audit(path: str):
    """A foreachBatch sink that keeps every row, with its batch, so late rows that windows drop can be counted."""

    def keep(batch: DataFrame, batch_id: int) -> None:
        batch.withColumn("batch", F.lit(batch_id)).write.mode("append").parquet(path)

    return keep


def dropped_late(query) -> int:
    """Rows that the watermark dropped so far."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])

"""Size bounds of shards, (shard, lo, hi).  Integer arithmetic only."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

Bounds = list[tuple[int, int, int]]


def symmetric(n_nodes: int, n_shards: int) -> Bounds:
    return [(s, n_nodes // n_shards, -(-n_nodes // n_shards)) for s in range(n_shards)]


def _around(size_times: int, permille: int, by: int) -> tuple[int, int]:
    return (1000 - permille) * size_times // by, -(-(1000 + permille) * size_times // by)


def lenient(n_nodes: int, n_shards: int, permille: int = 50) -> Bounds:
    lo, hi = _around(n_nodes, permille, 1000 * n_shards)
    return [(s, lo, hi) for s in range(n_shards)]


def explicit(df: DataFrame, n_nodes: int) -> Bounds:
    """Bounds from rows (shard, lo, hi), with the check that they can be met."""
    rows = sorted((r["shard"], r["lo"], r["hi"]) for r in df.select("shard", "lo", "hi").collect())
    if len({s for s, _, _ in rows}) < len(rows) or any(not 0 <= lo <= hi for _, lo, hi in rows):
        raise ValueError("each shard needs one row with 0 <= lo <= hi")
    if not sum(lo for _, lo, _ in rows) <= n_nodes <= sum(hi for _, _, hi in rows):
        raise ValueError("no sharding of this many nodes fits the bounds")
    return rows


def inherited(shard_map: DataFrame, permille: int = 50, n_shards: int | None = None) -> Bounds:
    """Bounds around the sizes of a shard map."""
    size = {r["shard"]: r["count"] for r in shard_map.groupBy("shard").count().collect()}
    shards = range(n_shards) if n_shards else sorted(size)
    return [(s, *_around(size.get(s, 0), permille, 1000)) for s in shards]


def frame(spark: SparkSession, bounds: Bounds) -> DataFrame:
    return spark.createDataFrame(bounds, "shard int, lo long, hi long").select(F.col("shard"), "lo", "hi")

"""Storing a graph by its shards, and keeping versions of maps."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .graph.model import with_shards
from .io import sinks


def write_sharded(edges: DataFrame, shard_map: DataFrame, path: str) -> None:
    """Two levels: local edges partitioned by shard, and cut edges partitioned by the shard of src.

    Later jobs over one shard read one partition, and local edges need no exchange between shards.
    """
    both = with_shards(edges, shard_map)
    local = both.where("si = sj").select("src", "dst", F.col("si").alias("shard"))
    cut = both.where("si <> sj").select("src", "dst", F.col("sj").alias("far"), F.col("si").alias("shard"))
    local.repartition("shard", "src").sortWithinPartitions("shard", "src").write.mode("overwrite").partitionBy("shard").parquet(f"{path}/local")
    cut.repartition("shard", "src").sortWithinPartitions("shard", "src").write.mode("overwrite").partitionBy("shard").parquet(f"{path}/cut")


def read_shard(spark: SparkSession, path: str, shard: int, part: str = "local") -> DataFrame:
    """Edges of one shard; the filter prunes partitions."""
    return spark.read.parquet(f"{path}/{part}").where(F.col("shard") == shard)


def per_shard(local: DataFrame, work, schema: str) -> DataFrame:
    """work(pandas edges) -> pandas rows, for each shard's local edges; a shard must fit in a task."""
    return local.groupBy("shard").applyInPandas(work, schema)


def diff(old: DataFrame, new: DataFrame) -> DataFrame:
    """(node, before, after, change): moved, arrived or left; a null-safe full join."""
    a, b = old.select("node", F.col("shard").alias("before")), new.select("node", F.col("shard").alias("after"))
    change = F.when(F.col("before").isNull(), "arrived").when(F.col("after").isNull(), "left").otherwise("moved")
    return a.join(b, "node", "full").where(~F.col("before").eqNullSafe(F.col("after"))).withColumn("change", change)


def rollback(spark: SparkSession, path: str, to_round: int, as_round: int) -> DataFrame:
    """An earlier version of a map, committed again as a newer one."""
    return sinks.commit_map(sinks.load_map(spark, path, to_round), path, as_round)


def versions(spark: SparkSession, path: str) -> DataFrame:
    """All versions of a map (node, shard, round)."""
    return spark.read.option("basePath", path).parquet(path)

"""Writing shard maps, adjacency, streams and exports."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

STATE = {
    "spark.sql.streaming.stateStore.providerClass": "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider",
    "spark.sql.streaming.stateStore.rocksdb.trackTotalNumberOfRows": "false",
    "spark.sql.streaming.stateStore.rocksdb.changelogCheckpointing.enabled": "true",
    "spark.sql.streaming.join.stateFormatVersion": "3",
}


def commit_map(shard_map: DataFrame, path: str, round_no: int) -> DataFrame:
    """Version round_no of a shard map, read back."""
    where = f"{path}/round={round_no}"
    shard_map.select("node", "shard").write.mode("overwrite").parquet(where)
    return shard_map.sparkSession.read.schema("node long, shard int").parquet(where)


def load_map(spark: SparkSession, path: str, round_no: int) -> DataFrame:
    return spark.read.schema("node long, shard int").parquet(f"{path}/round={round_no}")


def save_adjacency(adj: DataFrame, name: str, buckets: int) -> None:
    """A table bucketed by node: joins on node with a map bucketed alike need no exchange."""
    adj.write.mode("overwrite").bucketBy(buckets, "node").sortBy("node").saveAsTable(name)


def save_map(shard_map: DataFrame, name: str, buckets: int) -> None:
    shard_map.write.mode("overwrite").bucketBy(buckets, "node").sortBy("node").saveAsTable(name)


def start(df: DataFrame, kind: str, checkpoint: str, name: str | None = None, path: str | None = None, mode: str = "append", batch=None, clear: bool = True):
    """Starts a stream that ends when its input is used up: parquet, memory, console or foreachBatch.

    State is held by RocksDB, off the heap, so it may outgrow an executor's memory.  Without `clear` no batch
    follows the last rows; it would only drop state, unless windows are still to be appended.
    """
    conf = df.sparkSession.conf
    wanted = STATE | ({} if clear else {"spark.sql.streaming.noDataMicroBatches.enabled": "false"})
    before = {k: conf.get(k, None) for k in wanted}
    for k, v in wanted.items():
        conf.set(k, v)
    try:  # a stream keeps the settings that it was started with
        return _start(df, kind, checkpoint, name, path, mode, batch)
    finally:
        for k, v in before.items():
            conf.unset(k) if v is None else conf.set(k, v)


def _start(df: DataFrame, kind: str, checkpoint: str, name: str | None, path: str | None, mode: str, batch):
    writer = df.writeStream.outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    if kind == "foreachBatch":
        return writer.foreachBatch(batch).start()
    if kind == "memory":
        return writer.format("memory").queryName(name).start()
    if kind == "parquet":
        return writer.format("parquet").option("path", path).start()
    return writer.format(kind).start()


def export(df: DataFrame, path: str, fmt: str = "csv") -> None:
    writer = df.write.mode("overwrite")
    writer.option("header", True).csv(path) if fmt == "csv" else writer.json(path)


def report(shard_matrix: DataFrame) -> DataFrame:
    """A matrix ready for export, with a logarithm for plots."""
    return shard_matrix.withColumn("log10_edges", F.log10("edges"))

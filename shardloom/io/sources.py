"""Reading tables, edge lists, query logs and their streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EVENT_SCHEMA = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def edge_list(spark: SparkSession, path: str, sep: str = "\t", directed: bool = True) -> DataFrame:
    """A text file of two ids a line, with # comments; malformed lines fail."""
    arcs = spark.read.csv(path, schema="src long, dst long", sep=sep, comment="#", mode="FAILFAST")
    if directed:
        return arcs
    from ..graph import model

    return model.undirect(arcs)


def read_events(spark: SparkSession, sf_dir: str, parse_props: bool = False) -> DataFrame:
    """The query log with ts as a timestamp in UTC; its JSON column as a map on request."""
    df = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return df.withColumn("props", F.from_json("props", "map<string,string>")) if parse_props else df


def stream_events(spark: SparkSession, path: str, max_files: int | None = 1) -> DataFrame:
    """A stream over a folder of event files; max_files for each batch, or all that are there."""
    reader = spark.readStream.schema(EVENT_SCHEMA)
    raw = (reader.option("maxFilesPerTrigger", max_files) if max_files else reader).parquet(path)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def stream_rate(spark: SparkSession, rows_per_second: int, n_nodes: int) -> DataFrame:
    """A synthetic stream of queries."""
    rate = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    return rate.select(F.col("value").alias("query_id"), F.col("timestamp").alias("ts"), F.pmod(F.col("value") * 2654435761, F.lit(n_nodes)).alias("node"))

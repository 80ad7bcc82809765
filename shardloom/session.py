"""Sessions: a local one for tests, and what a given one needs."""

from __future__ import annotations

import os
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

ROOT = str(Path(__file__).resolve().parent.parent)


def local(cores: int = 8, partitions: int = 8) -> SparkSession:
    conf = {
        "spark.sql.shuffle.partitions": str(partitions),
        "spark.ui.enabled": "false",
        "spark.sql.session.timeZone": "UTC",
        "spark.driver.memory": "8g",
        "spark.ui.showConsoleProgress": "false",
    }
    spark = ship(SparkSession.builder.master(f"local[{cores}]").config(map=conf).getOrCreate())
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def ship(spark: SparkSession) -> SparkSession:
    """Lets Python workers import this package where it lies on a path that they see; elsewhere use --py-files."""
    env = spark.sparkContext.environment
    if ROOT not in env.get("PYTHONPATH", os.environ.get("PYTHONPATH", "")).split(":"):
        env["PYTHONPATH"] = ":".join(x for x in (ROOT, env.get("PYTHONPATH", "")) if x)
    return spark


_RUN = uuid.uuid4().hex


def scratch(spark: SparkSession) -> str:
    """This run's folder in the one that driver and executors share.  A cluster must name that (spark.checkpoint.dir); one process may use a temporary one."""
    where = spark.conf.get("spark.checkpoint.dir", None)
    if not where:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        where = "/tmp/shardloom-checkpoints"
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(where)
    return f"{where.rstrip('/')}/shardloom-{_RUN}"


def sweep(spark: SparkSession) -> bool:
    """Deletes what this run has committed; nothing that was read from it can be computed afterwards."""
    path = spark._jvm.org.apache.hadoop.fs.Path(scratch(spark))
    return path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def commit(df: DataFrame, path: str | None = None, name: str = "rows") -> DataFrame:
    """df written as Parquet in the shared folder and read again: its lineage ends here."""
    spark = df.sparkSession
    path = path or f"{scratch(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path)

"""Ranks and quotas without one-task windows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

SPREAD = 64


def spread_of(df: DataFrame) -> int:
    """Stretches for a session: some for each of its shuffle partitions, so there are more of them where there is more data."""
    return max(SPREAD, 4 * int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def span_of(df: DataFrame, order: str) -> tuple[int, int]:
    ends = df.agg(F.min(order).alias("a"), F.max(order).alias("b")).first()
    return ends["a"] or 0, ends["b"] or 0


def ranked(df: DataFrame, keys: list[str], order: str, out: str = "rank", spread: int | None = None, span: tuple[int, int] | None = None) -> DataFrame:
    """Adds the place (from 1) of each row among those of its keys, by the number `order` (unique within the keys).

    The numbers' range (span, if it is known) is cut into equal stretches.  Rows are ranked inside their stretch, and
    the counts of the stretches before it are added, so a key with most rows is many tasks.
    """
    spread = spread or spread_of(df)
    low, high = span or span_of(df, order)
    width = max(1, -(-(high - low + 1) // spread))
    cut = df.withColumn("_stretch", F.floor((F.col(order) - low) / width).cast("int"))
    counts = cut.groupBy(*keys, "_stretch").count()
    before = Window.partitionBy(*keys).orderBy("_stretch").rowsBetween(Window.unboundedPreceding, -1)
    firsts = counts.select(*keys, "_stretch", F.coalesce(F.sum("count").over(before), F.lit(0)).alias("_before"))
    place = F.row_number().over(Window.partitionBy(*keys, "_stretch").orderBy(order))
    return cut.withColumn("_place", place).join(firsts, [*keys, "_stretch"]).withColumn(out, F.col("_before") + F.col("_place")).drop("_stretch", "_place", "_before")


def dealt(df: DataFrame, order: list, out: str = "rank") -> DataFrame:
    """Adds the place (from 1) of each row of df in any order of columns, however its values are spread.

    Rows are dealt to ranges and kept; the driver gets the count of each range.
    """
    from . import session

    held = session.commit(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), name="dealt")
    before, at = [], 0
    for r in held.groupBy("_part").count().orderBy("_part").collect():
        before.append((r["_part"], at))
        at += r["count"]
    firsts = df.sparkSession.createDataFrame(before, "_part int, _before long")
    place = F.row_number().over(Window.partitionBy("_part").orderBy(*order))
    return held.withColumn("_place", place).join(F.broadcast(firsts), "_part").withColumn(out, F.col("_before") + F.col("_place")).drop("_part", "_place", "_before")


def take_exact(df: DataFrame, keys: list[str], quota: str, order: str, span: tuple[int, int] | None = None) -> DataFrame:
    """The first `quota` (a column, one value for each key) rows of each key."""
    return ranked(df, keys, order, "_rank", span=span).where(F.col("_rank") <= F.col(quota)).drop("_rank")


def hashed(col: Column | str, seed: int = 0) -> Column:
    """A number below 2**32 from an id, by arithmetic that any SQL engine can repeat."""
    c = F.col(col) if isinstance(col, str) else col
    return F.pmod((c + seed) * 2654435761, F.lit(4294967296))


def uniform(col: Column | str, seed: int = 0) -> Column:
    return hashed(col, seed) / 4294967296.0


def interval_lookup(df: DataFrame, key: str, u: str, intervals: DataFrame) -> DataFrame:
    """Joins rows to the interval [cum_lo, cum_hi) of their key that holds u.  intervals are few rows for each key."""
    return df.join(F.broadcast(intervals), (df[key] == intervals[key]) & (df[u] >= intervals["cum_lo"]) & (df[u] < intervals["cum_hi"])).drop(intervals[key])

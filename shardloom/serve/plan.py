"""Where a query goes, and how many machines it touches."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def route(queries: DataFrame, shard_map: DataFrame) -> DataFrame:
    """Queries (query_id, ts, node) with their home machine."""
    return queries.join(shard_map.select("node", F.col("shard").alias("home")), "node")


def annotate(sym: DataFrame, shard_map: DataFrame) -> DataFrame:
    """(node, machine, n_lists): how many of a node's neighbours live on each machine; made once for a map."""
    far = shard_map.select(F.col("node").alias("dst"), F.col("shard").alias("machine"))
    return sym.join(far, "dst").groupBy(F.col("src").alias("node"), "machine").agg(F.count(F.lit(1)).alias("n_lists"))


def plan(queries: DataFrame, sym: DataFrame, shard_map: DataFrame) -> DataFrame:
    """(query_id, home, machine, n_lists): the machines that hold the neighbours' lists."""
    return route(queries, shard_map).select("query_id", "node", "home").join(annotate(sym, shard_map), "node").select("query_id", "home", "machine", "n_lists")


def node_fanout(sym: DataFrame, shard_map: DataFrame, exact: bool = True) -> DataFrame:
    """(node, machines, nonlocal) of a query for each node; nodes without neighbours touch none."""
    if not exact:
        far = shard_map.select(F.col("node").alias("dst"), F.col("shard").alias("machine"))
        rough = sym.join(far, "dst").groupBy(F.col("src").alias("node")).agg(F.approx_count_distinct("machine").alias("machines"))
        return shard_map.select("node").join(rough, "node", "left").select("node", F.coalesce("machines", F.lit(0)).alias("machines"))
    per = annotate(sym, shard_map).join(shard_map.select("node", F.col("shard").alias("home")), "node")
    n = per.groupBy("node").agg(F.count(F.lit(1)).alias("machines"), F.count_if(F.col("machine") != F.col("home")).alias("nonlocal"))
    return shard_map.select("node").join(n, "node", "left").na.fill(0, ["machines", "nonlocal"])


def fanout(queries: DataFrame, sym: DataFrame, shard_map: DataFrame) -> DataFrame:
    """(query_id, node, machines, nonlocal)"""
    return queries.select("query_id", "node").join(node_fanout(sym, shard_map), "node")


def histogram(fan: DataFrame, col: str = "nonlocal") -> DataFrame:
    return fan.groupBy(F.col(col).alias("machines")).agg(F.count(F.lit(1)).alias("queries"))


def summary(fan: DataFrame, col: str = "nonlocal") -> DataFrame:
    """(queries, mean, median, mode), from the histogram; the smaller value where two are as good."""
    h = histogram(fan, col)
    run = Window.orderBy("machines").rowsBetween(Window.unboundedPreceding, 0)  # one row for each count of machines
    c = h.withColumns({"upto": F.sum("queries").over(run), "total": F.sum("queries").over(Window.partitionBy())})
    return c.agg(
        F.max("total").alias("queries"), (F.sum(F.col("machines") * F.col("queries")) / F.max("total")).alias("mean"),
        F.min(F.when(F.col("upto") * 2 >= F.col("total"), F.col("machines"))).alias("median"),
        F.min(F.struct((-F.col("queries")).alias("q"), "machines"))["machines"].alias("mode"),
    )


def asof_map(queries: DataFrame, versions: DataFrame) -> DataFrame:
    """The shard of each query under the map version in force at its time; versions: (node, shard, valid_from)."""
    met = queries.join(versions, "node", "left").where(F.col("valid_from").isNull() | (F.col("valid_from") <= F.col("ts")))
    return met.groupBy("query_id", "node", "ts").agg(F.max(F.struct("valid_from", "shard")).alias("v")).select("query_id", "node", "ts", F.col("v.shard").alias("shard"))


def quantiles(fan: DataFrame, col: str = "nonlocal", points: tuple[float, ...] = (0.25, 0.5, 0.75, 0.95)) -> DataFrame:
    """Approximate quantiles in one pass, for logs whose histogram is wide."""
    return fan.agg(*[F.percentile_approx(col, p).alias(f"p{round(100 * p)}") for p in points])

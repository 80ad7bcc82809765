"""Measures of a sharding."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .graph import dense
from .graph.model import with_shards
from .sizing import Bounds, frame


def local_count(edges: DataFrame, shard_map: DataFrame) -> tuple[int, int]:
    """(edges inside a shard, edges)"""
    if dense.is_linked(edges):
        return dense.local_count(edges, shard_map)
    r = with_shards(edges, shard_map).agg(F.count_if(F.col("si") == F.col("sj")).alias("a"), F.count(F.lit(1)).alias("b")).first()
    return r["a"], r["b"]


def edge_count(edges: DataFrame, shard_map: DataFrame) -> int:
    return dense.local_count(edges, shard_map)[1] if dense.is_linked(edges) else edges.count()


def locality(edges: DataFrame, shard_map: DataFrame) -> DataFrame:
    return with_shards(edges, shard_map).agg(F.count(F.lit(1)).alias("edges"), F.count_if(F.col("si") == F.col("sj")).alias("local_edges"), F.avg((F.col("si") == F.col("sj")).cast("double")).alias("locality"))


def locality_by_shard(edges: DataFrame, shard_map: DataFrame) -> DataFrame:
    """The share of a shard's adjacency entries that stay inside it."""
    ends = with_shards(edges, shard_map).select(F.explode(F.array("si", "sj")).alias("shard"), (F.col("si") == F.col("sj")).alias("same"))
    return ends.groupBy("shard").agg(F.count(F.lit(1)).alias("entries"), F.count_if("same").alias("inside"), F.avg(F.col("same").cast("double")).alias("locality"))


def matrix(edges: DataFrame, shard_map: DataFrame, wide: list[int] | None = None) -> DataFrame:
    """Adjacency entries between each ordered pair of shards; with `wide` one column for each of these shards."""
    ways = F.array(F.struct(F.col("si").alias("a"), F.col("sj").alias("b")), F.struct(F.col("sj").alias("a"), F.col("si").alias("b")))
    long = with_shards(edges, shard_map).groupBy("si", "sj").agg(F.count(F.lit(1)).alias("n")).select(F.explode(ways).alias("w"), "n").groupBy(F.col("w.a").alias("si"), F.col("w.b").alias("sj")).agg(F.sum("n").alias("edges"))
    if wide is None:
        return long
    return long.groupBy("si").pivot("sj", wide).agg(F.sum("edges")).na.fill(0)


def hot_pairs(shard_matrix: DataFrame, k: int = 10) -> DataFrame:
    """The k pairs with most edges between them, against the mean of all pairs."""
    off = shard_matrix.where("si < sj")
    mean = off.agg(F.avg("edges").alias("mean"))
    return off.orderBy(F.desc("edges"), "si", "sj").limit(k).crossJoin(mean).withColumn("times_mean", F.col("edges") / F.col("mean"))


def moved(before: DataFrame, after: DataFrame) -> DataFrame:
    b = after.select("node", F.col("shard").alias("new"))
    return before.join(b, "node").agg(F.count(F.lit(1)).alias("nodes"), F.count_if(F.col("shard") != F.col("new")).alias("moved"), F.avg((F.col("shard") != F.col("new")).cast("double")).alias("share"))


def moved_sets(before: DataFrame, after: DataFrame) -> DataFrame:
    """Placements that are new: rows of `after` that `before` doesn't have."""
    return after.select("node", "shard").exceptAll(before.select("node", "shard"))


def acceptance(hist: DataFrame, flows: DataFrame) -> DataFrame:
    """Members that want to move and that did, for each queue."""
    want = hist.groupBy("i", "j").agg(F.sum("cnt").alias("wanting"))
    return want.join(flows, ["i", "j"], "left").select("i", "j", "wanting", F.coalesce("x", F.lit(0)).alias("moved")).withColumn("share", F.col("moved") / F.col("wanting"))


def violations(sizes: dict[int, int], bounds: Bounds) -> int:
    """How many shards break their bounds; shards without bounds count too."""
    known = {s for s, _, _ in bounds}
    return sum(not lo <= sizes.get(s, 0) <= hi for s, lo, hi in bounds) + sum(s not in known for s in sizes)


def balance(shard_map: DataFrame, bounds: Bounds) -> DataFrame:
    """(shard, size, lo, hi, fits), empty shards included."""
    size = shard_map.groupBy("shard").agg(F.count(F.lit(1)).alias("size"))
    both = frame(shard_map.sparkSession, bounds).join(size, "shard", "full").withColumn("size", F.coalesce("size", F.lit(0)))
    return both.select("shard", "size", "lo", "hi", F.coalesce(F.col("size").between(F.col("lo"), F.col("hi")), F.lit(False)).alias("fits"))


def cost_balance(city_map: DataFrame, cities: DataFrame) -> DataFrame:
    """Cost of each shard of a city map against the mean."""
    per = city_map.join(cities.select("city", "cost"), "city").groupBy("shard").agg(F.sum(F.col("frac") * F.col("cost")).alias("cost"))
    return per.crossJoin(per.agg(F.avg("cost").alias("mean"))).select("shard", "cost", (F.col("cost") / F.col("mean")).alias("times_mean"))


def realised_gain(edges: DataFrame, before: DataFrame, after: DataFrame) -> int:
    """Edges that became local; predictions take each move alone, so they differ."""
    return local_count(edges, after)[0] - local_count(edges, before)[0]


def rack_cut(shard_matrix: DataFrame, rack_of: DataFrame) -> DataFrame:
    """Adjacency entries between racks; rack_of has (shard, rack)."""
    a, b = rack_of.select(F.col("shard").alias("si"), F.col("rack").alias("ri")), rack_of.select(F.col("shard").alias("sj"), F.col("rack").alias("rj"))
    return shard_matrix.join(a, "si").join(b, "sj").groupBy("ri", "rj").agg(F.sum("edges").alias("edges"))


def rounds_to_converge(history: list[dict], least_growth: float) -> int:
    """The first round whose growth of locality is below least_growth."""
    for a, b in zip(history, history[1:]):
        if b["locality"] - a["locality"] < least_growth:
            return b["round"]
    return history[-1]["round"]


def job_cost(spark, work) -> dict:
    """Wall seconds of work(), and the stages that Spark's status tracker saw meanwhile."""
    import time

    tracker, group = spark.sparkContext.statusTracker(), f"cost-{time.time_ns()}"
    spark.sparkContext.setJobGroup(group, "measured")
    began = time.perf_counter()
    out = work()
    seconds = time.perf_counter() - began
    jobs = tracker.getJobIdsForGroup(group)
    stages = {s for j in jobs if (info := tracker.getJobInfo(j)) for s in info.stageIds}
    tasks = sum(i.numTasks for s in stages if (i := tracker.getStageInfo(s)))
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return {"result": out, "seconds": seconds, "jobs": len(jobs), "stages": len(stages), "tasks": tasks}

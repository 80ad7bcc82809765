"""Relational operators around the methods: join strategies, windows, sets, sketches, collections."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BROADCAST_ROWS = 1_000_000


def join(left: DataFrame, right: DataFrame, on, how: str = "inner", strategy: str = "auto") -> DataFrame:
    """merge, shuffle_hash, broadcast (only if right has at most BROADCAST_ROWS rows, else merge), or Spark's own choice."""
    if strategy == "broadcast":
        strategy = "broadcast" if right.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else "merge"
    return left.join(right if strategy == "auto" else right.hint(strategy), on, how)


def distance_matrix(cities: DataFrame, most: int = 3000) -> DataFrame:
    """(a, b, km) of all ordered pairs of at most `most` cities; both sides are tiny by that bound."""
    from .geo import haversine_km

    if cities.limit(most + 1).count() > most:
        raise ValueError(f"more than {most} cities")
    a, b = (cities.select(F.col("city").alias(x), F.col("lat").alias(f"{x}_lat"), F.col("lon").alias(f"{x}_lon")) for x in "ab")
    return a.crossJoin(F.broadcast(b)).select("a", "b", haversine_km(F.col("a_lat"), F.col("a_lon"), F.col("b_lat"), F.col("b_lon")).alias("km"))


def nearest(users: DataFrame, scored: DataFrame, k: int) -> DataFrame:
    """The k best rows of `scored` (u, w, score) for each user, as a lateral join."""
    best = scored.where(F.col("u") == F.col("node").outer()).orderBy(F.desc("score"), "w").limit(k).select("w", "score")
    return users.lateralJoin(best).select("node", "w", "score")


def traffic_cube(rows: DataFrame, dims: list[str], value: str) -> DataFrame:
    return rows.cube(*dims).agg(F.sum(value).alias(value), F.grouping_id().alias("level"))


def traffic_sets(rows: DataFrame, a: str, b: str, value: str) -> DataFrame:
    """Totals by a, by b, and over all: SQL grouping sets."""
    rows.createOrReplaceTempView("shardloom_rows")
    return rows.sparkSession.sql(f"SELECT {a}, {b}, sum({value}) AS {value} FROM shardloom_rows GROUP BY GROUPING SETS (({a}), ({b}), ())")


def long_matrix(wide: DataFrame) -> DataFrame:
    """(si, sj, edges) from a pivoted shard matrix."""
    cols = [c for c in wide.columns if c != "si"]
    return wide.unpivot(["si"], cols, "sj", "edges").select("si", F.col("sj").cast("int").alias("sj"), "edges").where("edges > 0")


def queue_ranks(wishes: DataFrame, tiles: int = 4) -> DataFrame:
    """Places of queue members under the usual ranking functions."""
    w = Window.partitionBy("i", "j").orderBy(F.desc("gain"))
    full = Window.partitionBy("i", "j").orderBy(F.desc("gain"), "node")
    return wishes.select("node", "i", "j", "gain", F.rank().over(w).alias("rank"), F.dense_rank().over(w).alias("dense_rank"), F.ntile(tiles).over(full).alias("tile"), F.percent_rank().over(w).alias("percent_rank"), F.cume_dist().over(w).alias("cume_dist"))


def growth(history: DataFrame) -> DataFrame:
    """Growth of locality between rounds, and the first and last value; a run has few rounds."""
    w = Window.orderBy("round")
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return history.select("round", "locality", (F.col("locality") - F.lag("locality").over(w)).alias("growth"), F.lead("locality").over(w).alias("next"), F.first("locality").over(whole).alias("first"), F.last("locality").over(whole).alias("last"), F.nth_value("locality", 2).over(whole).alias("second"))


def smoothed(per_bucket: DataFrame, k: int = 1, seconds: int = 7200) -> DataFrame:
    """Traffic of each machine averaged over k buckets on either side, and over the last `seconds`."""
    rows = Window.partitionBy("machine").orderBy("bucket").rowsBetween(-k, k)
    time = Window.partitionBy("machine").orderBy(F.col("bucket").cast("long")).rangeBetween(-seconds, 0)
    return per_bucket.withColumns({"around": F.avg("bytes").over(rows), "recent": F.avg("bytes").over(time)})


def page(df: DataFrame, order: list, size: int, number: int) -> DataFrame:
    return df.orderBy(*order).offset(size * number).limit(size)


def sketched_fanout(sym: DataFrame, shard_map: DataFrame) -> DataFrame:
    """(shard, neighbours): about how many different nodes the lists of a shard name, by mergeable sketches."""
    home = shard_map.select(F.col("node").alias("src"), "shard")
    return sym.join(home, "src").groupBy("shard").agg(F.hll_sketch_estimate(F.hll_sketch_agg("dst")).alias("neighbours"))


def common_neighbours(pairs: DataFrame, adj: DataFrame) -> DataFrame:
    """(u, w, common) by intersecting lists; adj has one chunk for each node."""
    a, b = adj.select(F.col("node").alias("u"), F.col("nbrs").alias("_a")), adj.select(F.col("node").alias("w"), F.col("nbrs").alias("_b"))
    return pairs.join(a, "u").join(b, "w").select("u", "w", F.size(F.array_intersect("_a", "_b")).cast("long").alias("common"))


def compact(ballots: DataFrame) -> DataFrame:
    """(node, votes): ballots as a map; a node has at most as many entries as there are shards."""
    return ballots.groupBy("node").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("shard", "votes")))).alias("votes"))


def spread(compacted: DataFrame) -> DataFrame:
    return compacted.select("node", F.explode("votes").alias("shard", "votes"))


def by_property(events: DataFrame, key: str) -> DataFrame:
    """Events by a property of their JSON column."""
    value = F.get_json_object("props", f"$.{key}").cast("long")
    return events.groupBy(value.alias("value")).agg(F.count(F.lit(1)).alias("n"), F.to_json(F.struct(F.min("event_id").alias("first"))).alias("sample"))


def statistics(fan: DataFrame, col: str = "nonlocal") -> DataFrame:
    """Built-in summaries of a fan-out: exact and approximate percentiles, mode, and a histogram of ten bins."""
    return fan.agg(F.percentile(col, F.lit(0.5)).alias("median"), F.percentile_approx(col, 0.9).alias("p90"), F.expr(f"mode({col}, true)").alias("mode"), F.size(F.histogram_numeric(F.col(col).cast("double"), F.lit(10))).alias("bins"))

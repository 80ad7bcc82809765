"""The experiments, on graphs made from the given tables.  Each returns a small DataFrame."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .. import analysis, geo, init, metrics, propagate, session, sizing, solve
from ..graph import derive, model
from ..io.sources import read_events, table
from ..serve import fof, latency, occupancy, plan, traffic

RACKS = {0: 0, 1: 0, 2: 1, 3: 1}
BALANCE_REGION = 4


def setup(spark: SparkSession, sf_dir: str, graph: str = "noisy_geo_social", make=derive.pairs) -> tuple[DataFrame, DataFrame]:
    """(edges, nodes), kept."""
    edges = session.commit(make(spark, sf_dir, graph), name=graph)
    nodes = derive.customers(spark, sf_dir) if graph.endswith("geo_social") else model.nodes_of(edges)
    return edges, session.commit(nodes, name="nodes")


def cities(spark: SparkSession, sf_dir: str, edges: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(located nodes, cities with cost)"""
    located = geo.locate(table(spark, sf_dir, "customer"))
    return located, session.commit(geo.cost(geo.city_stats(located, model.degrees(edges))), name="cities")


def geographic(spark: SparkSession, sf_dir: str, edges: DataFrame, machines: int = 8, factor: int = 3, racks: bool = False) -> DataFrame:
    """The shard map of virtual shards dealt to machines."""
    located, stats = cities(spark, sf_dir, edges)
    city_map, _ = geo.radial_fill(stats, machines * factor)
    mains = geo.main_cities(city_map, stats)
    if racks:
        half = machines // 2
        dealt = geo.deal_blocks(mains, {0: list(range(half)), 1: list(range(half, machines))}, RACKS, BALANCE_REGION)
    else:
        dealt = geo.deal_cyclic(mains, machines)
    return session.commit(geo.deal.to_machines(geo.place(located, city_map), dealt), name="geographic")


def wl_geo_run(spark: SparkSession, sf_dir: str, machines: int = 8, factor: int = 3, rounds: int = 4, permille: int = 50, head: int = 20) -> DataFrame:
    """W-A: from geography, bounds around its sizes."""
    edges, _ = setup(spark, sf_dir)
    start = geographic(spark, sf_dir, edges, machines, factor)
    run = propagate.run(edges, start, sizing.inherited(start, permille, machines), rounds, cfg=propagate.Config(head=head))
    return run.frame(spark)


def wl_random_run(spark: SparkSession, sf_dir: str, machines: int = 8, rounds: int = 8, restraint: tuple[int, ...] = (2, 2), permille: int = 50) -> DataFrame:
    """W-B: from a random start, the first rounds restrained."""
    edges, nodes = setup(spark, sf_dir)
    bounds = sizing.lenient(nodes.count(), machines, permille)
    return propagate.run(edges, init.random_proportional(nodes, bounds), bounds, rounds, restraint).frame(spark)


def wl_restraint(spark: SparkSession, sf_dir: str, machines: int = 8, graph: str = "noisy_geo_social") -> DataFrame:
    """W-C: movers of the first round with and without restraint."""
    edges, nodes = setup(spark, sf_dir, graph)
    n = nodes.count()
    bounds = sizing.lenient(n, machines)
    start = session.commit(init.random_proportional(nodes, bounds), name="start")
    sym = session.commit(model.symmetric(edges), name="symmetric")
    rows = []
    for name, least in (("plain", 1), ("restrained", 2)):
        r = propagate.round(sym, start, bounds, propagate.Config(min_gain=least))
        rows.append((name, r.wanting / n, r.moved / n))
    return spark.createDataFrame(rows, "variant string, wanting double, moved_fraction double")


def three_maps(spark: SparkSession, sf_dir: str, edges: DataFrame, nodes: DataFrame, machines: int = 8) -> dict[str, DataFrame]:
    """Modulus, geographic, and geographic with one round."""
    g = geographic(spark, sf_dir, edges, machines)
    bounds = sizing.inherited(g, 50, machines)
    return {"modulus": init.modulus(nodes, machines), "geographic": g, "propagated": propagate.run(edges, g, bounds, 1).shard_map}


def wl_matrices(spark: SparkSession, sf_dir: str, machines: int = 8) -> DataFrame:
    """W-D: shard matrices of a random start with propagation, geography, and geography with propagation."""
    edges, nodes = setup(spark, sf_dir)
    bounds = sizing.lenient(nodes.count(), machines)
    maps = {"random+propagation": propagate.run(edges, init.random_proportional(nodes, bounds), bounds, 4, (2, 2)).shard_map}
    g = geographic(spark, sf_dir, edges, machines, racks=True)
    maps |= {"geographic": g, "geographic+propagation": propagate.run(edges, g, sizing.inherited(g, 50, machines), 2).shard_map}
    out = None
    for name, m in maps.items():
        part = metrics.matrix(edges, m).select(F.lit(name).alias("scheme"), "si", "sj", "edges", F.log10("edges").alias("log10_edges"))
        out = part if out is None else out.union(part)
    return out


def wl_shard_sweep(spark: SparkSession, sf_dir: str, graph: str = "arcs", ns: tuple[int, ...] = (4, 8, 12, 16, 20), rounds: int = 8, permille: int = 50, head: int = 0) -> DataFrame:
    """W-E and W-F: number of shards against locality, movers and time."""
    edges, nodes = setup(spark, sf_dir, graph)
    n_nodes = nodes.count()
    sym = session.commit(model.symmetric(edges), name="symmetric")
    rows = []
    for n in ns:
        bounds = sizing.lenient(n_nodes, n, permille)
        run = propagate.run(edges, init.random_proportional(nodes, bounds), bounds, rounds, cfg=propagate.Config(head=head), graph=sym)
        for h in run.history:
            rows.append((n, h["round"], h["locality"], h["moved"] / n_nodes, float(sum(h["seconds"].values())), float(h["seconds"].get("solve", 0.0))))
    return spark.createDataFrame(rows, "n int, round int, locality double, moved double, seconds double, solve_seconds double")


def wl_utility_curve(spark: SparkSession, sf_dir: str, machines: int = 4, head: int = 20, graph: str = "co_purchase", permille: int = 50) -> DataFrame:
    """W-G: the ladder of the longest queue, exact and averaged, with its cut."""
    edges, nodes = setup(spark, sf_dir, graph)
    start = session.commit(init.modulus(nodes, machines), name="start")
    r = propagate.round(model.symmetric(edges), start, sizing.lenient(nodes.count(), machines, permille))
    length: dict[tuple[int, int], int] = {}
    for i, j, _, count in r.hist:
        length[i, j] = length.get((i, j), 0) + count
    i, j = max(sorted(length), key=lambda p: length[p])
    rows = [(i, j, c["x"], c["exact"], c["smoothed"], c["cut"]) for c in analysis.utility_curve(r.hist, i, j, head, r.solution.flows.get((i, j), 0))]
    return spark.createDataFrame(rows, "i int, j int, x long, exact double, smoothed double, cut boolean")


def wl_program_size(spark: SparkSession, pairs: tuple[tuple[int, int], ...] = ((78, 100), (4, 10), (8, 7))) -> DataFrame:
    """W-H: variables and constraints for n shards with K gains each."""
    return spark.createDataFrame([(n, k, *solve.program.predict(n, k)) for n, k in pairs], "n int, gains int, variables long, constraints long")


def wl_city_shards(spark: SparkSession, sf_dir: str, n: int = 24) -> DataFrame:
    """W-I: shards of equal cost from cities, and how many cities are cut."""
    edges, _ = setup(spark, sf_dir, "geo_social")
    _, stats = cities(spark, sf_dir, edges)
    city_map, centres = geo.radial_fill(stats, n)
    split = city_map.groupBy("city").count().where("count > 1").count()
    order = spark.createDataFrame(list(enumerate(centres)), "shard int, centre int")
    return metrics.cost_balance(city_map, stats).join(order, "shard").withColumn("cities_split", F.lit(split))


def log_of(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The query log (query_id, ts, node)."""
    return read_events(spark, sf_dir).select(F.col("event_id").alias("query_id"), "ts", F.col("user_id").alias("node"))


def wl_volatility(spark: SparkSession, sf_dir: str, bucket: str = "1 day") -> DataFrame:
    """W-J: peak over mean for each country and for the whole."""
    c = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("node"), F.col("c_nationkey").cast("string").alias("country"))
    met = log_of(spark, sf_dir).join(c, "node")
    whole = analysis.volatility(met, None, bucket).select(F.lit("whole").alias("country"), "buckets", "peak", "peak_over_mean")
    return analysis.volatility(met, "country", bucket).union(whole)


def wl_three_systems(spark: SparkSession, sf_dir: str, machines: int = 8) -> DataFrame:
    """W-K and W-L: fan-out of one log under three maps, and the law for modulus beside it."""
    edges, nodes = setup(spark, sf_dir)
    sym = session.commit(model.symmetric(edges), name="symmetric")
    log = log_of(spark, sf_dir)
    out = None
    for name, m in three_maps(spark, sf_dir, edges, nodes, machines).items():
        h = plan.histogram(plan.fanout(log, sym, m)).select(F.lit(name).alias("system"), "machines", F.col("queries").cast("double").alias("queries"))
        out = h if out is None else out.union(h)
    deg = model.degrees(edges)
    weights = log.join(deg, "node").groupBy("degree").agg(F.count(F.lit(1)).alias("weight"))
    modelled = occupancy.modulus_fanout(weights, machines).crossJoin(weights.agg(F.sum("weight").alias("t")))
    return out.union(modelled.select(F.lit("modulus, modelled"), F.col("k"), F.col("p") * F.col("t")))


def wl_serving_cost(spark: SparkSession, sf_dir: str, machines: int = 8, bucket: str = "1 day", trim: float = 0.0) -> DataFrame:
    """W-M and W-N: modelled time and counted traffic under three maps."""
    edges, nodes = setup(spark, sf_dir)
    sym = session.commit(model.symmetric(edges), name="symmetric")
    deg, log, out = model.degrees(edges), log_of(spark, sf_dir), None
    for name, m in three_maps(spark, sf_dir, edges, nodes, machines).items():
        t = traffic.summary(traffic.traffic(log, traffic.node_pull(sym, deg, m), bucket), machines, trim)
        ms = latency.model(plan.fanout(log, sym, m), redirect=name != "modulus").agg(F.avg("ms").alias("ms"))
        part = t.crossJoin(ms).select(F.lit(name).alias("system"), "mean_machine", "max_machine", "ms")
        out = part if out is None else out.union(part)
    return out


def wl_suggestions(spark: SparkSession, sf_dir: str, k: int = 100) -> DataFrame:
    """W-O: the k best suggestions of each user of the log."""
    edges, nodes = setup(spark, sf_dir, "geo_social")
    sym = session.commit(model.symmetric(edges), name="symmetric")
    users = log_of(spark, sf_dir).select("node").distinct()
    deg = model.degrees(edges)
    return fof.top_k(fof.rank(fof.features(fof.fof(users, sym, deg), deg, init.modulus(nodes, 8))), k).select("u", "w", "common", "score", "place")


def wl_pass_ratio(spark: SparkSession, sf_dir: str, machines: int = 8) -> DataFrame:
    """W-P: time of one round against that of the shard matrix alone."""
    edges, nodes = setup(spark, sf_dir)
    sym = session.commit(model.symmetric(edges), name="symmetric")
    start = session.commit(init.modulus(nodes, machines), name="start")
    bounds = sizing.lenient(nodes.count(), machines)
    began = time.perf_counter()
    r = propagate.round(sym, start, bounds)
    middle = time.perf_counter()
    metrics.matrix(edges, start).collect()
    done = time.perf_counter()
    rows = [("round", middle - began), ("of it wishes", r.seconds["wishes"]), ("of it solver", r.seconds["solve"]), ("matrix", done - middle), ("round / matrix", (middle - began) / (done - middle))]
    return spark.createDataFrame(rows, "part string, seconds double")


def wl_stress(spark: SparkSession, sf_dir: str, graphs: tuple[str, ...] = ("buyer_seller", "co_purchase", "co_active", "turn_chain"), n: int = 4, rounds: int = 3) -> DataFrame:
    """W-Q: hubs, dense links, near-cliques and paths; bounds must hold everywhere."""
    out = None
    for graph in graphs:
        edges, nodes = setup(spark, sf_dir, graph, derive.for_runs)
        bounds = sizing.lenient(nodes.count(), n)
        part = propagate.run(edges, init.random_proportional(nodes, bounds), bounds, rounds, cfg=propagate.Config(send=True)).frame(spark).withColumn("graph", F.lit(graph))
        out = part if out is None else out.union(part)
    return out


def vector_dot(spark: SparkSession, sf_dir: str) -> DataFrame:
    """W-R: neighbouring rows of embeddings, compared by cosine: they have no neighbour structure to cut."""
    e = table(spark, sf_dir, "embeddings")
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: (p * q).cast("double")), F.lit(0.0), lambda a, v: a + v)
    b = e.select((F.col("vec_id") - 1).alias("vec_id"), F.col("embedding").alias("other"), F.col("label").alias("other_label"))
    met = e.join(b, "vec_id").withColumn("cosine", dot("embedding", "other") / F.sqrt(dot("embedding", "embedding") * dot("other", "other")))
    return met.groupBy((F.col("label") == F.col("other_label")).alias("same_label")).agg(F.count(F.lit(1)).alias("pairs"), F.avg("cosine").alias("mean_cosine"))


WORKLOADS = {
    "wl_geo_run": wl_geo_run, "wl_random_run": wl_random_run, "wl_restraint": wl_restraint, "wl_matrices": wl_matrices, "wl_shard_sweep": wl_shard_sweep,
    "wl_utility_curve": wl_utility_curve, "wl_city_shards": wl_city_shards, "wl_volatility": wl_volatility, "wl_three_systems": wl_three_systems,
    "wl_serving_cost": wl_serving_cost, "wl_suggestions": wl_suggestions, "wl_pass_ratio": wl_pass_ratio, "wl_stress": wl_stress, "vector_dot": vector_dot,
}

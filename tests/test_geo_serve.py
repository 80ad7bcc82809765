import math

import numpy as np
import pandas as pd
import pytest

from shardloom import layout, sqlapi
from shardloom.bench import workloads as W
from shardloom.geo import City, fill
from shardloom.graph import model
from shardloom.io import sinks, sources
from shardloom.serve import occupancy, plan


def _shares(portions, shard):
    return {p.city: round(p.frac, 6) for p in portions if p.shard == shard}


FOUR = [City(0, 0, 6, 0, 0, 6), City(1, 0, 3, 0, 1, 3), City(2, 1, 5, 0, 0.5, 5), City(3, 1, 2, 0, 10, 2)]


def test_fill_country_first():
    portions, centres = fill(FOUR, 2)
    assert centres == [0, 2]
    assert _shares(portions, 0) == {0: 1, 1: round(2 / 3, 6)}
    assert _shares(portions, 1) == {2: 1, 3: 1, 1: round(1 / 3, 6)}


def test_fill_without_borders():
    portions, centres = fill(FOUR, 2, border_bonus_km=0)
    assert centres == [0, 1]  # b and c have 3 left each; the smaller id is the centre
    assert _shares(portions, 0) == {0: 1, 2: 0.4}
    assert _shares(portions, 1) == {1: 1, 2: 0.6, 3: 1}


@pytest.mark.parametrize("bonus", [0.0, 500.0, math.inf])
def test_fill_is_even(bonus):
    rng = np.random.default_rng(5)
    cities = [City(k, int(rng.integers(6)), float(rng.integers(1, 50)), float(rng.uniform(-60, 60)), float(rng.uniform(-180, 180)), 1) for k in range(200)]
    portions, _ = fill(cities, 16, bonus)
    cost = {c.city: c.cost for c in cities}
    load = np.zeros(16)
    for p in portions:
        load[p.shard] += p.frac * cost[p.city]
    assert np.allclose(load, load.mean()) and len(portions) - 200 <= 15
    for c in cities:
        own = sorted((p.cum_lo, p.cum_hi) for p in portions if p.city == c.city)
        assert own[0][0] == 0 and own[-1][1] == 1 and all(a[1] == b[0] for a, b in zip(own, own[1:]))


@pytest.mark.parametrize("m, d, expected", [(3, 2, {1: 1 / 3, 2: 2 / 3}), (4, 3, {1: 1 / 16, 2: 9 / 16, 3: 3 / 8}), (2, 5, {1: 1 / 16, 2: 15 / 16})])
def test_occupancy(m, d, expected):
    p = occupancy.law(m, d)[d]
    assert {k: pytest.approx(v) for k, v in expected.items()} == {k: v for k, v in enumerate(p.tolist()) if v > 0}


def test_occupancy_mean():
    p = occupancy.law(8, 12)[12]
    assert (p * np.arange(9)).sum() == pytest.approx(6.388662, abs=1e-6)
    assert p[6:9].round(6).tolist() == [0.388315, 0.368114, 0.093306]


def test_three_systems_order(spark):
    """Fan-out and traffic fall from modulus over geography to one round of propagation."""
    rows = {r["system"]: r for r in W.wl_serving_cost(spark, "/root/testdata/sf0.01").collect()}
    for c in ("mean_machine", "ms"):
        assert rows["propagated"][c] < rows["geographic"][c] < rows["modulus"][c]


def test_geography_beats_random(spark):
    sf = "/root/testdata/sf0.01"
    g = [r["locality"] for r in W.wl_geo_run(spark, sf, rounds=2).orderBy("round").collect()]
    r = [x["locality"] for x in W.wl_random_run(spark, sf, rounds=2).orderBy("round").collect()]
    assert g[0] > r[0] and g[1] - g[0] > 5 * (g[2] - g[1]) and g[2] > r[2]


def test_restraint_moves_fewer(spark, sf):
    rows = {r["variant"]: r["moved_fraction"] for r in W.wl_restraint(spark, sf).collect()}
    assert rows["restrained"] < rows["plain"]


def test_layout(spark, tmp_path):
    e = spark.createDataFrame([(1, 2), (2, 3), (3, 4)], "src long, dst long")
    m = spark.createDataFrame([(1, 0), (2, 0), (3, 1), (4, 1)], "node long, shard int")
    layout.write_sharded(e, m, str(tmp_path / "g"))
    assert layout.read_shard(spark, str(tmp_path / "g"), 0).count() == 1
    assert layout.read_shard(spark, str(tmp_path / "g"), 0, "cut").count() == 1
    n = layout.per_shard(spark.read.parquet(str(tmp_path / "g/local")), lambda pdf: pd.DataFrame({"shard": [pdf["shard"].iloc[0]], "n": [len(pdf)]}), "shard int, n long")
    assert sorted(map(tuple, n.collect())) == [(0, 1), (1, 1)]
    maps = str(tmp_path / "maps")
    sinks.commit_map(m, maps, 1)
    m2 = spark.createDataFrame([(1, 1), (2, 0), (5, 1)], "node long, shard int")
    sinks.commit_map(m2, maps, 2)
    assert {r["node"]: r["change"] for r in layout.diff(m, m2).collect()} == {1: "moved", 3: "left", 4: "left", 5: "arrived"}
    assert layout.rollback(spark, maps, 1, 3).exceptAll(m).count() == 0
    assert layout.versions(spark, maps).groupBy("round").count().count() == 3


def test_edge_list(spark, tmp_path):
    (tmp_path / "e.txt").write_text("# arcs\n1\t2\n2\t1\n3\t3\n2\t3\n")
    e = sources.edge_list(spark, str(tmp_path / "e.txt"), directed=False)
    assert sorted(map(tuple, e.collect())) == [(1, 2), (2, 3)]
    assert model.validate(sources.edge_list(spark, str(tmp_path / "e.txt"))).first().asDict() == {"nulls": 0, "loops": 1, "repeats": 1}


def test_bucketed_join_needs_no_exchange(spark, sf):
    from shardloom import queries

    adj = model.adjacency(queries.sym9(spark, sf))
    spark.sql("DROP TABLE IF EXISTS t_adj")
    spark.sql("DROP TABLE IF EXISTS t_map")
    sinks.save_adjacency(adj, "t_adj", 4)
    sinks.save_map(queries.mod(spark, sf), "t_map", 4)
    joined = spark.table("t_adj").hint("merge").join(spark.table("t_map"), "node")
    assert "Exchange" not in joined._jdf.queryExecution().executedPlan().toString().split("Initial Plan")[0]
    spark.sql("DROP TABLE t_adj")
    spark.sql("DROP TABLE t_map")


def test_approximate_fanout(spark, sf):
    from shardloom import queries

    a = {r["node"]: r["machines"] for r in plan.node_fanout(queries.sym9(spark, sf), queries.mod(spark, sf)).collect()}
    b = {r["node"]: r["machines"] for r in plan.node_fanout(queries.sym9(spark, sf), queries.mod(spark, sf), exact=False).collect()}
    assert np.mean([abs(a[k] - b[k]) for k in a]) < 0.2


def test_sql_functions(spark):
    sqlapi.register(spark)
    spark.createDataFrame([(c.city, c.country, float(c.cost), float(c.lat), float(c.lon), c.pop) for c in FOUR], "city int, country int, cost double, lat double, lon double, pop long").createOrReplaceTempView("t_cities")
    rows = spark.sql("SELECT * FROM radial_fill_rows(TABLE(t_cities) WITH SINGLE PARTITION, 2)").collect()
    assert len(rows) == 5
    assert spark.sql("SELECT occupancy_mean(8L, 12L)").first()[0] == pytest.approx(6.388662, abs=1e-6)
    assert {r["k"]: round(r["p"], 4) for r in spark.sql("SELECT * FROM occupancy_law(3, 2)").collect()} == {1: 0.3333, 2: 0.6667}


@pytest.mark.parametrize("name", ["hit_probability", "occupancy_exact", "occupancy_recursive", "occupancy_simulated", "program_counts"])
def test_laws_follow_the_tables(spark, sf, tmp_path, name):
    """With fewer customers, orders and lines the results are others, so the tables are read."""
    from shardloom import queries

    for table, few in (("customer", "c_custkey < 12"), ("orders", "o_custkey < 12"), ("lineitem", "l_orderkey < 12 AND l_linenumber < 3")):
        spark.read.parquet(f"{sf}/{table}.parquet").where(few).write.parquet(f"{tmp_path}/{table}.parquet")
    whole, part = (sorted(map(tuple, queries.QUERIES[name](spark, d).collect())) for d in (sf, str(tmp_path)))
    assert whole and part and whole != part

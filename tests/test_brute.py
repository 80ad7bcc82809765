"""Methods that SQL can't follow, against independent brute force on small inputs."""

import math
import random
from collections import Counter, defaultdict
from itertools import combinations

import pytest

from shardloom import baselines, preference, propagate, queries, queues, relocate, sizing, solve, utility
from shardloom.bench import workloads as W
from shardloom.geo import City, fill
from shardloom.geo.cost import haversine_km
from shardloom.graph import model


@pytest.fixture(scope="module")
def candidates(spark, sf):
    """Every user's neighbours of neighbours."""
    near = defaultdict(set)
    for r in queries.e9(spark, sf).collect():
        near[r["src"]].add(r["dst"])
        near[r["dst"]].add(r["src"])
    return {(u, w): n for u in near for w, n in Counter(w for v in near[u] for w in near[v]).items() if w != u and w not in near[u]}


@pytest.mark.parametrize("name", ["fof_candidates", "fof_features", "rel_common_by_lists"])
def test_candidates_of_all_users(spark, sf, candidates, name):
    assert {(r["u"], r["w"]): r["common"] for r in queries.QUERIES[name](spark, sf).collect()} == candidates


def test_groups_of_any_size_are_held(spark):
    groups = {"small": [3, 1, 2], "large": range(2, 40), "pair": [50, 51], "lone": [60], "other": range(30, 70)}
    rows = spark.createDataFrame([(i, g) for g, items in groups.items() for i in items] * 2 + [(None, "pair"), (7, None)], "item long, grp string")
    whole = model.project_groups(rows, "item", "grp", 5)
    assert whole.count() == 3 + 1 + 37 + 39
    expected = sorted({p for items in groups.values() for p in combinations(sorted(items), 2)})
    assert sorted((r["src"], r["dst"]) for r in model.spread_groups(whole).collect()) == expected
    assert sorted(map(tuple, model.project(rows.dropna(), "item", "grp").collect())) == expected
    with pytest.raises(Exception, match="more than 10 items"):
        model.project(rows.dropna(), "item", "grp", 10).collect()


def test_pairs_of_groups_beyond_any_cap(spark):
    from shardloom.graph import dense

    groups = {"all": range(5003), "few": [3, 4, 9000], "far": [-40000, 70000, 5], "lone": [8]}
    rows = spark.createDataFrame([(i, g) for g, items in groups.items() for i in items] + [(None, "all"), (7, None), (1, "all")], "item long, grp string")
    whole = model.project(rows, "item", "grp")
    assert whole.count() == 5003 * 5002 // 2 + 2 + 3
    assert whole.where("src = 3 AND dst = 4 OR src < 0 OR dst > 8999").count() == 6
    small = rows.where("item < 90 OR item > 5003").select(rows["item"].alias("_i"), rows["grp"].alias("_g")).distinct()
    expected = sorted({p for items in groups.values() for p in combinations(sorted(i for i in items if i < 90 or i > 5003), 2)})
    for width in (7, 64, 1 << 15):
        assert sorted(map(tuple, dense.project(small, width).collect())) == expected


@pytest.mark.parametrize("width", [64, 1 << 13])
def test_kept_bits_are_the_graph_of_pairs(spark, monkeypatch, width):
    from shardloom import ballots, metrics
    from shardloom.graph import dense

    groups = {"all": range(40), "few": [3, 4, 9000], "far": [-40000, 70000, 5], "lone": [8]}
    rows = spark.createDataFrame([(i, g) for g, items in groups.items() for i in items] + [(None, "all"), (7, None), (1, "all")], "item long, grp string")
    pairs = model.project(rows, "item", "grp").localCheckpoint()
    monkeypatch.setattr(model, "DENSE", 10)
    monkeypatch.setattr(dense, "KEPT", width)
    monkeypatch.setattr(dense, "_NODES", 3)
    bits = model.project(rows, "item", "grp", keep_bits=True).localCheckpoint()
    assert dense.is_linked(bits) and {r["kind"] for r in bits.selectExpr("bits IS NULL AS kind").collect()} == ({True, False} if width == 64 else {True})
    assert sorted(model.nodes_of(bits).collect()) == sorted(model.nodes_of(pairs).collect())
    shards = model.nodes_of(pairs).where("node <> 7").selectExpr("node", "CAST(pmod(node, 3) AS int) AS shard")  # a node without a shard gives no vote
    for sent in (0, 1 << 22):
        monkeypatch.setattr(dense, "_SENT", sent)
        got, expected = (sorted(map(tuple, t.select("node", "shard", "votes").collect())) for t in (dense.tally(bits, shards), ballots.tally(model.symmetric(pairs), shards)))
        assert got == expected
    whole = model.nodes_of(pairs).selectExpr("node", "CAST(pmod(node, 3) AS int) AS shard")
    assert metrics.local_count(bits, whole) == metrics.local_count(pairs, whole) and metrics.edge_count(bits, whole) == pairs.count()


def test_runs_on_large_groups_make_no_pair(spark, sf, monkeypatch):
    """A graph of thousands of millions of links was once a table of pairs, in both directions."""
    from shardloom.graph import dense
    from tests import oracle

    stress = lambda: sorted((r["round"], r["wanting"], r["moved"], r["realised"], r["locality"], r["violations"]) for r in W.wl_stress(spark, sf, ("co_active",)).collect())
    by_pairs = stress()
    monkeypatch.setattr(model, "DENSE", 1)
    monkeypatch.setattr(dense, "project", lambda *a: pytest.fail("pairs"))
    assert stress() == by_pairs
    oracle.same(spark, oracle.connect(sf), sf, queries.QUERIES["wl_stress_co_active"], queries.SQL["wl_stress_co_active"])


def test_sent_maps_change_no_round(spark, sf):
    edges, nodes = queries.e9(spark, sf).localCheckpoint(), queries.nodes9(spark, sf)
    bounds = sizing.lenient(nodes.count(), 4)
    whole = lambda r: ([{k: h[k] for k in h if k != "seconds"} for h in r.history], sorted(map(tuple, r.shard_map.collect())))
    plain, sent = (whole(propagate.run(edges, queries.mod(spark, sf), bounds, 2, cfg=propagate.Config(send=s))) for s in (False, True))
    assert plain == sent


def test_shards_beyond_two_thousand_and_fractional_votes(spark):
    m = spark.createDataFrame([(1, 0), (2, 5000)], "node long, shard int")
    many = spark.createDataFrame([(1, 3000, 4), (1, 0, 1), (2, 70000, 9)], "node long, shard int, votes long")
    for tie in ("stay", "hash"):
        assert sorted(map(tuple, preference.wishes(many, m, 1, tie).collect())) == [(1, 0, 3000, 3), (2, 5000, 70000, 9)]
    some = spark.createDataFrame([(1, 7, 0.7), (1, 0, 0.3), (2, 3, 0.25), (2, 2, 0.25)], "node long, shard int, votes double")
    assert sorted((*r[:3], round(r[3], 9)) for r in preference.wishes(some, m, 0).collect()) == [(1, 0, 7, 0.4), (2, 5000, 2, 0.25)]


def test_too_many_steps_are_refused(spark, sf):
    m, sym = queries.mod(spark, sf), queries.sym9(spark, sf)
    bounds = sizing.lenient(150, 4)
    with pytest.raises(propagate.TooManySteps):
        propagate.round(sym, m, bounds, propagate.Config(steps_limit=5))
    with pytest.raises(propagate.TooManySteps):
        propagate.round(sym, m, bounds, propagate.Config(steps_limit=5, head=2))
    assert propagate.round(sym, m, bounds, propagate.Config(steps_limit=12, head=1000)).steps == 12


@pytest.mark.parametrize("head", [1, 3, 10, 1000])
def test_averaging_in_spark_is_that_on_the_driver(spark, sf, head):
    hist = queues.histogram(queries.wishes4(spark, sf))
    steps = [(r["i"], r["j"], r["gain"], r["cnt"]) for r in hist.collect()]
    order = lambda rows: sorted((i, j, round(g, 9), c) for i, j, g, c in rows)
    assert order(map(tuple, queues.smoothed(hist, head).collect())) == order(utility.smooth_head(steps, head))
    found = solve.relocate(utility.smooth_head(steps, head), {s: 37 for s in range(4)}, [(s, 30, 45) for s in range(4)])
    assert relocate.cuts(found.flows, hist) == relocate.thresholds(found.flows, steps)
    assert queues.value(hist, found.flows) == utility.value(steps, found.flows)


def test_large_relocation_is_solved_and_proved():
    """78 shards and 100 gains: the published size."""
    rng = random.Random(2)
    steps = [(i, j, g, rng.randint(1, 9)) for i in range(78) for j in range(78) if i != j for g in rng.sample(range(1, 101), 20 + i % 60)]
    sizes = dict.fromkeys(range(78), 40_000)
    bounds = [(s, 39_500, 40_500) for s in range(78)]
    found = solve.relocate(steps, sizes, bounds)
    assert solve.dual.certificate(found.flows, steps, sizes, bounds, found.prices) == (0, 0)
    assert len(relocate.thresholds(found.flows, steps)) == len(found.flows)


def _histories(edges, start, bounds, rounds, restraint):
    """Rounds by plain loops: votes, wishes, the exact solver's flows, and prefixes by gain and id."""
    near = defaultdict(list)
    for a, b in edges:
        near[a].append(b)
        near[b].append(a)
    now, out = dict(start), []
    local = lambda m: sum(m[a] == m[b] for a, b in edges)
    for k in range(rounds):
        least = restraint[k] if k < len(restraint) else 1
        queue = defaultdict(list)
        for v in near:
            votes = Counter(now[u] for u in near[v])
            home = votes.get(now[v], 0)
            j = min(votes, key=lambda s: (-votes[s], s != now[v], s))
            if j != now[v] and votes[j] - home >= least:
                queue[now[v], j].append((-(votes[j] - home), v))
        steps = [(*p, -g, c) for p, q in queue.items() for g, c in Counter(g for g, _ in q).items()]
        found = solve.relocate(steps, Counter(now.values()), bounds)
        new = dict(now)
        for (i, j), x in found.flows.items():
            for _, v in sorted(queue[i, j])[:x]:
                new[v] = j
        out.append((sum(map(len, queue.values())), sum(found.flows.values()), local(new) - local(now), round(local(new) / len(edges), 9)))
        now = new
    return out, now


@pytest.mark.parametrize("graph, n", [("noisy_geo_social", 3), ("geo_social", 4), ("buyer_seller", 4), ("turn_chain", 3)])
def test_histories(spark, sf, graph, n):
    edges, nodes = W.setup(spark, sf, graph)
    size = nodes.count()
    bounds = sizing.lenient(size, n)
    start = queries.init.random_proportional(nodes, bounds)
    run = propagate.run(edges, start, bounds, 4, (2,), least_moved=-1.0)
    rows, last = _histories([tuple(r) for r in edges.collect()], {r["node"]: r["shard"] for r in start.collect()}, bounds, 4, (2,))
    # another optimum may be chosen if the rows come in another order, so the first round must agree and all must be sound
    assert [(h["wanting"], h["moved"], h["realised"], round(h["locality"], 9)) for h in run.history[1:2]] == rows[:1]
    assert all(h["violations"] == 0 for h in run.history) and {r["node"] for r in run.shard_map.collect()} == set(last)
    assert sum(h["realised"] for h in run.history) == round((run.history[-1]["locality"] - run.history[0]["locality"]) * edges.count())


def test_stream_greedy(spark, sf):
    e = [tuple(r) for r in queries.e9(spark, sf).collect()]
    near = defaultdict(list)
    for a, b in e:
        near[a].append(b)
        near[b].append(a)
    cap, load, where = -(-len(near) // 8), [0] * 8, {}
    for v in sorted(near):
        score = lambda s: (sum(where.get(u) == s for u in near[v]) * (1 - load[s] / cap), -load[s], -s)  # noqa: E731, B023
        where[v] = max((s for s in range(8) if load[s] < cap), key=score)
        load[where[v]] += 1
    got = baselines.stream_greedy(model.adjacency(model.symmetric(queries.e9(spark, sf))), 8, cap)
    assert {r["node"]: r["shard"] for r in got.collect()} == where


@pytest.mark.parametrize("bonus", [250.0, 1500.0])
def test_finite_bonus(bonus):
    """The fill takes, one after another, the nearest city with the bonus of the current country."""
    rng = random.Random(7)
    cities = [City(k, rng.randrange(5), rng.randint(1, 30), rng.uniform(-60, 60), rng.uniform(-180, 180), 1) for k in range(60)]
    left, quota, expected = {c.city: float(c.cost) for c in cities}, sum(c.cost for c in cities) / 6, []
    for shard in range(6):
        rest = [c for c in cities if left[c.city] > 1e-9]
        centre = min(rest, key=lambda c: (-left[c.city], c.city))
        km = {c.city: float(haversine_km(centre.lat, centre.lon, c.lat, c.lon)) for c in rest}
        room, now = quota if shard < 5 else math.inf, centre.country
        while rest and room > 1e-9:
            c = min(rest, key=lambda x: (km[x.city] - bonus * (x.country == now), x.city))
            rest.remove(c)
            now, amount = c.country, min(left[c.city], room)
            left[c.city] -= amount
            room -= amount
            expected.append((c.city, shard, round(amount / c.cost, 6)))
    assert [(p.city, p.shard, round(p.frac, 6)) for p in fill(cities, 6, bonus)[0]] == expected


def test_one_exchange_of_edges(spark, sf):
    """From tables bucketed by node, the edges aren't dealt again: only counted ballots are."""
    from shardloom.io import sinks

    spark.sql("DROP TABLE IF EXISTS t_adj2")
    spark.sql("DROP TABLE IF EXISTS t_map2")
    sinks.save_adjacency(model.adjacency(queries.sym9(spark, sf)), "t_adj2", 4)
    sinks.save_map(queries.mod(spark, sf), "t_map2", 4)
    plan = queries.ballots.tally_push(spark.table("t_adj2").hint("merge"), spark.table("t_map2"))._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1 and plan.index("HashAggregate") < plan.index("Exchange") < plan.index("Generate")
    spark.sql("DROP TABLE t_adj2")
    spark.sql("DROP TABLE t_map2")

import itertools
import random

import pytest

from shardloom import analysis, ballots, init, metrics, preference, propagate, queues, relocate, sizing, solve, utility
from shardloom.graph import model
from shardloom.solve import dual, flow, program

PAIRS = [(1, 2), (1, 5), (1, 6), (1, 7), (2, 3), (3, 4), (3, 5), (2, 5), (4, 5), (6, 7), (3, 6), (7, 8), (1, 8), (2, 8), (4, 8), (2, 4)]
QUEUES = [(0, 1, 3, 1), (1, 0, 4, 1), (1, 0, 2, 1), (1, 0, 1, 1)]


@pytest.fixture(scope="module")
def eight(spark):
    edges = spark.createDataFrame(PAIRS, "src long, dst long")
    start = spark.createDataFrame([(v, int(v > 4)) for v in range(1, 9)], "node long, shard int")
    return edges, start


@pytest.mark.parametrize("lo, hi, gain, moved", [(4, 4, 7, {1, 5}), (3, 5, 9, {1, 5, 8}), (2, 6, 10, {1, 5, 6, 8})])
def test_worked_round(eight, lo, hi, gain, moved):
    edges, start = eight
    r = propagate.round(model.symmetric(edges), start, [(0, lo, hi), (1, lo, hi)])
    assert r.predicted == gain
    before = {x["node"]: x["shard"] for x in start.collect()}
    assert {x["node"] for x in r.shard_map.collect() if before[x["node"]] != x["shard"]} == moved
    if (lo, hi) == (4, 4):
        assert metrics.realised_gain(edges, start, r.shard_map) == 5  # neighbours that swap are counted twice


def test_bounds_hold_net_inflow():
    sizes = {0: 4, 1: 4}
    assert solve.relocate(QUEUES, sizes, [(0, 2, 4), (1, 4, 6)]).flows == {(0, 1): 1, (1, 0): 1}
    other = solve.relocate(QUEUES, sizes, [(0, 4, 5), (1, 3, 4)])
    assert (other.flows, other.utility) == ({(0, 1): 1, (1, 0): 2}, 9)


def test_prices():
    found = solve.relocate(QUEUES, {0: 4, 1: 4}, [(0, 4, 4), (1, 4, 4)])
    assert 2 <= found.prices[0] - found.prices[1] <= 4
    assert dual.certificate(found.flows, QUEUES, {0: 4, 1: 4}, [(0, 4, 4), (1, 4, 4)], found.prices) == (0, 0)


def test_program_size():
    assert program.predict(78, 100) == (12012, 612768)
    steps = [(0, 1, 3, 1), (0, 1, 2, 1), (0, 1, 1, 1), (1, 0, 2, 1), (1, 0, 1, 1)]
    assert program.build(steps, {0: 5, 1: 5}, [(0, 5, 5), (1, 5, 5)]).counts() == (4, 13)


def test_smoothing():
    queue = [(0, 1, 9, 1), (0, 1, 7, 2), (0, 1, 4, 1), (0, 1, 2, 2), (0, 1, 1, 1)]
    assert utility.smooth_head(queue, 3) == [(0, 1, 23 / 3, 3), (0, 1, 4, 1), (0, 1, 2, 2), (0, 1, 1, 1)]
    assert utility.smooth_head(queue, 2) == [(0, 1, 8, 2), (0, 1, 7, 1), (0, 1, 4, 1), (0, 1, 2, 2), (0, 1, 1, 1)]
    assert utility.smooth_head(queue, 100) == [(0, 1, 32 / 7, 7)]


def _random_problem(rng, n):
    sizes = {s: rng.randint(2, 5) for s in range(n)}
    steps = []
    for i, j in itertools.permutations(range(n), 2):
        gains = sorted(rng.sample(range(1, 7), rng.randint(0, 2)))
        steps += [(i, j, g, rng.randint(1, 2)) for g in gains]
    total = sum(sizes.values())
    leeway = rng.randint(0, 2)
    # sizes are inside their bounds, so standing still is allowed
    bounds = [(s, max(0, sizes[s] - rng.randint(0, leeway)), sizes[s] + rng.randint(0, leeway)) for s in range(n)]
    assert sum(b[1] for b in bounds) <= total <= sum(b[2] for b in bounds)
    return steps, sizes, bounds


@pytest.mark.parametrize("seed", range(40))
def test_flow_is_best(seed):
    rng = random.Random(seed)
    n = rng.choice([2, 3])
    steps, sizes, bounds = _random_problem(rng, n)
    pairs = sorted({s[:2] for s in steps})
    cap = {p: sum(s[3] for s in steps if s[:2] == p) for p in pairs}
    best = 0
    for xs in itertools.product(*[range(cap[p] + 1) for p in pairs]):
        flows = dict(zip(pairs, xs))
        ends = {s: sizes[s] + sum(x for (i, j), x in flows.items() if j == s) - sum(x for (i, j), x in flows.items() if i == s) for s in sizes}
        if all(lo <= ends[s] <= hi for s, lo, hi in bounds):
            best = max(best, utility.value(steps, flows))
    found = solve.relocate(steps, sizes, bounds)
    gap, bad = dual.certificate(found.flows, steps, sizes, bounds, found.prices)
    assert found.utility == best and bad <= 0 and abs(gap) < 1e-9
    assert abs(program.solve(steps, sizes, bounds).utility - best) < 1e-6
    assert dual.least_bound(steps, sizes, bounds) == best


def test_infeasible_and_repair(spark, eight):
    edges, _ = eight
    with pytest.raises(flow.Infeasible):
        solve.relocate([], {0: 8, 1: 0}, [(0, 4, 4), (1, 4, 4)])
    start = spark.createDataFrame([(v, 0) for v in range(1, 9)], "node long, shard int")
    r = propagate.round(model.symmetric(edges), start, [(0, 4, 4), (1, 4, 4)], propagate.Config(repair=True))
    assert propagate.sizes_of(r.shard_map) == {0: 4, 1: 4}


def test_one_label_is_a_fixed_point(spark, eight):
    edges, _ = eight
    start = spark.createDataFrame([(v, 0) for v in range(1, 9)], "node long, shard int")
    assert preference.wishes(ballots.tally(model.symmetric(edges), start), start).count() == 0
    run = propagate.run(edges, start, [(0, 8, 8)], 2)
    assert run.history[-1]["moved"] == 0 and run.history[-1]["violations"] == 0


def test_more_shards_than_nodes(spark, eight):
    edges, start = eight
    bounds = sizing.symmetric(8, 12)
    run = propagate.run(edges, init.random_proportional(start.select("node"), bounds), bounds, 2)
    assert [h["violations"] for h in run.history] == [0] * len(run.history)


def test_rows_in_any_order_give_the_same_map(spark, sf):
    from shardloom import queries

    m, e = queries.mod(spark, sf, 4), queries.sym9(spark, sf)
    bounds = sizing.lenient(150, 4)
    a = propagate.round(e, m, bounds).shard_map
    b = propagate.round(e.repartition(7), m.repartition(3, "shard"), bounds).shard_map
    assert a.exceptAll(b).count() == 0


def test_explicit_bounds(spark):
    good = spark.createDataFrame([(0, 1, 3), (1, 2, 9)], "shard int, lo long, hi long")
    assert sizing.explicit(good, 8) == [(0, 1, 3), (1, 2, 9)]
    with pytest.raises(ValueError):
        sizing.explicit(good, 13)


def test_slack_nodes_help():
    # without the gain-1 member nobody can swap with the gain-5 member
    steps = [(0, 1, 5, 1), (1, 0, 1, 1)]
    rows = {r["wishes"]: r["utility"] for r in analysis.slack(steps, {0: 2, 1: 2}, [(0, 2, 2), (1, 2, 2)])}
    assert rows == {"all": 6, "gain_2_or_more": 0}


def test_plans(spark, sf):
    """Wishes stay in hash aggregates; thresholds are broadcast; no product on the large side."""
    from shardloom import queries

    w = queries.wishes4(spark, sf)
    plan = w._jdf.queryExecution().executedPlan().toString()
    assert "SortAggregate" not in plan and "CartesianProduct" not in plan and "ObjectHashAggregate" not in plan
    moved = relocate.movers(w, [(0, 1, 2.0, 1)])
    assert "BroadcastHashJoin" in moved._jdf.queryExecution().executedPlan().toString()
    assert queues.histogram(w).columns == ["i", "j", "gain", "cnt"]

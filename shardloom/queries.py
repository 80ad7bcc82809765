"""Named queries over the given tables, and their SQL for an independent engine.

Shard maps of the queries are arithmetic (id modulo n, nation modulo n), so that both sides can
make them.  Where SQL can't follow a method (exact solutions of larger problems, histories of
runs), the query returns counts of broken invariants, and the SQL says zero.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import analysis, ballots, baselines, geo, init, layout, metrics, operators, preference, propagate, queues, rank, relocate, session, sizing, solve, sqlapi, stream, utility
from .bench import workloads as W
from .graph import derive, model
from .io import sinks, sources
from .io.sources import read_events, stream_events, table
from .serve import fof, latency, occupancy, plan, traffic

QUERIES: dict = {}
SQL: dict[str, str] = {}


def query(sql: str | None = None):
    """Registers a function under its name."""

    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def r6(c: Column | str) -> Column:
    return F.round(F.col(c) if isinstance(c, str) else c, 6)


# ---------------------------------------------------------------- shared parts, in both languages


def e9(spark, d):
    return derive.noisy_geo_social(spark, d)


def sym9(spark, d):
    return model.symmetric(e9(spark, d))


def nodes9(spark, d):
    return derive.customers(spark, d)


def mod(spark, d, n=4):
    return init.modulus(nodes9(spark, d), n)


def nation(spark, d, n=8):
    return table(spark, d, "customer").select(F.col("c_custkey").alias("node"), F.pmod("c_nationkey", F.lit(n)).cast("int").alias("shard"))


def _ring(home: str) -> str:
    return f"""ring AS (SELECT node, home, row_number() OVER (PARTITION BY home ORDER BY node) AS p FROM (SELECT c_custkey AS node, {home} AS home FROM customer)),
links AS (SELECT a.o_custkey AS x, b.o_custkey AS y FROM orders a JOIN orders b ON b.o_orderkey = a.o_orderkey + 1 AND b.o_orderpriority = a.o_orderpriority),
edges AS (SELECT DISTINCT least(x, y) AS src, greatest(x, y) AS dst FROM (SELECT a.node AS x, b.node AS y FROM ring a JOIN ring b ON a.home = b.home AND b.p - a.p BETWEEN 1 AND 4 UNION ALL SELECT x, y FROM links) WHERE x <> y)"""


G1 = _ring("c_nationkey")
G9 = _ring("CASE WHEN c_custkey % 10 < 7 THEN c_nationkey ELSE (7 * c_custkey) % 25 END")
SYM = "sym AS (SELECT src, dst FROM edges UNION ALL SELECT dst, src FROM edges)"
DEG = "deg AS (SELECT src AS node, count(*)::BIGINT AS degree FROM sym GROUP BY 1)"


def MOD(n: int, name: str = "m") -> str:
    return f"{name} AS (SELECT c_custkey AS node, (c_custkey % {n})::INT AS shard FROM customer)"


def NATION(n: int = 8, name: str = "m") -> str:
    return f"{name} AS (SELECT c_custkey AS node, (c_nationkey % {n})::INT AS shard FROM customer)"


def VOTES(m: str = "m", out: str = "b") -> str:
    return f"{out} AS (SELECT s.src AS node, {m}.shard, count(*)::BIGINT AS votes FROM sym s JOIN {m} ON s.dst = {m}.node GROUP BY 1, 2)"


def WISH(m: str = "m", b: str = "b", out: str = "w", least: int = 1, home_first: str = "DESC") -> str:
    return f"""{out} AS (SELECT node, i, j, (votes - stay)::BIGINT AS gain FROM (
  SELECT {b}.node, {m}.shard AS i, {b}.shard AS j, {b}.votes, coalesce(h.votes, 0) AS stay, row_number() OVER (PARTITION BY {b}.node ORDER BY {b}.votes DESC, ({b}.shard = {m}.shard) {home_first}, {b}.shard) AS rk
  FROM {b} JOIN {m} ON {b}.node = {m}.node LEFT JOIN {b} h ON h.node = {b}.node AND h.shard = {m}.shard)
  WHERE rk = 1 AND i <> j AND votes - stay >= {least})"""


HIST = "hist AS (SELECT i, j, gain, count(*)::BIGINT AS cnt FROM w GROUP BY ALL)"
Q4 = f"WITH {G9}, {SYM}, {MOD(4)}, {VOTES()}, {WISH()}, {HIST} "


# ---------------------------------------------------------------- graphs


def _pairs(rows: str) -> str:
    return f"WITH p AS (SELECT DISTINCT item, grp FROM ({rows})) SELECT DISTINCT a.item::BIGINT AS src, b.item::BIGINT AS dst FROM p a JOIN p b ON a.grp = b.grp AND a.item < b.item"


def _groups(rows: str, pairs_up_to: int) -> str:
    return f"WITH p AS (SELECT DISTINCT item::BIGINT AS item, grp FROM ({rows})), k AS (SELECT grp, count(*) AS n, min(item) AS head FROM p GROUP BY 1), q AS (SELECT p.*, n, head FROM p JOIN k ON p.grp = k.grp) SELECT DISTINCT a.item AS src, b.item AS dst, NULL::VARCHAR AS grp FROM q a JOIN q b ON a.grp = b.grp AND a.n <= {pairs_up_to} AND a.item < b.item UNION ALL SELECT head, item, grp FROM q WHERE n > {pairs_up_to} AND item > head"


@query(f"WITH {G1} SELECT src, dst FROM edges")
def graph_geo_social(spark, d):
    return derive.geo_social(spark, d)


@query(f"WITH {G9} SELECT src, dst FROM edges")
def graph_noisy_geo_social(spark, d):
    return e9(spark, d)


@query(_pairs("SELECT l_partkey AS item, l_orderkey AS grp FROM lineitem"))
def graph_co_purchase(spark, d):
    return derive.co_purchase(spark, d)


@query("SELECT DISTINCT least(x, y) AS src, greatest(x, y) AS dst FROM (SELECT 2 * o_custkey AS x, 2 * l_suppkey + 1 AS y FROM orders JOIN lineitem ON o_orderkey = l_orderkey)")
def graph_buyer_seller(spark, d):
    return derive.buyer_seller(spark, d)


@query("SELECT DISTINCT least(x, y) AS src, greatest(x, y) AS dst FROM (SELECT 2 * o_custkey AS x, 2 * l_partkey + 1 AS y FROM orders JOIN lineitem ON o_orderkey = l_orderkey)")
def graph_buyer_part(spark, d):
    return derive.buyer_part(spark, d)


@query(_groups("SELECT doc_id AS item, md5(unnest(string_split(text, chr(10)))) AS grp FROM documents WHERE text IS NOT NULL", 20))
def graph_shared_line(spark, d):
    return derive.shared_line(spark, d)


@query(_groups("SELECT page_id AS item, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS grp FROM pages", 30))
def graph_shared_link(spark, d):
    return derive.shared_link(spark, d)


ACTIVE = "SELECT user_id AS item, strftime(date_trunc('hour', ts), '%Y-%m-%d %H:%M:%S') AS grp FROM events"


@query(_pairs(ACTIVE))
def graph_co_active(spark, d):
    return derive.co_active(spark, d)


@query(_groups(ACTIVE, 8))
def graph_co_active_groups(spark, d):
    return derive.co_active_groups(spark, d)


@query("SELECT src, dst FROM (SELECT lag(1000 * conv_id + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS src, 1000 * conv_id + turn AS dst FROM conversations) WHERE src IS NOT NULL")
def graph_turn_chain(spark, d):
    return derive.turn_chain(spark, d)


ARCS = "arcs AS (SELECT a.o_custkey AS src, b.o_custkey AS dst FROM orders a JOIN orders b ON b.o_orderkey = a.o_orderkey + 1)"


@query(f"WITH {ARCS} SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM arcs WHERE src <> dst")
def undirect_arcs(spark, d):
    return model.undirect(derive.order_arcs(spark, d))


@query(f"WITH {ARCS}, u AS (SELECT least(src, dst) AS a, greatest(src, dst) AS b, count(*) AS n FROM arcs GROUP BY 1, 2) SELECT (SELECT count(*) FROM arcs WHERE src IS NULL OR dst IS NULL)::BIGINT AS nulls, (SELECT count(*) FROM arcs WHERE src = dst)::BIGINT AS loops, (SELECT sum(n - 1) FROM u)::BIGINT AS repeats, 0::BIGINT AS dangling")
def validate_arcs(spark, d):
    return model.validate(derive.order_arcs(spark, d), nodes9(spark, d))


@query(f"WITH {G9}, {SYM}, {DEG} SELECT degree, count(*)::BIGINT AS nodes FROM deg GROUP BY 1")
def degree_histogram(spark, d):
    return model.degree_histogram(e9(spark, d))


@query(f"WITH {G9}, {SYM} SELECT src AS node, count(*)::BIGINT AS neighbours, sum(dst)::BIGINT AS id_sum FROM sym GROUP BY 1")
def adjacency_sizes(spark, d):
    adj = model.adjacency(sym9(spark, d), chunk=8)
    return adj.select("node", F.explode("nbrs").alias("n")).groupBy("node").agg(F.count(F.lit(1)).alias("neighbours"), F.sum("n").alias("id_sum"))


@query(f"WITH {G9} SELECT src, dst FROM edges WHERE src % 3 = 0 AND dst % 3 = 0")
def induced_subgraph(spark, d):
    return model.induced(e9(spark, d), nodes9(spark, d).where("node % 3 = 0"))


# ---------------------------------------------------------------- bounds and first maps


def _bounds(spark, rows) -> DataFrame:
    return sizing.frame(spark, rows)


@query("SELECT s::INT AS shard, (SELECT count(*) FROM customer) // 7 AS lo, -(-(SELECT count(*) FROM customer) // 7) AS hi FROM range(7) t(s)".replace("-(-(SELECT count(*) FROM customer) // 7)", "((SELECT count(*) FROM customer) + 6) // 7"))
def bounds_symmetric(spark, d):
    return _bounds(spark, sizing.symmetric(nodes9(spark, d).count(), 7))


@query("SELECT s::INT AS shard, 950 * (SELECT count(*) FROM customer) // 7000 AS lo, (1050 * (SELECT count(*) FROM customer) + 6999) // 7000 AS hi FROM range(7) t(s)")
def bounds_lenient(spark, d):
    return _bounds(spark, sizing.lenient(nodes9(spark, d).count(), 7))


@query(f"WITH {NATION()} SELECT shard, 950 * count(*) // 1000 AS lo, (1050 * count(*) + 999) // 1000 AS hi FROM m GROUP BY 1")
def bounds_inherited(spark, d):
    return _bounds(spark, sizing.inherited(nation(spark, d)))


@query("SELECT shard, count(*)::BIGINT AS size, sum(node)::BIGINT AS id_sum FROM (SELECT c_custkey AS node, (c_custkey % 8)::INT AS shard FROM customer) GROUP BY 1")
def init_modulus(spark, d):
    return mod(spark, d, 8).groupBy("shard").agg(F.count(F.lit(1)).alias("size"), F.sum("node").alias("id_sum"))


HASH = "((c_custkey * 2654435761) % 4294967296)"


@query(f"SELECT c_custkey AS node, (({HASH} // 65536) % 8)::INT AS shard FROM customer")
def init_hashed(spark, d):
    return init.hashed(nodes9(spark, d), 8)


@query(f"""WITH r AS (SELECT c_custkey AS node, row_number() OVER (ORDER BY {HASH}, c_custkey) AS p, count(*) OVER () AS n FROM customer),
q AS (SELECT s, 950 * n // 7000 AS lo, (1050 * n + 6999) // 7000 - 950 * n // 7000 AS room, n FROM range(7) t(s), (SELECT count(*) AS n FROM customer)),
u AS (SELECT s, (s + 1) * lo + (n - 7 * lo) * (s + 1) * room // (7 * room) AS upto FROM q)
SELECT node, (SELECT min(s) FROM u WHERE p <= upto)::INT AS shard FROM r""")
def init_random_quota(spark, d):
    nodes = nodes9(spark, d)
    return init.random_proportional(nodes, sizing.lenient(nodes.count(), 7))


def _dealt(rows: str, n: int) -> str:
    """Values of an attribute by size, to and fro over the shards."""
    return f"WITH a AS ({rows}), s AS (SELECT v, row_number() OVER (ORDER BY count(*) DESC, v) - 1 AS r FROM a GROUP BY v) SELECT node, (CASE WHEN (r // {n}) % 2 = 0 THEN r % {n} ELSE {n - 1} - r % {n} END)::INT AS shard FROM a JOIN s USING (v)"


@query(_dealt("SELECT c_custkey AS node, c_nationkey AS v FROM customer", 8))
def init_by_nation(spark, d):
    return init.by_attribute(table(spark, d, "customer").select(F.col("c_custkey").alias("node"), "c_nationkey"), "c_nationkey", 8)


@query(_dealt("SELECT page_id AS node, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS v FROM pages", 4))
def init_by_host(spark, d):
    pages = table(spark, d, "pages").select(F.col("page_id").alias("node"), F.regexp_extract("url", r"^[a-z]+://([^/?#]*)", 1).alias("host"))
    return init.by_attribute(pages, "host", 4)


# ---------------------------------------------------------------- ballots, wishes, queues


@query(f"WITH {G9}, {SYM}, {MOD(4)}, {VOTES()} SELECT node, shard, votes FROM b")
def ballots_mod4(spark, d):
    return ballots.tally(sym9(spark, d), mod(spark, d))


@query(f"WITH {G9}, {SYM}, {MOD(4)}, {VOTES()} SELECT node, shard, votes FROM b")
def ballots_push(spark, d):
    return ballots.tally_push(model.adjacency(sym9(spark, d), 8), mod(spark, d))


@query(f"WITH {G9}, {SYM}, m AS (SELECT c_custkey AS node, (CASE WHEN c_custkey % 5 = 0 THEN (c_custkey + 1) % 4 ELSE c_custkey % 4 END)::INT AS shard FROM customer), {VOTES()} SELECT node, shard, votes FROM b")
def ballots_delta(spark, d):
    """Ballots after a fifth of the nodes moved on by one shard, from those before."""
    m, sym = mod(spark, d), sym9(spark, d)
    moves = m.where("node % 5 = 0").select("node", F.col("shard").alias("i"), ((F.col("shard") + 1) % 4).cast("int").alias("j"))
    return ballots.apply_delta(ballots.tally(sym, m), moves, model.adjacency(sym))


@query(f"WITH {G9}, {SYM}, {MOD(4)}, b AS (SELECT s.src AS node, m.shard, sum(1 + (s.src + s.dst) % 3)::BIGINT AS votes FROM sym s JOIN m ON s.dst = m.node GROUP BY 1, 2) SELECT node, shard, votes FROM b")
def ballots_weighted(spark, d):
    e = e9(spark, d).withColumn("weight", 1 + (F.col("src") + F.col("dst")) % 3)
    return ballots.tally(model.symmetric(e), mod(spark, d), "weight")


def wishes4(spark, d, least=1):
    m = mod(spark, d)
    return preference.wishes(ballots.tally(sym9(spark, d), m), m, least)


@query(Q4 + "SELECT node, i, j, gain FROM w")
def wishes_mod4(spark, d):
    return wishes4(spark, d)


@query(Q4 + "SELECT node, i, j, gain FROM w WHERE gain >= 2")
def wishes_restrained(spark, d):
    return wishes4(spark, d, 2)


@query(f"WITH {G9}, {SYM}, {MOD(4)}, {VOTES()}, {WISH(least=0, home_first='ASC')} SELECT node, i, j, gain FROM w")
def wishes_zero_gain(spark, d):
    return wishes4(spark, d, 0)


@query(Q4 + "SELECT i, j, gain, cnt FROM hist")
def queue_histogram(spark, d):
    return queues.histogram(wishes4(spark, d))


@query(Q4 + "SELECT node, i, j, gain, row_number() OVER (PARTITION BY i, j ORDER BY gain DESC, node)::INT AS place FROM w")
def queue_ranked(spark, d):
    return queues.ranked(wishes4(spark, d))


LINES = """lines AS (SELECT i, j, row_number() OVER q::INT AS step, gain::DOUBLE AS slope, sum(gain * cnt) OVER q - gain * sum(cnt) OVER q AS b, (sum(cnt) OVER q)::BIGINT AS x_to, sum(gain * cnt) OVER q AS u FROM hist WINDOW q AS (PARTITION BY i, j ORDER BY gain DESC))"""


@query(Q4 + f", {LINES} SELECT i, j, step, slope, b::DOUBLE AS intercept, x_to, u::DOUBLE AS u_to FROM lines")
def ladder_lines(spark, d):
    return utility.ladders(queues.histogram(wishes4(spark, d)))


SMOOTH = """ex AS (SELECT i, j, gain, row_number() OVER (PARTITION BY i, j ORDER BY gain DESC, node) AS p FROM w),
sm AS (SELECT i, j, p, CASE WHEN p <= {h} THEN avg(CASE WHEN p <= {h} THEN gain END) OVER (PARTITION BY i, j) ELSE gain END AS g, p <= {h} AS head FROM ex)"""


@query(Q4 + f", {SMOOTH.format(h=10)} SELECT i, j, round(g, 6) AS gain, count(*)::BIGINT AS cnt FROM sm GROUP BY i, j, head, g")
def ladder_smoothed(spark, d):
    return queues.smoothed(queues.histogram(wishes4(spark, d)), 10).select("i", "j", r6("gain").alias("gain"), "cnt")


@query(Q4 + ", ex AS (SELECT i, j, gain, row_number() OVER (PARTITION BY i, j ORDER BY gain DESC) AS p FROM w) SELECT i, j, 20::BIGINT AS x, sum(gain)::DOUBLE AS utility FROM ex WHERE p <= 20 GROUP BY 1, 2")
def utility_at_cut(spark, d):
    hist = queues.histogram(wishes4(spark, d))
    long = hist.groupBy("i", "j").agg(F.sum("cnt").alias("n")).where("n >= 20").select("i", "j", F.lit(20).cast("long").alias("x"))
    short = hist.groupBy("i", "j").agg(F.sum("cnt").alias("n"), F.sum(F.col("gain") * F.col("cnt")).cast("double").alias("utility")).where("n < 20").select("i", "j", F.lit(20).cast("long").alias("x"), "utility")
    return utility.evaluate(utility.ladders(hist), long).union(short)


# ---------------------------------------------------------------- relocation


def problem(spark, d, n, permille=None):
    m = session.commit(mod(spark, d, n), name="map")
    w = preference.wishes(ballots.tally(sym9(spark, d), m), m)
    steps = [(r["i"], r["j"], r["gain"], r["cnt"]) for r in queues.histogram(w).collect()]
    count = nodes9(spark, d).count()
    bounds = sizing.symmetric(count, n) if permille is None else sizing.lenient(count, n, permille)
    return steps, propagate.sizes_of(m), bounds


def _bound_sql(n: int, permille: int | None) -> str:
    if permille is None:
        lo, hi = f"n // {n}", f"(n + {n - 1}) // {n}"
    else:
        lo, hi = f"{1000 - permille} * n // {1000 * n}", f"({1000 + permille} * n + {1000 * n - 1}) // {1000 * n}"
    return f"bounds AS (SELECT shard, count(*) AS size, {lo} AS lo, {hi} AS hi FROM m, (SELECT count(*) AS n FROM customer) GROUP BY shard, n)"


def _value_two(permille: int | None) -> str:
    return f"""WITH {G9}, {SYM}, {MOD(2)}, {VOTES()}, {WISH()}, {_bound_sql(2, permille)},
ex AS (SELECT i, sum(gain) OVER q AS u, row_number() OVER q AS x FROM w WINDOW q AS (PARTITION BY i ORDER BY gain DESC, node ROWS UNBOUNDED PRECEDING)),
f AS (SELECT i, x, u FROM ex UNION ALL SELECT * FROM (VALUES (0, 0, 0), (1, 0, 0)) t(i, x, u))
SELECT max(a.u + b.u)::DOUBLE AS utility FROM f a JOIN f b ON a.i = 0 AND b.i = 1, (SELECT * FROM bounds WHERE shard = 0) p, (SELECT * FROM bounds WHERE shard = 1) q
WHERE p.size - a.x + b.x BETWEEN p.lo AND p.hi AND q.size + a.x - b.x BETWEEN q.lo AND q.hi"""


def _value_dual(n: int, permille: int | None) -> str:
    prices = ", ".join(f"range(-(SELECT max(gain) FROM hist), (SELECT max(gain) FROM hist) + 1) t{k}(p{k})" for k in range(n))
    names = ", ".join(f"p{k}" for k in range(n))
    price = lambda s: f"CASE {s} " + " ".join(f"WHEN {k} THEN p{k}" for k in range(n - 1)) + f" ELSE p{n - 1} END"
    return f"""WITH {G9}, {SYM}, {MOD(n)}, {VOTES()}, {WISH()}, {HIST}, {_bound_sql(n, permille)},
grid AS (SELECT {names} FROM {prices}),
steps AS (SELECT {names}, sum(cnt * greatest(0, gain - (({price('j')}) - ({price('i')})))) AS v FROM grid, hist GROUP BY {names}),
slack AS (SELECT {names}, sum(greatest({price('shard')}, 0) * (hi - size) + least({price('shard')}, 0) * (lo - size)) AS v FROM grid, bounds GROUP BY {names})
SELECT min(a.v + b.v)::DOUBLE AS utility FROM steps a JOIN slack b USING ({names})"""


def _value(n, permille):
    def f(spark, d):
        return spark.createDataFrame([(float(solve.relocate(*problem(spark, d, n, permille)).utility),)], "utility double")

    f.__name__ = f"relocation_value_n{n}" + ("_lenient" if permille else "")
    return query(_value_two(permille) if n == 2 else _value_dual(n, permille))(f)


for _n in (2, 3, 4):
    for _p in (None, 50):
        _value(_n, _p)


@query(f"SELECT 3 AS n, ({_value_dual(3, 50)}) AS utility, 0::BIGINT AS violations UNION ALL SELECT 4, ({_value_dual(4, None)}), 0")
def relocation_certificate(spark, d):
    """The bound that the prices prove, which is the optimum; and by how much the flows break sizes or queues."""
    rows = []
    for n, p in ((3, 50), (4, None)):
        steps, sizes, bounds = problem(spark, d, n, p)
        found = solve.relocate(steps, sizes, bounds)
        rows.append((n, float(solve.dual.bound(steps, sizes, bounds, found.prices)), max(0, solve.dual.certificate(found.flows, steps, sizes, bounds, found.prices)[1])))
    return spark.createDataFrame(rows, "n int, utility double, violations long")


@query(f"SELECT 2 AS n, ({_value_two(None)}) AS utility UNION ALL SELECT 3, ({_value_dual(3, 50)})")
def relocation_program_value(spark, d):
    """The value that the explicit linear programme reaches."""
    rows = [(n, round(solve.relocate(*problem(spark, d, n, p), method="program").utility, 6)) for n, p in ((2, None), (3, 50))]
    return spark.createDataFrame(rows, "n int, utility double")


@query(f"WITH {G9}, {SYM}, {MOD(2)}, {VOTES()}, {WISH()}, c AS (SELECT least(count_if(i = 0), count_if(i = 1))::BIGINT AS x FROM w) SELECT 0 AS i, 1 AS j, x FROM c UNION ALL SELECT 1, 0, x FROM c")
def relocation_two_shards(spark, d):
    """With two equal shards and exact bounds the best flows are known: as many each way as the shorter queue holds."""
    found = solve.relocate(*problem(spark, d, 2))
    return spark.createDataFrame([(i, j, x) for (i, j), x in found.flows.items()], "i int, j int, x long")


def _asymmetric(n: int) -> sizing.Bounds:
    return [(0, 45 * n // 100, 49 * n // 100), (1, n - 49 * n // 100, n - 45 * n // 100)]


@query(_value_two(None).replace(_bound_sql(2, None), "bounds AS (SELECT shard, count(*) AS size, CASE shard WHEN 0 THEN 45 * n // 100 ELSE n - 49 * n // 100 END AS lo, CASE shard WHEN 0 THEN 49 * n // 100 ELSE n - 45 * n // 100 END AS hi FROM m, (SELECT count(*) AS n FROM customer) GROUP BY shard, n)"))
def relocation_value_asymmetric(spark, d):
    """One round under bounds of two sizes, given as a table, that the start breaks."""
    n = nodes9(spark, d).count()
    bounds = sizing.explicit(sizing.frame(spark, _asymmetric(n)), n)
    r = propagate.round(sym9(spark, d), mod(spark, d, 2), bounds)
    if metrics.violations(propagate.sizes_of(r.shard_map), bounds):
        raise AssertionError("bounds broken")
    return spark.createDataFrame([(float(r.predicted),)], "utility double")


def _most_gains(n: int) -> str:
    return f"SELECT {n} AS n, coalesce((SELECT max(c) FROM (SELECT count(DISTINCT gain) AS c FROM w{n} GROUP BY i, j)), 0)::INT AS gains"


SEVERAL = (2, 4, 8)


@query(f"WITH {G9}, {SYM}, " + ", ".join(f"{MOD(n, f'm{n}')}, {VOTES(f'm{n}', f'b{n}')}, {WISH(f'm{n}', f'b{n}', f'w{n}')}" for n in SEVERAL) + f", p AS ({' UNION ALL '.join(map(_most_gains, SEVERAL))}) SELECT n, gains, (2 * n * (n - 1))::BIGINT AS variables, (2 * n * n + gains * n * (n - 1))::BIGINT AS constraints FROM p")
def program_counts(spark, d):
    """For 2, 4 and 8 shards by modulus, with the most gains that a pair of them has."""
    sym, pairs = session.commit(sym9(spark, d), name="symmetric"), []
    for n in SEVERAL:
        m = mod(spark, d, n)
        per = queues.histogram(preference.wishes(ballots.tally(sym, m), m)).groupBy("i", "j").agg(F.count(F.lit(1)).alias("c"))
        pairs.append((n, per.agg(F.max("c")).first()[0] or 0))
    return W.wl_program_size(spark, tuple(pairs))


@query(Q4 + "SELECT 24::BIGINT AS variables, (2 * 12 + 2 * 4 + count(*))::BIGINT AS constraints FROM hist")
def program_built(spark, d):
    lp = solve.program.build(*problem(spark, d, 4))
    return spark.createDataFrame([lp.counts()], "variables long, constraints long")


def _two_rounds(rounds: int) -> str:
    """Exact bounds and two equal shards: the best is to swap as many as the shorter queue holds."""
    parts = [G9, SYM, MOD(2, "m0")]
    for k in range(rounds):
        parts += [VOTES(f"m{k}", f"b{k}"), WISH(f"m{k}", f"b{k}", f"w{k}")]
        parts.append(f"q{k} AS (SELECT node, j, row_number() OVER (PARTITION BY i ORDER BY gain DESC, node) AS p, (SELECT least(count_if(i = 0), count_if(i = 1)) FROM w{k}) AS x FROM w{k})")
        parts.append(f"m{k + 1} AS (SELECT m{k}.node, coalesce(q.j, m{k}.shard) AS shard FROM m{k} LEFT JOIN (SELECT * FROM q{k} WHERE p <= x) q ON q.node = m{k}.node)")
    m = f"m{rounds}"
    return "WITH " + ", ".join(parts) + f" SELECT (SELECT count(*) FROM {m} WHERE shard = 0)::BIGINT AS size_0, (SELECT count(*) FROM {m} WHERE shard = 1)::BIGINT AS size_1, count_if(a.shard = b.shard)::BIGINT AS local_edges FROM edges JOIN {m} a ON a.node = src JOIN {m} b ON b.node = dst"


def _two(spark, d, rounds):
    e = session.commit(e9(spark, d), name="edges")
    n = nodes9(spark, d).count()
    run = propagate.run(e, mod(spark, d, 2), sizing.symmetric(n, 2), rounds)
    size = propagate.sizes_of(run.shard_map)
    return spark.createDataFrame([(size.get(0, 0), size.get(1, 0), metrics.local_count(e, run.shard_map)[0])], "size_0 long, size_1 long, local_edges long")


@query(_two_rounds(1))
def round_two_shards(spark, d):
    return _two(spark, d, 1)


@query(_two_rounds(3))
def run_two_shards_3_rounds(spark, d):
    return _two(spark, d, 3)


def _history(first: str, rounds: int, restraint: tuple[int, ...] = ()) -> tuple[str, str]:
    """CTEs and rows of a run on two shards that keep their sizes: the best is to swap as many as the shorter queue holds.

    first makes edges and the start m0; maps m0, m1, ... and rows of the history follow.
    """
    parts, rows = [first, SYM.replace(" AS (", " AS MATERIALIZED (", 1)], []
    local = lambda m: f"(SELECT count_if(a.shard = b.shard) FROM edges JOIN {m} a ON a.node = src JOIN {m} b ON b.node = dst)"
    parts.append(f"l0 AS MATERIALIZED (SELECT {local('m0')} AS n)")
    rows.append("SELECT 0 AS round, 0::BIGINT AS wanting, 0::BIGINT AS moved, 0::DOUBLE AS predicted, 0::BIGINT AS realised, round((SELECT n FROM l0) / (SELECT count(*) FROM edges), 6) AS locality, 0::BIGINT AS violations")
    for k in range(rounds):
        least = restraint[k] if k < len(restraint) else 1
        parts += [VOTES(f"m{k}", f"b{k}"), WISH(f"m{k}", f"b{k}", f"w{k}", least).replace(" AS (", " AS MATERIALIZED (", 1)]
        parts.append(f"q{k} AS MATERIALIZED (SELECT * FROM (SELECT node, j, gain, row_number() OVER (PARTITION BY i ORDER BY gain DESC, node) AS p, (SELECT least(count_if(i = 0), count_if(i = 1)) FROM w{k}) AS x FROM w{k}) WHERE p <= x)")
        parts.append(f"m{k + 1} AS MATERIALIZED (SELECT m{k}.node, coalesce(q.j, m{k}.shard) AS shard FROM m{k} LEFT JOIN q{k} q ON q.node = m{k}.node)")
        parts.append(f"l{k + 1} AS MATERIALIZED (SELECT {local(f'm{k + 1}')} AS n)")
        rows.append(f"SELECT {k + 1}, (SELECT count(*) FROM w{k}), (SELECT count(*) FROM q{k}), (SELECT coalesce(sum(gain), 0) FROM q{k})::DOUBLE, (SELECT n FROM l{k + 1}) - (SELECT n FROM l{k}), round((SELECT n FROM l{k + 1}) / (SELECT count(*) FROM edges), 6), 0")
    return ", ".join(parts), " UNION ALL ".join(rows)


def _run_two(spark, edges, start, rounds, restraint=()) -> propagate.Run:
    start = session.commit(start, name="start")
    return propagate.run(edges, start, sizing.inherited(start, 0), rounds, restraint, least_moved=-1.0)


def _rows_of(spark, run) -> DataFrame:
    return run.frame(spark).withColumn("locality", r6("locality"))


RANDOM2 = f"m0 AS MATERIALIZED (SELECT node, (CASE WHEN 2 * p <= n THEN 0 ELSE 1 END)::INT AS shard FROM (SELECT c_custkey AS node, row_number() OVER (ORDER BY ((c_custkey * 2654435761) % 4294967296), c_custkey) AS p, count(*) OVER () AS n FROM customer))"


def _random_two(spark, d):
    nodes = nodes9(spark, d)
    return init.random_proportional(nodes, sizing.symmetric(nodes.count(), 2))


def _history_sql(first: str, rounds: int, restraint: tuple[int, ...] = (), tail: str | None = None) -> str:
    parts, rows = _history(first, rounds, restraint)
    return f"WITH {parts} {rows}" if tail is None else f"WITH {parts}, h AS ({rows}) {tail}"


@query(_history_sql(f"{G9}, {RANDOM2}", 5, (2, 2)))
def wl_random_run_two(spark, d):
    """The random start with two restrained rounds, on two machines."""
    e = session.commit(e9(spark, d), name="edges")
    return _rows_of(spark, _run_two(spark, e, _random_two(spark, d), 5, (2, 2)))


@query(f"SELECT 'plain' AS variant, wanting, moved FROM ({_history_sql(f'{G9}, {RANDOM2}', 1)}) WHERE round = 1 UNION ALL SELECT 'restrained', wanting, moved FROM ({_history_sql(f'{G9}, {RANDOM2}', 1, (2,))}) WHERE round = 1")
def wl_restraint_two(spark, d):
    """Movers of the first round with and without restraint, on two machines."""
    e = session.commit(e9(spark, d), name="edges")
    rows = [(name, h["wanting"], h["moved"]) for name, r in (("plain", ()), ("restrained", (2,))) for h in _run_two(spark, e, _random_two(spark, d), 1, r).history[1:]]
    return spark.createDataFrame(rows, "variant string, wanting long, moved long")


@query(_history_sql(f"{G9}, {RANDOM2}", 4, (), "SELECT round, locality, round(locality - lag(locality) OVER (ORDER BY round), 6) AS growth FROM h"))
def run_growth(spark, d):
    """Growth of locality from round to round."""
    e = session.commit(e9(spark, d), name="edges")
    return operators.growth(_rows_of(spark, _run_two(spark, e, _random_two(spark, d), 4))).select("round", "locality", r6("growth").alias("growth"))


@query(_history_sql(f"{G9}, {RANDOM2}", 5, (), "SELECT coalesce((SELECT min(b.round) FROM h a JOIN h b ON b.round = a.round + 1 WHERE b.locality - a.locality < 0.02), 5)::INT AS rounds"))
def rounds_to_converge(spark, d):
    """The first round that adds less than two hundredths."""
    e = session.commit(e9(spark, d), name="edges")
    return spark.createDataFrame([(metrics.rounds_to_converge(_run_two(spark, e, _random_two(spark, d), 5).history, 0.02),)], "rounds int")


@query(_history_sql(f"{G9}, {MOD(2, 'm0')}", 1, (), "SELECT predicted, realised FROM h WHERE round = 1"))
def gain_realised(spark, d):
    """What a round predicts, move by move, and what it brings, from the maps before and after."""
    e, start = session.commit(e9(spark, d), name="edges"), session.commit(mod(spark, d, 2), name="start")
    r = propagate.round(model.symmetric(e), start, sizing.symmetric(nodes9(spark, d).count(), 2))
    return spark.createDataFrame([(float(r.predicted), metrics.realised_gain(e, start, r.shard_map))], "predicted double, realised long")


STRESS = {
    "arcs": "SELECT DISTINCT least(src, dst) AS src, greatest(src, dst) AS dst FROM (SELECT a.o_custkey AS src, b.o_custkey AS dst FROM orders a JOIN orders b ON b.o_orderkey = a.o_orderkey + 1) WHERE src <> dst",
    "co_purchase": _pairs("SELECT l_partkey AS item, l_orderkey AS grp FROM lineitem"),
    "buyer_seller": "SELECT DISTINCT least(x, y) AS src, greatest(x, y) AS dst FROM (SELECT 2 * o_custkey AS x, 2 * l_suppkey + 1 AS y FROM orders JOIN lineitem ON o_orderkey = l_orderkey)",
    "co_active": _pairs(ACTIVE),
    "turn_chain": "SELECT src, dst FROM (SELECT lag(1000 * conv_id + turn) OVER (PARTITION BY conv_id ORDER BY turn) AS src, 1000 * conv_id + turn AS dst FROM conversations) WHERE src IS NOT NULL",
}


def _stress(name: str):
    first = f"edges AS MATERIALIZED ({STRESS[name]}), m0 AS MATERIALIZED (SELECT node, ((node // 2) % 2)::INT AS shard FROM (SELECT DISTINCT unnest([src, dst]) AS node FROM edges))"

    def f(spark, d):
        e = session.commit(derive.for_runs(spark, d, name), name=name)
        start = model.nodes_of(e).select("node", (F.floor(F.col("node") / 2) % 2).cast("int").alias("shard"))
        return _rows_of(spark, _run_two(spark, e, start, 3))

    f.__name__ = f"wl_stress_{name}"
    return query(_history_sql(first, 3))(f)


for _name in STRESS:
    _stress(_name)


@query(f"""WITH edges AS MATERIALIZED ({STRESS['co_purchase']}), {SYM}, m AS (SELECT node, (node % 2)::INT AS shard FROM (SELECT DISTINCT unnest([src, dst]) AS node FROM edges)), {VOTES()}, {WISH().replace(' AS (', ' AS MATERIALIZED (', 1)},
n AS (SELECT i, j, count(*) AS n FROM w GROUP BY 1, 2), longest AS (SELECT * FROM n ORDER BY n DESC, i, j LIMIT 1), ex AS (SELECT i, j, gain, row_number() OVER (ORDER BY gain DESC) AS x FROM w JOIN longest USING (i, j)),
r AS (SELECT 0 AS x, 0 AS u UNION ALL SELECT x, sum(gain) OVER (ORDER BY x) FROM ex), h AS (SELECT avg(gain) AS mean, count(*) AS c FROM ex WHERE x <= 20)
SELECT i, j, r.x::BIGINT AS x, u::DOUBLE AS exact, round(CASE WHEN r.x <= c THEN r.x * mean ELSE u END, 6) AS smoothed, r.x = (SELECT min(n) FROM n) AS cut FROM r, longest, h""")
def wl_utility_curve_two(spark, d):
    """The ladder of the longest queue on two machines, exact and averaged, and where an exact round cuts it."""
    return W.wl_utility_curve(spark, d, 2, 20, permille=0).withColumns({"smoothed": r6("smoothed")})


@query("SELECT row_number() OVER (ORDER BY s)::INT AS place, size FROM (SELECT s, (n // 4 + (s >= 4 - n % 4)::INT)::BIGINT AS size FROM range(4) t(s), (SELECT count(*) AS n FROM customer))")
def repair_bad_start(spark, d):
    """All nodes in one shard: forced moves make four equal ones; sizes from the smallest."""
    start = nodes9(spark, d).select("node", F.lit(0).alias("shard"))
    r = propagate.round(sym9(spark, d), start, sizing.symmetric(start.count(), 4), propagate.Config(repair=True))
    sizes = r.shard_map.groupBy("shard").agg(F.count(F.lit(1)).alias("size"))
    return sizes.select(F.row_number().over(Window.orderBy("size", "shard")).alias("place"), "size")


@query(Q4 + ", r AS (SELECT *, row_number() OVER (PARTITION BY i, j ORDER BY gain DESC, node) AS p FROM w) SELECT node, i, j FROM r WHERE p <= 25")
def relocation_moves(spark, d):
    """The first 25 of each queue, through thresholds and ranks at the cut."""
    w = session.commit(wishes4(spark, d), name="wishes")
    steps = [(r["i"], r["j"], r["gain"], r["cnt"]) for r in queues.histogram(w).collect()]
    length: dict = {}
    for i, j, _, c in steps:
        length[i, j] = length.get((i, j), 0) + c
    return relocate.movers(w, relocate.thresholds({p: min(25, n) for p, n in length.items()}, steps))


# ---------------------------------------------------------------- baselines


def _plain(rounds: int) -> str:
    parts = [G9, SYM, MOD(8, "m0")]
    for k in range(rounds):
        parts += [VOTES(f"m{k}", f"b{k}"), WISH(f"m{k}", f"b{k}", f"w{k}"), f"m{k + 1} AS (SELECT m{k}.node, coalesce(w.j, m{k}.shard) AS shard FROM m{k} LEFT JOIN w{k} w ON w.node = m{k}.node)"]
    return "WITH " + ", ".join(parts) + f" SELECT node, shard FROM m{rounds}"


@query(_plain(3))
def plain_lp_3_rounds(spark, d):
    return baselines.plain_lp(e9(spark, d), mod(spark, d, 8), 3)


def _label(k: int) -> str:
    return f"v{k} AS (SELECT node, label FROM (SELECT s.src AS node, l{k}.label, row_number() OVER (PARTITION BY s.src ORDER BY count(*) DESC, l{k}.label) AS rk FROM sym s JOIN l{k} ON l{k}.node = s.dst GROUP BY s.src, l{k}.label) WHERE rk = 1)"


@query(f"WITH {G9}, {SYM}, l0 AS (SELECT DISTINCT src AS node, src AS label FROM sym), {_label(0)}, l1 AS (SELECT * FROM v0), {_label(1)} SELECT node, label FROM v1")
def community_lp_2_rounds(spark, d):
    return baselines.community_lp(e9(spark, d), 2)


@query(f"WITH {G9}, {SYM}, seeds AS (SELECT c_custkey AS node, (c_custkey % 3)::BIGINT AS label FROM customer WHERE c_custkey % 10 = 0), l0 AS (SELECT * FROM seeds), {_label(0)}, l1 AS (SELECT * FROM v0 ANTI JOIN seeds USING (node) UNION ALL SELECT * FROM seeds), {_label(1)} SELECT * FROM v1 ANTI JOIN seeds USING (node) UNION ALL SELECT * FROM seeds")
def seeded_lp_2_rounds(spark, d):
    seeds = nodes9(spark, d).where("node % 10 = 0").select("node", (F.col("node") % 3).alias("label"))
    return baselines.seeded_lp(e9(spark, d), seeds, 2)


@query(f"""WITH {G9}, {SYM}, {MOD(8)}, {VOTES()}, size AS (SELECT shard, count(*) AS k FROM m GROUP BY 1),
a AS (SELECT node, shard, sum(votes) AS votes FROM (SELECT * FROM b UNION ALL SELECT node, shard, 0 FROM m) GROUP BY 1, 2)
SELECT node, shard FROM (SELECT a.node, a.shard, row_number() OVER (PARTITION BY a.node ORDER BY votes - 0.25 * k DESC, a.shard) AS rk FROM a JOIN size USING (shard)) WHERE rk = 1""")
def penalised_lp_1_round(spark, d):
    return baselines.penalised_lp(e9(spark, d), mod(spark, d, 8), 1, 0.25)


@query("SELECT count(*)::BIGINT AS nodes, 0::BIGINT AS over FROM customer WHERE c_custkey IN (SELECT unnest([src, dst]) FROM (" + f"WITH {G9} SELECT src, dst FROM edges" + "))")
def stream_greedy(spark, d):
    """Invariant: every linked node is placed once and no shard is over its capacity."""
    n = model.nodes_of(e9(spark, d)).count()
    cap = -(-n // 8)
    m = baselines.stream_greedy(model.adjacency(sym9(spark, d)), 8, cap)
    return m.groupBy("shard").agg(F.count(F.lit(1)).alias("k")).agg(F.sum("k").alias("nodes"), F.count_if(F.col("k") > cap).alias("over"))


@query("""WITH n AS (SELECT (c_nationkey % 5)::INT AS r, c_mktsegment AS s, count(*) AS n FROM customer GROUP BY 1, 2), t AS (SELECT r AS x, 4 + dense_rank() OVER (ORDER BY s) AS y, n FROM n),
p AS (SELECT x, y FROM t WHERE 25 * n > (SELECT count(*) FROM customer)), v AS (SELECT node, (row_number() OVER (ORDER BY node) - 1)::INT AS k FROM (SELECT DISTINCT unnest([x::BIGINT, y::BIGINT]) AS node FROM p)), e AS (SELECT a.k AS x, b.k AS y FROM p JOIN v a ON a.node = p.x JOIN v b ON b.node = p.y),
s AS (SELECT h FROM range((1 << (SELECT count(*) FROM v)::INT)) r(h) WHERE bit_count(h) = (SELECT count(*) FROM v) // 2)
SELECT min(c)::BIGINT AS cut FROM (SELECT h, count_if(((h >> x) & 1) <> ((h >> y) & 1)) AS c FROM s, e GROUP BY h)""")
def exact_bisection_segments(spark, d):
    """Regions and market segments, linked where they share more customers than the mean."""
    c = geo.locate(table(spark, d, "customer"))
    n = c.groupBy("region", (F.col("city") % 5).alias("segment")).agg(F.count(F.lit(1)).alias("n"))
    e = n.where(25 * F.col("n") > c.count()).select(F.col("region").cast("long").alias("src"), (5 + F.col("segment")).cast("long").alias("dst"))
    return spark.createDataFrame([(baselines.exact_bisection(e)[0],)], "cut long")


# ---------------------------------------------------------------- measures

LOCAL = "SELECT count(*)::BIGINT AS edges, count_if(a.shard = b.shard)::BIGINT AS local_edges, round(avg((a.shard = b.shard)::INT), 6) AS locality FROM edges JOIN m a ON a.node = src JOIN m b ON b.node = dst"


@query(f"WITH {G9}, {MOD(4)} {LOCAL}")
def locality_mod(spark, d):
    return metrics.locality(e9(spark, d), mod(spark, d)).withColumn("locality", r6("locality"))


@query(f"WITH {G9}, {NATION()} {LOCAL}")
def locality_nation(spark, d):
    return metrics.locality(e9(spark, d), nation(spark, d)).withColumn("locality", r6("locality"))


@query(f"WITH {G9}, {SYM}, {NATION()} SELECT a.shard, count(*)::BIGINT AS entries, count_if(a.shard = b.shard)::BIGINT AS inside, round(avg((a.shard = b.shard)::INT), 6) AS locality FROM sym JOIN m a ON a.node = src JOIN m b ON b.node = dst GROUP BY 1")
def locality_by_shard(spark, d):
    return metrics.locality_by_shard(e9(spark, d), nation(spark, d)).withColumn("locality", r6("locality"))


MATRIX = "matrix AS (SELECT a.shard AS si, b.shard AS sj, count(*)::BIGINT AS edges FROM sym JOIN m a ON a.node = src JOIN m b ON b.node = dst GROUP BY 1, 2)"


@query(f"WITH {G9}, {SYM}, {NATION()}, {MATRIX} SELECT si, sj, edges FROM matrix")
def shard_matrix(spark, d):
    return metrics.matrix(e9(spark, d), nation(spark, d))


@query(f"WITH {G9}, {SYM}, {MOD(4)}, {MATRIX} SELECT si, " + ", ".join(f'coalesce(sum(edges) FILTER (WHERE sj = {k}), 0)::BIGINT AS "{k}"' for k in range(4)) + " FROM matrix GROUP BY si")
def shard_matrix_pivot(spark, d):
    return metrics.matrix(e9(spark, d), mod(spark, d), wide=[0, 1, 2, 3])


@query(f"WITH {G9}, {SYM}, {NATION()}, {MATRIX}, o AS (SELECT * FROM matrix WHERE si < sj) SELECT si, sj, edges, round((SELECT avg(edges) FROM o), 6) AS mean, round(edges / (SELECT avg(edges) FROM o), 6) AS times_mean FROM o ORDER BY edges DESC, si, sj LIMIT 5")
def hot_pairs(spark, d):
    return metrics.hot_pairs(metrics.matrix(e9(spark, d), nation(spark, d)), 5).withColumns({"mean": r6("mean"), "times_mean": r6("times_mean")})


@query(f"WITH {G9}, {SYM}, {NATION()}, {MATRIX} SELECT (si // 4)::INT AS ri, (sj // 4)::INT AS rj, sum(edges)::BIGINT AS edges FROM matrix GROUP BY 1, 2")
def rack_cut(spark, d):
    racks = spark.range(8).select(F.col("id").cast("int").alias("shard"), F.floor(F.col("id") / 4).cast("int").alias("rack"))
    return metrics.rack_cut(metrics.matrix(e9(spark, d), nation(spark, d)), racks)


@query("SELECT count(*)::BIGINT AS nodes, count_if(c_custkey % 8 <> c_nationkey % 8)::BIGINT AS moved, round(avg((c_custkey % 8 <> c_nationkey % 8)::INT), 6) AS share FROM customer")
def moved_fraction(spark, d):
    return metrics.moved(mod(spark, d, 8), nation(spark, d)).withColumn("share", r6("share"))


@query("WITH m AS (SELECT (c_nationkey % 8)::INT AS shard FROM customer), b AS (SELECT s::INT AS shard, 950 * (SELECT count(*) FROM customer) // 9000 AS lo, (1050 * (SELECT count(*) FROM customer) + 8999) // 9000 AS hi FROM range(9) t(s)), z AS (SELECT b.*, (SELECT count(*) FROM m WHERE m.shard = b.shard) AS size FROM b) SELECT shard, size, lo, hi, size BETWEEN lo AND hi AS fits FROM z")
def size_balance(spark, d):
    """Nine shards of which the map fills eight."""
    return metrics.balance(nation(spark, d), sizing.lenient(nodes9(spark, d).count(), 9))


@query(Q4 + ", n AS (SELECT i, j, sum(cnt)::BIGINT AS wanting FROM hist GROUP BY 1, 2) SELECT i, j, wanting, least(wanting, 25)::BIGINT AS moved, round(least(wanting, 25) / wanting, 6) AS share FROM n")
def wish_acceptance(spark, d):
    hist = queues.histogram(wishes4(spark, d))
    flows = hist.groupBy("i", "j").agg(F.least(F.sum("cnt"), F.lit(25)).alias("x"))
    return metrics.acceptance(hist, flows).withColumn("share", r6("share"))


@query(Q4 + ", " + SMOOTH.format(h=5) + ", " + SMOOTH.format(h=20).replace("ex AS", "ex2 AS").replace("FROM ex)", "FROM ex2)").replace("sm AS", "sm2 AS") + """, e AS (SELECT count(*)::BIGINT AS n FROM hist)
SELECT 5 AS head, (SELECT count(*) FROM (SELECT DISTINCT i, j, head, g FROM sm))::BIGINT AS steps, n AS steps_exact, true AS within FROM e UNION ALL SELECT 20, (SELECT count(*) FROM (SELECT DISTINCT i, j, head, g FROM sm2))::BIGINT, n, true FROM e""")
def smoothing_loss(spark, d):
    """Steps that averaging leaves, and that the utility lost lies between none and a twentieth here."""
    steps, sizes, bounds = problem(spark, d, 4, 50)
    best = solve.relocate(steps, sizes, bounds).utility
    rows = [(r["head"], r["steps"], r["steps_exact"], -1e-9 <= r["loss"] <= 0.05 * best) for r in analysis.smoothing_loss(steps, sizes, bounds, [5, 20])]
    return spark.createDataFrame(rows, "head int, steps long, steps_exact long, within boolean")


@query(Q4 + "SELECT 'all' AS wishes, sum(cnt)::BIGINT AS wanting FROM hist UNION ALL SELECT 'gain_2_or_more', sum(cnt)::BIGINT FROM hist WHERE gain >= 2")
def slack_analysis(spark, d):
    rows = analysis.slack(*problem(spark, d, 4))
    return spark.createDataFrame([(r["wishes"], r["wanting"]) for r in rows], "wishes string, wanting long")


# ---------------------------------------------------------------- geography

SEG = "(list_position(['AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'], c_mktsegment) - 1)"
LOC = f"""loc AS (SELECT c_custkey AS node, (5 * c_nationkey + {SEG})::INT AS city, c_nationkey::INT AS country, (c_nationkey % 5)::INT AS region, (-60.0 + 8 * ((7 * c_nationkey) % 16) + {SEG})::DOUBLE AS lat, (-180.0 + 72 * (c_nationkey % 5) + 14 * (c_nationkey // 5) + 2.5 * {SEG})::DOUBLE AS lon FROM customer)"""
STATS = f"{LOC}, stats AS (SELECT city, min(country) AS country, min(region) AS region, count(*)::BIGINT AS pop, sum(coalesce(degree, 0))::DOUBLE / count(*) AS avg_deg, min(lat) AS lat, min(lon) AS lon FROM loc LEFT JOIN deg USING (node) GROUP BY 1)"
COST = f"{STATS}, lam AS (SELECT sum(pop) / sum(pop * avg_deg) AS l FROM stats), cost AS (SELECT stats.*, pop * (1 + l * avg_deg) AS cost FROM stats, lam)"
G1C = f"WITH {G1}, {SYM}, {DEG}, {COST} "


def stats1(spark, d):
    return geo.city_stats(geo.locate(table(spark, d, "customer")), model.degrees(derive.geo_social(spark, d)))


@query(G1C + "SELECT city, country, region, pop, round(avg_deg, 6) AS avg_deg, lat, lon FROM stats")
def city_stats(spark, d):
    return stats1(spark, d).withColumn("avg_deg", r6("avg_deg"))


@query(G1C + "SELECT city, round(cost, 6) AS cost, round(cost / (SELECT sum(cost) FROM cost), 6) AS share FROM cost")
def city_cost(spark, d):
    c = geo.cost(stats1(spark, d))
    return c.crossJoin(c.agg(F.sum("cost").alias("t"))).select("city", r6("cost").alias("cost"), r6(F.col("cost") / F.col("t")).alias("share"))


KM = "2 * 6371.0 * asin(least(1.0, sqrt(pow(sin(radians({b}.lat - {a}.lat) / 2), 2) + cos(radians({a}.lat)) * cos(radians({b}.lat)) * pow(sin(radians({b}.lon - {a}.lon) / 2), 2))))"


@query(f"WITH {LOC}, c AS (SELECT DISTINCT city, lat, lon FROM loc) SELECT a.city AS city, b.city AS other, round({KM.format(a='a', b='b')}, 4) AS km FROM c a JOIN c b ON a.city < b.city")
def haversine_pairs(spark, d):
    c = geo.locate(table(spark, d, "customer")).select("city", "lat", "lon").distinct()
    o = c.select(F.col("city").alias("other"), F.col("lat").alias("lat2"), F.col("lon").alias("lon2"))
    met = c.join(F.broadcast(o), F.col("city") < F.col("other"))  # cities are few
    return met.select("city", "other", F.round(geo.haversine_km(F.col("lat"), F.col("lon"), F.col("lat2"), F.col("lon2")), 4).alias("km"))


@query(G1C + f""", centre AS (SELECT * FROM cost ORDER BY cost DESC, city LIMIT 1), far AS (SELECT o.*, {KM.format(a='c', b='o')} AS km, o.country = c.country AS own FROM cost o, centre c),
turn AS (SELECT country, CASE WHEN bool_or(own) THEN 0 ELSE row_number() OVER (ORDER BY min(km)) END AS t FROM far GROUP BY country), run AS (SELECT city, cost, sum(cost) OVER (ORDER BY t, km, city ROWS UNBOUNDED PRECEDING) AS upto FROM far JOIN turn USING (country)),
q AS (SELECT sum(cost) / 8 AS quota FROM cost) SELECT city, round(least(cost, quota - (upto - cost)) / cost, 6) AS frac FROM run, q WHERE upto - cost < quota - 1e-9""")
def radial_first_shard(spark, d):
    city_map, _ = geo.radial_fill(geo.cost(stats1(spark, d)), 8)
    return city_map.where("shard = 0").select("city", r6("frac").alias("frac"))


def _filled(n: int, stats: str = "cost") -> str:
    """CTEs r0 .. rn of what is left of each city, and city_map: the radial fill shard by shard, country first."""
    parts = [f"r0 AS MATERIALIZED (SELECT city, country, lat, lon, cost AS whole, cost AS rest FROM {stats})", "quota AS (SELECT sum(whole) / " + str(n) + " AS q FROM r0)"]
    for k in range(n):
        room = "q" if k < n - 1 else "1e300"
        parts.append(f"c{k} AS MATERIALIZED (SELECT * FROM r{k} ORDER BY rest DESC, city LIMIT 1)")
        parts.append(f"f{k} AS MATERIALIZED (SELECT o.*, {KM.format(a='c', b='o')} AS km, o.country = c.country AS own FROM r{k} o, c{k} c, quota WHERE o.rest > 1e-9 * greatest(q, 1))")
        parts.append(f"t{k} AS (SELECT country, CASE WHEN bool_or(own) THEN 0 ELSE row_number() OVER (ORDER BY min(km)) END AS t FROM f{k} GROUP BY country)")
        parts.append(f"u{k} AS (SELECT city, rest, sum(rest) OVER (ORDER BY t, km, city ROWS UNBOUNDED PRECEDING) AS upto FROM f{k} JOIN t{k} USING (country))")
        parts.append(f"g{k} AS MATERIALIZED (SELECT city, CASE WHEN upto <= {room} + 1e-9 * greatest(q, 1) THEN rest ELSE {room} - (upto - rest) END AS given FROM u{k}, quota WHERE upto - rest < {room} - 1e-9 * q)")
        parts.append(f"r{k + 1} AS MATERIALIZED (SELECT city, country, lat, lon, whole, CASE WHEN rest - coalesce(given, 0) <= 1e-9 * greatest(q, 1) THEN 0 ELSE rest - coalesce(given, 0) END AS rest FROM quota, r{k} LEFT JOIN g{k} USING (city))")
    parts.append("city_map AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT city, {k} AS shard, given / whole AS frac, 1 - rest / whole AS cum_lo FROM g{k} JOIN r{k} USING (city)" for k in range(n)) + ")")
    parts.append("centres AS (" + " UNION ALL ".join(f"SELECT {k} AS shard, city AS centre FROM c{k}" for k in range(n)) + ")")
    return ", ".join(parts)


@query(G1C + f", {_filled(8)} SELECT city, shard, round(frac, 6) AS frac FROM city_map")
def radial_fill_shards(spark, d):
    """Eight shards, city by city."""
    return geo.radial_fill(geo.cost(stats1(spark, d)), 8)[0].select("city", "shard", r6("frac").alias("frac"))


@query(G1C + f", {_filled(12)}, per AS (SELECT shard, sum(frac * cost) AS cost FROM city_map JOIN cost USING (city) GROUP BY 1) SELECT shard, centre, round(cost, 4) AS cost, round(cost / (SELECT avg(cost) FROM per), 6) AS times_mean, (SELECT count(*) FROM (SELECT city FROM city_map GROUP BY 1 HAVING count(*) > 1))::BIGINT AS cities_split FROM per JOIN centres USING (shard)")
def wl_city_shards_twelve(spark, d):
    """Shards of equal cost from cities, their centres, and how many cities are cut."""
    return W.wl_city_shards(spark, d, 12).select("shard", "centre", F.round("cost", 4).alias("cost"), r6("times_mean").alias("times_mean"), "cities_split")


G9C = f"{G9}, {SYM}, {DEG}, {COST}"
PLACED2 = f"{_filled(2)}, m0 AS MATERIALIZED (SELECT node, (CASE WHEN ((node * 2654435761) % 4294967296) / 4294967296.0 < coalesce(frac, 0) THEN 0 ELSE 1 END)::INT AS shard FROM loc LEFT JOIN (SELECT city, frac FROM city_map WHERE shard = 0) USING (city))"


def _geographic_two(spark, d, e):
    located, stats = W.cities(spark, d, e)
    return session.commit(geo.place(located, geo.radial_fill(stats, 2)[0]), name="geographic")


@query(_history_sql(f"{G9C}, {PLACED2}", 4).replace(f", {SYM.replace(' AS (', ' AS MATERIALIZED (', 1)}", "", 1))
def wl_geo_run_two(spark, d):
    """The geographic start and four rounds inside its sizes, on two machines."""
    e = session.commit(e9(spark, d), name="edges")
    return _rows_of(spark, _run_two(spark, e, _geographic_two(spark, d, e), 4))


def _three_two(spark, d):
    e = session.commit(e9(spark, d), name="edges")
    g = _geographic_two(spark, d, e)
    return e, {"modulus": mod(spark, d, 2), "geographic": g, "propagated": _run_two(spark, e, g, 1).shard_map}


def _three_sql(tail: str) -> str:
    parts, _ = _history(f"{G9C}, {PLACED2}", 1)
    parts = parts.replace(f", {SYM.replace(' AS (', ' AS MATERIALIZED (', 1)}", "", 1)
    return f"WITH {parts}, m AS MATERIALIZED (SELECT 'modulus' AS system, c_custkey AS node, (c_custkey % 2)::INT AS shard FROM customer UNION ALL SELECT 'geographic', node, shard FROM m0 UNION ALL SELECT 'propagated', node, shard FROM m1) {tail}"


@query(_three_sql("SELECT a.system, a.shard AS si, b.shard AS sj, count(*)::BIGINT AS edges FROM sym JOIN m a ON a.node = src JOIN m b ON b.node = dst AND b.system = a.system GROUP BY ALL"))
def wl_matrices_two(spark, d):
    """Shard matrices of the three systems on two machines."""
    e, maps = _three_two(spark, d)
    return _union(metrics.matrix(e, m).select(F.lit(name).alias("system"), "si", "sj", "edges") for name, m in maps.items())


def _union(parts) -> DataFrame:
    out = None
    for p in parts:
        out = p if out is None else out.unionByName(p)
    return out


@query(_three_sql(", per AS (SELECT DISTINCT b.system, s.src AS node, b.shard AS machine FROM sym s JOIN m b ON b.node = s.dst), fan AS (SELECT m.system, m.node, count_if(per.machine <> m.shard)::BIGINT AS machines FROM m LEFT JOIN per USING (system, node) GROUP BY ALL) SELECT system, machines, count(*)::BIGINT AS queries FROM events JOIN fan ON node = user_id GROUP BY 1, 2"))
def wl_three_systems_two(spark, d):
    """Fan-out of one log under the three systems on two machines."""
    e, maps = _three_two(spark, d)
    sym, log = model.symmetric(e), W.log_of(spark, d)
    return _union(plan.histogram(plan.fanout(log, sym, m)).withColumn("system", F.lit(name)) for name, m in maps.items())


@query(_three_sql(""", pull AS (SELECT h.system, s.src AS node, h.shard AS home, f.shard AS machine, sum(16 + 8 * degree) AS bytes FROM sym s JOIN deg ON deg.node = s.dst JOIN m f ON f.node = s.dst JOIN m h ON h.node = s.src AND h.system = f.system WHERE h.shard <> f.shard GROUP BY ALL),
t AS (SELECT system, date_trunc('day', ts) AS b, bytes, unnest([home, machine]) AS machine FROM events JOIN pull ON node = user_id), per AS (SELECT system, b, machine, sum(bytes) AS bytes FROM t GROUP BY ALL)
SELECT system, (epoch(b) // 86400)::BIGINT AS day, sum(bytes)::DOUBLE / 2 AS mean_machine, max(bytes)::BIGINT AS max_machine FROM per GROUP BY 1, 2"""))
def wl_traffic_series_two(spark, d):
    """Traffic of the mean and the busiest machine, day by day, under the three systems on two machines."""
    e, maps = _three_two(spark, d)
    sym, deg, log = model.symmetric(e), model.degrees(e), W.log_of(spark, d)
    per = lambda m: traffic.series(traffic.traffic(log, traffic.node_pull(sym, deg, m)), 2)
    return _union(per(m).select(F.lit(name).alias("system"), F.floor(F.unix_timestamp("bucket") / 86400).alias("day"), "mean_machine", "max_machine") for name, m in maps.items())


@query(f"WITH {LOC}, p AS (SELECT node, city, ((node * 2654435761) % 4294967296) / 4294967296.0 AS u FROM loc) SELECT node, (CASE WHEN city % 2 = 1 THEN city % 4 WHEN u < 0.25 THEN city % 4 ELSE (city + 1) % 4 END)::INT AS shard FROM p")
def place_nodes(spark, d):
    """Odd cities whole, even ones split one to three."""
    located = geo.locate(table(spark, d, "customer"))
    c = located.select("city").distinct()
    part = lambda s, lo, hi: F.struct((F.col("city") + s).alias("t"), F.lit(lo).alias("lo"), F.lit(hi).alias("hi"))
    rows = F.when(F.col("city") % 2 == 1, F.array(part(0, 0.0, 1.0))).otherwise(F.array(part(0, 0.0, 0.25), part(1, 0.25, 1.0)))
    m = c.select("city", F.explode(rows).alias("p")).select("city", (F.col("p.t") % 4).cast("int").alias("shard"), (F.col("p.hi") - F.col("p.lo")).alias("frac"), F.col("p.lo").alias("cum_lo"), F.col("p.hi").alias("cum_hi"))
    return geo.place(located, m)


@query(G1C + f""", {_filled(4)}, n AS (SELECT node, city, row_number() OVER (PARTITION BY city ORDER BY node) AS p, count(*) OVER (PARTITION BY city) AS n FROM loc)
SELECT node, shard FROM n JOIN city_map USING (city) WHERE p > floor(cum_lo * n + 0.5) AND p <= floor((cum_lo + frac) * n + 0.5)""")
def place_nodes_exact(spark, d):
    """Four shards with exact quotas in each city."""
    located = geo.locate(table(spark, d, "customer"))
    return geo.place(located, geo.radial_fill(geo.cost(stats1(spark, d)), 4)[0], exact=True)


@query(G1C + "SELECT (city % 5)::INT AS shard, round(sum(cost), 6) AS cost, round(sum(cost) / ((SELECT sum(cost) FROM cost) / 5), 6) AS times_mean FROM cost GROUP BY 1")
def cost_balance(spark, d):
    stats = geo.cost(stats1(spark, d))
    m = stats.select("city", (F.col("city") % 5).cast("int").alias("shard"), F.lit(1.0).alias("frac"))
    return metrics.cost_balance(m, stats).select("shard", r6("cost").alias("cost"), r6("times_mean").alias("times_mean"))


def mains_by_nation(spark, d):
    located = geo.locate(table(spark, d, "customer")).withColumn("city", F.col("city"))
    cities = located.groupBy("city").agg(F.count(F.lit(1)).alias("pop"), F.min("lon").alias("lon"), F.min("region").alias("region"), F.min("country").alias("country"))
    return geo.main_cities(cities.select("city", F.col("country").alias("shard")), cities)


MAINS = f"{LOC}, c AS (SELECT city, min(country) AS vshard, count(*) AS pop, min(lon) AS lon, min(region) AS region FROM loc GROUP BY 1), mains AS (SELECT vshard, city, lon, region FROM (SELECT *, row_number() OVER (PARTITION BY vshard ORDER BY pop DESC, city) AS rk FROM c) WHERE rk = 1)"


@query(f"WITH {MAINS} SELECT vshard, ((row_number() OVER (ORDER BY lon, vshard) - 1) % 8)::INT AS machine FROM mains")
def deal_cyclic(spark, d):
    return geo.deal_cyclic(mains_by_nation(spark, d), 8)


@query(f"""WITH {MAINS}, o AS (SELECT count_if(region IN (0, 1)) AS a, count_if(region IN (2, 3)) AS b FROM mains), k AS (SELECT vshard, row_number() OVER (ORDER BY lon, vshard) AS k FROM mains WHERE region = 4),
r AS (SELECT vshard, lon, CASE WHEN region IN (0, 1) THEN 0 WHEN region IN (2, 3) THEN 1 WHEN a <= b THEN (CASE WHEN k <= b - a THEN 0 ELSE (k - (b - a) - 1) % 2 END) ELSE (CASE WHEN k <= a - b THEN 1 ELSE (k - (a - b) - 1) % 2 END) END AS rack FROM mains LEFT JOIN k USING (vshard), o)
SELECT vshard::INT AS vshard, (4 * rack + (row_number() OVER (PARTITION BY rack ORDER BY lon, vshard) - 1) % 4)::INT AS machine, rack::INT AS rack FROM r""")
def deal_blocks(spark, d):
    """Four regions keep to their rack, the fifth fills up the emptier one."""
    return geo.deal_blocks(mains_by_nation(spark, d), {0: [0, 1, 2, 3], 1: [4, 5, 6, 7]}, W.RACKS, W.BALANCE_REGION)


@query(f"WITH {G1}, {SYM}, {DEG}, {COST}, {_filled(4)}, now AS (SELECT city, pop * pop::DOUBLE AS cost FROM stats), per AS (SELECT shard, sum(frac * cost) AS cost FROM city_map JOIN now USING (city) GROUP BY 1) SELECT shard, round(cost, 4) AS cost, round(cost / (SELECT avg(cost) FROM per), 6) AS times_mean FROM per")
def geo_drift(spark, d):
    """What a map for four shards costs when large cities have become dearer."""
    stats = geo.cost(stats1(spark, d))
    now = stats.withColumn("cost", F.col("pop") * F.col("pop").cast("double"))
    return geo.drift(geo.radial_fill(stats, 4)[0], now).select("shard", F.round("cost", 4).alias("cost"), r6("times_mean").alias("times_mean"))


@query("WITH n AS (SELECT coalesce(c_nationkey::VARCHAR, '') AS country, date_trunc('day', ts) AS w, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1, 2), t AS (SELECT w, sum(n) AS n FROM n GROUP BY 1) SELECT country, count(*)::BIGINT AS buckets, max(n)::BIGINT AS peak, round(max(n) / avg(n), 6) AS peak_over_mean FROM n GROUP BY 1 UNION ALL SELECT 'whole', count(*)::BIGINT, max(n)::BIGINT, round(max(n) / avg(n), 6) FROM t")
def wl_volatility(spark, d):
    return W.wl_volatility(spark, d).withColumn("peak_over_mean", r6("peak_over_mean"))


# ---------------------------------------------------------------- traffic over time


def log_c(spark, d):
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("node"), "c_nationkey")
    return W.log_of(spark, d).join(c, "node")


@query("WITH n AS (SELECT c_nationkey, date_trunc('day', ts) AS w, count(*) AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY 1, 2) SELECT c_nationkey, count(*)::BIGINT AS buckets, max(n)::BIGINT AS peak, round(max(n) / avg(n), 6) AS peak_over_mean FROM n GROUP BY 1")
def traffic_volatility_country(spark, d):
    return analysis.volatility(log_c(spark, d), "c_nationkey", "1 day").withColumn("peak_over_mean", r6("peak_over_mean"))


@query("WITH n AS (SELECT date_trunc('hour', ts) AS w, count(*) AS n FROM events GROUP BY 1) SELECT count(*)::BIGINT AS buckets, max(n)::BIGINT AS peak, round(max(n) / avg(n), 6) AS peak_over_mean FROM n")
def traffic_volatility_site(spark, d):
    return analysis.volatility(W.log_of(spark, d), None, "1 hour").withColumn("peak_over_mean", r6("peak_over_mean"))


@query("SELECT (c_nationkey % 5)::INT AS region, c_nationkey AS country, grouping_id(c_nationkey % 5, c_nationkey)::BIGINT AS level, count(*)::BIGINT AS queries FROM events JOIN customer ON c_custkey = user_id GROUP BY ROLLUP (c_nationkey % 5, c_nationkey)")
def traffic_rollup(spark, d):
    met = log_c(spark, d).select((F.col("c_nationkey") % 5).cast("int").alias("region"), F.col("c_nationkey").alias("country"))
    return met.rollup("region", "country").agg(F.grouping_id().alias("level"), F.count(F.lit(1)).alias("queries"))


# ---------------------------------------------------------------- serving

FAN = "per AS (SELECT s.src AS node, b.shard AS machine FROM sym s JOIN m b ON b.node = s.dst GROUP BY 1, 2), fan AS (SELECT m.node, count(per.machine)::BIGINT AS machines, count_if(per.machine <> m.shard)::BIGINT AS nonlocal FROM m LEFT JOIN per USING (node) GROUP BY 1)"
QFAN = f"{FAN}, q AS (SELECT event_id AS query_id, fan.node, machines, nonlocal FROM events JOIN fan ON fan.node = user_id)"


@query(f"WITH {G9}, {SYM}, {MOD(8)}, {QFAN} SELECT query_id, node, machines, nonlocal FROM q")
def fanout_mod(spark, d):
    return plan.fanout(W.log_of(spark, d), sym9(spark, d), mod(spark, d, 8))


@query(f"WITH {G9}, {SYM}, {NATION()}, {QFAN} SELECT query_id, node, machines, nonlocal FROM q")
def fanout_nation(spark, d):
    return plan.fanout(W.log_of(spark, d), sym9(spark, d), nation(spark, d))


@query(f"WITH {G9}, {SYM}, {MOD(8)}, {QFAN}, h AS (SELECT nonlocal, count(*) AS n FROM q GROUP BY 1) SELECT count(*)::BIGINT AS queries, round(avg(nonlocal), 6) AS mean, quantile_disc(nonlocal, 0.5)::BIGINT AS median, (SELECT nonlocal FROM h ORDER BY n DESC, nonlocal LIMIT 1)::BIGINT AS mode FROM q")
def fanout_median_mode(spark, d):
    return plan.summary(plan.fanout(W.log_of(spark, d), sym9(spark, d), mod(spark, d, 8))).withColumn("mean", r6("mean"))


@query(f"WITH {G9}, {SYM}, {NATION()}, {QFAN} SELECT nonlocal AS machines, count(*)::BIGINT AS queries FROM q GROUP BY 1")
def fanout_histogram(spark, d):
    return plan.histogram(plan.fanout(W.log_of(spark, d), sym9(spark, d), nation(spark, d)))


@query(f"WITH {G9}, {SYM}, {MOD(8)} SELECT event_id AS query_id, h.shard AS home, b.shard AS machine, count(*)::BIGINT AS n_lists FROM events JOIN m h ON h.node = user_id JOIN sym ON src = user_id JOIN m b ON b.node = dst GROUP BY 1, 2, 3")
def query_plan(spark, d):
    return plan.plan(W.log_of(spark, d), sym9(spark, d), mod(spark, d, 8))


@query(f"WITH {G9}, {SYM}, {DEG} SELECT degree::INT AS d, round(1 - pow(1 - 1 / 78.0, degree), 6) AS p, round(78 * (1 - pow(1 - 1 / 78.0, degree)), 6) AS mean FROM (SELECT DISTINCT degree FROM deg)")
def hit_probability(spark, d):
    """For each degree of the graph."""
    p = occupancy.hit_prob(78.0, F.col("d"))
    return model.degree_histogram(e9(spark, d)).select(F.col("degree").cast("int").alias("d")).select("d", r6(p).alias("p"), r6(78 * p).alias("mean"))


def OCC(m: int, top: str, nonlocal_: bool) -> str:
    room = f"({m} - 1 - k)" if nonlocal_ else f"({m} - k)"
    return f"""occ(d, k, p) AS (SELECT 0, 0, 1.0::DOUBLE UNION ALL SELECT d + 1, k, sum(p) FROM (
  SELECT d, k, p * (1 - greatest({room}, 0) / {m}.0) AS p FROM occ WHERE d < {top} UNION ALL SELECT d, k + 1, p * greatest({room}, 0) / {m}.0 FROM occ WHERE d < {top}) WHERE p > 0 GROUP BY d, k)"""


def _occurring(law, sizes: DataFrame) -> DataFrame:
    """The law of draws, law(most), for the numbers of draws (d) that occur."""
    sizes = session.commit(sizes, name="draws")
    return law(sizes.agg(F.max("d")).first()[0] or 0).join(sizes, "d").select("d", "k", F.round("p", 9).alias("p"))


@query(f"WITH RECURSIVE {G9}, {SYM}, {DEG}, {OCC(8, '(SELECT max(degree) FROM deg)', False)} SELECT d::INT AS d, k::INT AS k, round(p, 9) AS p FROM occ WHERE d IN (SELECT degree FROM deg)")
def occupancy_exact(spark, d):
    """For each degree of the graph."""
    return _occurring(lambda top: occupancy.exact(spark, 8, top), model.degree_histogram(e9(spark, d)).select(F.col("degree").cast("int").alias("d")))


def _mixture(weights: str) -> str:
    return f"WITH RECURSIVE {G9}, {SYM}, {DEG}, law AS ({weights}), {OCC(8, '(SELECT max(degree) FROM law)', True)} SELECT k::INT AS k, round(sum(p * weight) / (SELECT sum(weight) FROM law), 6) AS p FROM occ JOIN law ON d = degree GROUP BY k"


@query(_mixture("SELECT degree, count(*) AS weight FROM deg GROUP BY 1"))
def occupancy_mixture_node(spark, d):
    w = model.degree_histogram(e9(spark, d)).select("degree", F.col("nodes").alias("weight"))
    return occupancy.modulus_fanout(w, 8).select("k", r6("p").alias("p"))


@query(_mixture("SELECT degree, count(*) AS weight FROM events JOIN deg ON node = user_id GROUP BY 1"))
def occupancy_mixture_query(spark, d):
    w = W.log_of(spark, d).join(model.degrees(e9(spark, d)), "node").groupBy("degree").agg(F.count(F.lit(1)).alias("weight"))
    return occupancy.modulus_fanout(w, 8).select("k", r6("p").alias("p"))


@query("""WITH d AS (SELECT d, trial, i, ((trial * 31 + d) * 31 + i) % 2147483648 AS x FROM (SELECT unnest([5, 12, 30]) AS d), (SELECT c_custkey AS trial FROM customer), range(1, 31) r(i) WHERE i <= d), h AS (SELECT DISTINCT d, trial, ((((((x * 2654435761) % 4294967296) // 7) * 2654435761) % 4294967296) // 65536) % 8 AS machine FROM d), k AS (SELECT d, trial, count(*) AS k FROM h GROUP BY ALL)
SELECT d::INT AS d, k::BIGINT AS k, round(count(*) / (SELECT count(*) FROM customer), 6) AS share FROM k GROUP BY 1, 2""")
def occupancy_simulated(spark, d):
    """Each customer draws three times."""
    return occupancy.simulate(nodes9(spark, d), 8, [5, 12, 30]).withColumn("share", r6("share"))


LINES_OF = "n AS (SELECT DISTINCT count(*) AS lines FROM lineitem GROUP BY l_orderkey)"


@query(f"WITH RECURSIVE {LINES_OF}, {OCC(8, '(SELECT max(lines) FROM n)', False)} SELECT d::INT AS d, k::INT AS k, round(p, 9) AS p FROM occ WHERE d IN (SELECT lines FROM n)")
def occupancy_recursive(spark, d):
    """For each number of lines of an order."""
    lines = table(spark, d, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).cast("int").alias("d")).select("d").distinct()
    return _occurring(lambda top: occupancy.recursive(spark, 8, top), lines)


@query(f"WITH RECURSIVE {G9}, {SYM}, {DEG}, {MOD(8)}, {QFAN}, law AS (SELECT degree, count(*) AS weight FROM events JOIN deg ON node = user_id GROUP BY 1), {OCC(8, '(SELECT max(degree) FROM law)', True)}, p AS (SELECT k, sum(p * weight) / (SELECT sum(weight) FROM law) AS p FROM occ JOIN law ON d = degree GROUP BY k), o AS (SELECT nonlocal AS k, count(*) / (SELECT count(*) FROM q) AS o FROM q GROUP BY 1) SELECT round(sum(abs(coalesce(p, 0) - coalesce(o, 0))) / 2, 6) AS distance FROM p FULL JOIN o USING (k)")
def wl_law_distance(spark, d):
    """Total variation between the measured fan-out under modulus and the law of random draws."""
    log, e = W.log_of(spark, d), e9(spark, d)
    weights = log.join(model.degrees(e), "node").groupBy("degree").agg(F.count(F.lit(1)).alias("weight"))
    fan = plan.histogram(plan.fanout(log, model.symmetric(e), mod(spark, d, 8)))
    return occupancy.distance(fan, occupancy.modulus_fanout(weights, 8)).withColumn("distance", r6("distance"))


PULL = "pull AS (SELECT s.src AS node, h.shard AS home, f.shard AS machine, sum(16 + 8 * degree)::BIGINT AS bytes FROM sym s JOIN deg ON deg.node = s.dst JOIN m f ON f.node = s.dst JOIN m h ON h.node = s.src WHERE h.shard <> f.shard GROUP BY 1, 2, 3)"


@query(f"WITH {G9}, {SYM}, {DEG}, {NATION()}, {PULL}, t AS (SELECT date_trunc('day', ts) AS b, bytes, unnest([home, machine]) AS machine FROM events JOIN pull ON node = user_id) SELECT (epoch(b) // 86400)::BIGINT AS day, machine, sum(bytes)::BIGINT AS bytes FROM t GROUP BY 1, 2")
def network_traffic_daily(spark, d):
    e = e9(spark, d)
    t = traffic.traffic(W.log_of(spark, d), traffic.node_pull(model.symmetric(e), model.degrees(e), nation(spark, d)))
    return t.select(F.floor(F.unix_timestamp("bucket") / 86400).alias("day"), "machine", "bytes")


@query(f"WITH {G9}, {SYM}, {DEG}, {NATION()} SELECT shard, sum(16 + 8 * coalesce(degree, 0))::BIGINT AS lists, (36 * (SELECT count(*) FROM customer) + sum(16 + 8 * coalesce(degree, 0)))::BIGINT AS bytes FROM m LEFT JOIN deg USING (node) GROUP BY 1")
def machine_memory(spark, d):
    n = nodes9(spark, d).count()
    return traffic.memory(nation(spark, d), model.degrees(e9(spark, d)), n).select("shard", "lists", "bytes")


@query(f"WITH {NATION()}, n AS (SELECT shard, date_trunc('day', ts) AS w, count(*) AS n FROM events JOIN m ON node = user_id GROUP BY 1, 2), p AS (SELECT shard, sum(n) AS queries, max(n) / avg(n) AS peak FROM n GROUP BY 1) SELECT shard, queries::DOUBLE AS queries, round(queries / (SELECT avg(queries) FROM p), 6) AS times_mean, round(peak, 6) AS peak_over_mean FROM p")
def machine_load(spark, d):
    return analysis.machine_load(W.log_of(spark, d), nation(spark, d)).withColumns({"times_mean": r6("times_mean"), "peak_over_mean": r6("peak_over_mean")})


@query(f"WITH {G9}, {SYM}, {MOD(8)}, {QFAN} SELECT query_id, round(5.5 + 10 * coalesce(list_sum(list_transform(range(1, nonlocal + 1), lambda k: 1.0::DOUBLE / k)), 0), 6) AS ms FROM q")
def latency_model(spark, d):
    return latency.model(plan.fanout(W.log_of(spark, d), sym9(spark, d), mod(spark, d, 8))).select("query_id", r6("ms").alias("ms"))


FOF = "fof AS (SELECT a.src AS u, b.dst AS w, count(*)::BIGINT AS common FROM sym a JOIN sym b ON a.dst = b.src WHERE a.src <> b.dst AND NOT EXISTS (SELECT 1 FROM sym n WHERE n.src = a.src AND n.dst = b.dst) GROUP BY 1, 2)"
FEAT = "aa AS (SELECT a.src AS u, b.dst AS w, sum(1 / ln(greatest(deg.degree, 2))) AS adamic_adar FROM sym a JOIN sym b ON a.dst = b.src JOIN deg ON deg.node = a.dst GROUP BY 1, 2), feat AS (SELECT fof.*, adamic_adar, common / (x.degree + y.degree - common) AS jaccard, x.degree * y.degree AS preferential FROM fof JOIN aa USING (u, w) JOIN deg x ON x.node = u JOIN deg y ON y.node = w)"
WF = f"WITH {G9}, {SYM}, {DEG}, {FOF}, {FEAT} "


def fof9(spark, d, degrees=False):
    e = session.commit(e9(spark, d), name="edges")
    deg = model.degrees(e)
    return fof.fof(nodes9(spark, d), model.symmetric(e), deg if degrees else None), model.symmetric(e), deg


@query(WF + "SELECT u, w, common FROM fof")
def fof_candidates(spark, d):
    return fof9(spark, d)[0]


@query(WF + "SELECT u, w, common, round(adamic_adar, 6) AS adamic_adar, round(jaccard, 6) AS jaccard, preferential::BIGINT AS preferential FROM feat")
def fof_features(spark, d):
    pairs, _, deg = fof9(spark, d, True)
    return fof.features(pairs, deg).select("u", "w", "common", r6("adamic_adar").alias("adamic_adar"), r6("jaccard").alias("jaccard"), "preferential")


@query(WF + "SELECT u, w, common, x.c_nationkey AS u_nation, x.c_mktsegment AS u_segment, y.c_nationkey AS w_nation, y.c_mktsegment AS w_segment FROM fof JOIN customer x ON x.c_custkey = u JOIN customer y ON y.c_custkey = w")
def fof_profiles(spark, d):
    """Candidates with the profiles of both ends."""
    pairs, _, deg = fof9(spark, d, True)
    who = table(spark, d, "customer").select(F.col("c_custkey").alias("node"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))
    return fof.features(pairs, deg, profiles=who).select("u", "w", "common", "u_nation", "u_segment", "w_nation", "w_segment")


@query(f"WITH {G1}, {SYM}, {DEG}, {FOF}, {FEAT}, s AS (SELECT u, w, common, round(common + 2 * adamic_adar + 4 * jaccard + 0.25 * (u % 8 = w % 8)::INT, 9) AS score FROM feat WHERE u IN (SELECT user_id FROM events)), p AS (SELECT *, row_number() OVER (PARTITION BY u ORDER BY score DESC, w)::INT AS place FROM s) SELECT u, w, common, round(score, 6) AS score, place FROM p WHERE place <= 100")
def wl_suggestions(spark, d):
    """The hundred best suggestions of each user of the log."""
    return W.wl_suggestions(spark, d).withColumn("score", r6(F.round("score", 9)))


@query(WF + "SELECT u, w, place FROM (SELECT u, w, row_number() OVER (PARTITION BY u ORDER BY common DESC, w)::INT AS place FROM fof) WHERE place <= 100")
def fof_top_k(spark, d):
    return fof.top_k(fof.rank(fof9(spark, d)[0], {"common": 1.0}), 100).select("u", "w", "place")


@query(f"WITH {NATION()} SELECT event_id AS query_id, node, shard AS home FROM events JOIN m ON node = user_id")
def route_queries(spark, d):
    return plan.route(W.log_of(spark, d), nation(spark, d)).select("query_id", "node", "home")


@query("SELECT DISTINCT user_id AS node FROM events WHERE user_id NOT IN (SELECT user_id FROM events WHERE ts > TIMESTAMP '2024-01-30 00:00:00' - INTERVAL 12 HOUR)")
def stale_users(spark, d):
    log = W.log_of(spark, d)
    return fof.stale(log.select("node").distinct(), log.select("node", F.col("ts").alias("made")), "2024-01-30 00:00:00", "12 HOURS")


@query(f"""WITH {NATION(8, 'n')}, v AS (SELECT node, shard, TIMESTAMP '2024-01-01' AS f FROM n UNION ALL SELECT node, ((shard + 1) % 8)::INT, TIMESTAMP '2024-01-15' FROM n WHERE node % 2 = 0)
SELECT event_id AS query_id, user_id AS node, arg_max(shard, f) AS shard FROM events JOIN v ON node = user_id AND f <= ts GROUP BY 1, 2""")
def asof_shards(spark, d):
    n = nation(spark, d)
    old = n.select("node", "shard", F.lit("2024-01-01").cast("timestamp").alias("valid_from"))
    new = n.where("node % 2 = 0").select("node", ((F.col("shard") + 1) % 8).cast("int").alias("shard"), F.lit("2024-01-15").cast("timestamp").alias("valid_from"))
    return plan.asof_map(W.log_of(spark, d), old.union(new)).select("query_id", "node", "shard")


# ---------------------------------------------------------------- streams: run until their input is used up


def _drain(df: DataFrame, mode: str) -> DataFrame:
    """The stream's rows, in files of the shared folder: those of all batches, or in complete mode those of the last."""
    spark = df.sparkSession
    where = f"{session.scratch(spark)}/s{uuid.uuid4().hex}"
    parts: list[str] = []

    def keep(batch: DataFrame, batch_id: int) -> None:
        path = f"{where}/rows/batch={batch_id}"
        batch.write.mode("overwrite").parquet(path)
        if path not in parts:
            parts.append(path)

    sinks.start(df, "foreachBatch", f"{where}/log", mode=mode, batch=keep, clear=False).awaitTermination()
    kept = parts if mode == "append" else parts[-1:]
    return spark.read.schema(df.schema).parquet(*kept) if kept else spark.createDataFrame([], df.schema)


def live(spark, d):
    """All events that are there, in one batch: files come in no order of time, so a watermark between them would drop rows."""
    e = stream_events(spark, f"{d}/events*.parquet", max_files=None)
    return e.select(F.col("event_id").alias("query_id"), "event_id", "ts", F.col("user_id").alias("node"))


EPOCH = "epoch({})::BIGINT AS start"


def _start(df: DataFrame) -> DataFrame:
    return df.withColumn("start", F.unix_timestamp("start"))


@query(f"WITH {G9}, {SYM}, {NATION()}, {FAN} SELECT {EPOCH.format(chr(100) + 'ate_trunc(' + repr('hour') + ', ts)')}, count(*)::BIGINT AS queries, sum(machines)::BIGINT AS machines, sum(nonlocal)::BIGINT AS nonlocal FROM events JOIN fan ON node = user_id GROUP BY 1")
def stream_fanout_tumbling(spark, d):
    fan = session.commit(plan.node_fanout(sym9(spark, d), nation(spark, d)), name="fan")
    return _start(_drain(stream.fanout(live(spark, d), fan), "complete"))


@query("WITH w AS (SELECT c_custkey AS node, 1 + c_custkey % 7 AS bytes FROM customer) SELECT (epoch(date_trunc('hour', ts)) - 3600 * k)::BIGINT AS start, count(*)::BIGINT AS queries, sum(bytes)::BIGINT AS bytes FROM events JOIN w ON node = user_id, range(2) t(k) GROUP BY 1")
def stream_sliding(spark, d):
    per = session.commit(nodes9(spark, d).select("node", (1 + F.col("node") % 7).alias("bytes")), name="bytes")
    return _start(_drain(stream.traffic(live(spark, d), per), "complete"))


@query("WITH o AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER q < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW q AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts, new ROWS UNBOUNDED PRECEDING) AS k FROM o) SELECT user_id AS node, floor(epoch(min(ts)))::BIGINT AS start, count(*)::BIGINT AS n FROM g GROUP BY user_id, k")
def stream_session(spark, d):
    return _start(_drain(stream.sessions(live(spark, d), "6 hours"), "complete").select("node", "start", "n"))


@query("SELECT event_id, user_id AS node, (user_id % 4)::INT AS shard FROM events")
def stream_place_new(spark, d):
    """Arrivals whose city is their id's remainder, placed by a static city map."""
    m = spark.range(10).select(F.col("id").cast("int").alias("city"), F.lit(0.0).alias("cum_lo"), F.lit(1.0).alias("cum_hi"), F.lit(0).alias("shard")).drop("shard")
    m = session.commit(spark.range(20).select(F.col("id").cast("int").alias("city"), (F.col("id") % 4).cast("int").alias("shard"), F.lit(0.0).alias("cum_lo"), F.lit(1.0).alias("cum_hi")), name="cities")
    arrivals = live(spark, d).select("event_id", "node", F.pmod("node", F.lit(20)).cast("int").alias("city"))
    return _drain(geo.place_new(arrivals, m), "append").select("event_id", "node", "shard")


@query("SELECT event_id FROM events")
def stream_dedup(spark, d):
    """Every event twice in the stream, once in the result."""
    twice = live(spark, d).withColumn("k", F.explode(F.array(F.lit(1), F.lit(2))))
    return _drain(stream.dedup(twice.select("event_id", "ts")), "append").select("event_id")


@query("SELECT DISTINCT user_id AS node, 1::BIGINT AS made FROM events")
def stream_regenerate(spark, d):
    """With a life of 400 days, one regeneration for each node."""
    return _drain(stream.regenerate(live(spark, d), 400 * 86400), "append").groupBy("node").agg(F.count(F.lit(1)).alias("made"))


# ---------------------------------------------------------------- SQL front door


@query("SELECT c_custkey AS node, (c_custkey % 8)::INT AS shard FROM customer")
def sql_shard_of(spark, d):
    sqlapi.register(spark)
    nodes9(spark, d).createOrReplaceTempView("shardloom_nodes")
    return spark.sql("SELECT node, shard_of(node, 8L) AS shard FROM shardloom_nodes")


@query(Q4 + f", {LINES} SELECT slope, b::DOUBLE AS intercept, x_to FROM lines")
def sql_ladder_lines(spark, d):
    sqlapi.register(spark)
    queues.histogram(wishes4(spark, d)).createOrReplaceTempView("shardloom_hist")
    return spark.sql("SELECT * FROM ladder_lines(TABLE(shardloom_hist) PARTITION BY (i, j))")


@query(f"WITH {G9}, {NATION()} SELECT count(*)::BIGINT AS edges, round(avg((a.shard = b.shard)::INT), 6) AS locality FROM edges JOIN m a ON a.node = src JOIN m b ON b.node = dst WHERE src < 50")
def sql_locality_between(spark, d):
    sqlapi.views(e9(spark, d), nation(spark, d))
    return sqlapi.locality_between(spark, 0, 50).withColumn("locality", r6("locality"))


# ---------------------------------------------------------------- operators


@query(f"WITH {LOC}, c AS (SELECT DISTINCT city, lat, lon FROM loc) SELECT a.city AS a, b.city AS b, round({KM.format(a='a', b='b')}, 4) AS km FROM c a, c b")
def rel_distance_matrix(spark, d):
    c = geo.locate(table(spark, d, "customer")).select("city", "lat", "lon").distinct()
    return operators.distance_matrix(c).withColumn("km", F.round("km", 4))


@query(WF + ", r AS (SELECT u, w, common, row_number() OVER (PARTITION BY u ORDER BY common DESC, w) AS p FROM fof) SELECT u AS node, w, common AS score FROM r WHERE p <= 3")
def rel_lateral_best(spark, d):
    scored = session.commit(fof9(spark, d)[0].select("u", "w", F.col("common").alias("score")), name="scored")
    return operators.nearest(nodes9(spark, d), scored, 3)


CUBE = "SELECT (c_nationkey % 5)::INT AS region, event_type, count(*)::BIGINT AS n FROM events JOIN customer ON c_custkey = user_id GROUP BY "


def _typed(spark, d):
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), (F.col("c_nationkey") % 5).cast("int").alias("region"))
    return read_events(spark, d).join(c, "user_id").select("region", "event_type", F.lit(1).alias("n"))


@query(CUBE.replace("count(*)", "grouping_id(c_nationkey % 5, event_type)::BIGINT AS level, count(*)") + "CUBE (c_nationkey % 5, event_type)")
def rel_traffic_cube(spark, d):
    return operators.traffic_cube(_typed(spark, d), ["region", "event_type"], "n")


@query(CUBE + "GROUPING SETS ((c_nationkey % 5), (event_type), ())")
def rel_grouping_sets(spark, d):
    return operators.traffic_sets(_typed(spark, d), "region", "event_type", "n")


@query(f"WITH {G9}, {SYM}, {MOD(4)}, {MATRIX} SELECT si, sj, edges FROM matrix")
def rel_unpivot_matrix(spark, d):
    return operators.long_matrix(metrics.matrix(e9(spark, d), mod(spark, d), wide=[0, 1, 2, 3]))


@query(Q4 + "SELECT node, i, j, gain, rank() OVER q::INT AS rank, dense_rank() OVER q::INT AS dense_rank, ntile(4) OVER (PARTITION BY i, j ORDER BY gain DESC, node)::INT AS tile, round(percent_rank() OVER q, 6) AS percent_rank, round(cume_dist() OVER q, 6) AS cume_dist FROM w WINDOW q AS (PARTITION BY i, j ORDER BY gain DESC)")
def rel_queue_ranks(spark, d):
    return operators.queue_ranks(wishes4(spark, d)).withColumns({"percent_rank": r6("percent_rank"), "cume_dist": r6("cume_dist")})


@query("WITH t AS (SELECT user_id % 8 AS machine, date_trunc('hour', ts) AS bucket, sum(1 + user_id % 7) AS bytes FROM events GROUP BY 1, 2) SELECT machine::BIGINT AS machine, epoch(bucket)::BIGINT AS bucket, bytes::BIGINT AS bytes, round(avg(bytes) OVER (PARTITION BY machine ORDER BY bucket ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS around, round(avg(bytes) OVER (PARTITION BY machine ORDER BY bucket RANGE BETWEEN INTERVAL 2 HOUR PRECEDING AND CURRENT ROW), 6) AS recent FROM t")
def rel_smoothed_traffic(spark, d):
    t = read_events(spark, d).groupBy((F.col("user_id") % 8).alias("machine"), F.date_trunc("hour", "ts").alias("bucket")).agg(F.sum(1 + F.col("user_id") % 7).alias("bytes"))
    return operators.smoothed(t).select("machine", F.col("bucket").cast("long").alias("bucket"), "bytes", r6("around").alias("around"), r6("recent").alias("recent"))


@query(f"WITH {G9}, {SYM}, {DEG} SELECT node, degree FROM deg ORDER BY degree DESC, node LIMIT 20 OFFSET 40")
def rel_page_of_hubs(spark, d):
    return operators.page(model.degrees(e9(spark, d)), [F.desc("degree"), "node"], 20, 2)


@query(f"WITH {MOD(8, 'a')}, {NATION(8, 'b')} SELECT * FROM (SELECT * FROM b EXCEPT ALL SELECT * FROM a)")
def rel_moved_sets(spark, d):
    return metrics.moved_sets(mod(spark, d, 8), nation(spark, d))


@query(f"WITH {MOD(8, 'a')}, {NATION(8, 'b')} SELECT * FROM (SELECT * FROM a INTERSECT SELECT * FROM b)")
def rel_stayed_sets(spark, d):
    return mod(spark, d, 8).intersect(nation(spark, d))


@query(WF + "SELECT u, w, common FROM fof")
def rel_common_by_lists(spark, d):
    pairs, sym, _ = fof9(spark, d)
    return operators.common_neighbours(pairs.select("u", "w"), model.adjacency(sym))


@query(f"WITH {G9}, {SYM}, {MOD(4)}, {VOTES()} SELECT node, shard, votes FROM b")
def rel_compact_ballots(spark, d):
    return operators.spread(operators.compact(ballots.tally(sym9(spark, d), mod(spark, d))))


@query("SELECT json_extract_string(props, '$.k')::BIGINT AS value, count(*)::BIGINT AS n, '{\"first\":' || min(event_id) || '}' AS sample FROM events GROUP BY 1")
def rel_events_by_property(spark, d):
    return operators.by_property(read_events(spark, d), "k")


@query(f"WITH {G9}, {SYM}, {NATION()} SELECT m.shard, true AS close FROM m GROUP BY 1")
def rel_sketched_fanout(spark, d):
    """Sketches are within a tenth of the exact count."""
    sym, m = sym9(spark, d), nation(spark, d)
    exact = sym.join(m.select(F.col("node").alias("src"), "shard"), "src").groupBy("shard").agg(F.count_distinct("dst").alias("n"))
    return operators.sketched_fanout(sym, m).join(exact, "shard").select("shard", (F.abs(F.col("neighbours") - F.col("n")) <= 0.1 * F.col("n")).alias("close"))


@query(f"WITH {G9}, {SYM}, {MOD(8)}, {QFAN}, h AS (SELECT nonlocal, count(*) AS n FROM q GROUP BY 1) SELECT quantile_cont(nonlocal, 0.5)::DOUBLE AS median, (SELECT nonlocal FROM h ORDER BY n DESC, nonlocal LIMIT 1)::BIGINT AS mode FROM q")
def rel_fanout_statistics(spark, d):
    return operators.statistics(plan.fanout(W.log_of(spark, d), sym9(spark, d), mod(spark, d, 8))).select("median", "mode")


@query(Q4 + "SELECT node, i, j, gain FROM w")
def rel_join_strategies(spark, d):
    """Wishes are the same whichever way the map is joined."""
    m, sym = mod(spark, d), sym9(spark, d)
    far = m.select(F.col("node").alias("dst"), "shard")
    out = None
    for s in ("merge", "shuffle_hash", "broadcast"):
        b = operators.join(sym, far, "dst", strategy=s).groupBy(F.col("src").alias("node"), "shard").agg(F.count(F.lit(1)).alias("votes"))
        w = preference.wishes(b, m)
        out = w if out is None else out.intersect(w)
    return out


# ---------------------------------------------------------------- sources, sinks, layout, samples


def _fresh(spark, name: str) -> str:
    return f"{session.scratch(spark)}/{name}-{uuid.uuid4().hex}"


@query(f"WITH {G9} SELECT src, dst FROM edges")
def source_edge_list(spark, d):
    """The graph written as text and read as an edge list."""
    where = _fresh(spark, "text")
    e9(spark, d).write.option("sep", "\t").csv(where)
    return sources.edge_list(spark, where, directed=False)


@query("WITH v AS (SELECT 1 AS round, (c_custkey % 8)::INT AS shard FROM customer UNION ALL SELECT 2, (c_nationkey % 8)::INT FROM customer) SELECT round, shard, count(*)::BIGINT AS size FROM v GROUP BY 1, 2")
def sink_versions(spark, d):
    """Two versions of a map, committed and read together."""
    where = _fresh(spark, "maps")
    sinks.commit_map(mod(spark, d, 8), where, 1)
    sinks.commit_map(nation(spark, d), where, 2)
    return layout.versions(spark, where).groupBy("round", "shard").agg(F.count(F.lit(1)).alias("size"))


@query("SELECT c_custkey AS node, (c_custkey % 8)::INT AS before, (c_nationkey % 8)::INT AS after, 'moved' AS change FROM customer WHERE c_custkey % 8 <> c_nationkey % 8")
def map_diff(spark, d):
    """What a rollback would undo: the changes between two committed maps."""
    where = _fresh(spark, "maps")
    a, b = sinks.commit_map(mod(spark, d, 8), where, 1), sinks.commit_map(nation(spark, d), where, 2)
    return layout.diff(layout.rollback(spark, where, 1, 3), b) if a.count() else layout.diff(a, b)


@query(f"WITH {G9}, {SYM}, {MOD(4)}, {VOTES()} SELECT node, shard, votes FROM b")
def sink_bucketed(spark, d):
    """Ballots from adjacency and a map stored in tables bucketed alike; the tables go afterwards."""
    names = [f"shardloom_{x}_{uuid.uuid4().hex}" for x in ("adj", "map")]
    sinks.save_adjacency(model.adjacency(sym9(spark, d)), names[0], 4)
    sinks.save_map(mod(spark, d), names[1], 4)
    out = session.commit(ballots.tally_push(spark.table(names[0]), spark.table(names[1])), name="ballots")
    for n in names:
        spark.sql(f"DROP TABLE {n}")
    return out


@query(f"WITH {G9}, {SYM}, {NATION()}, {MATRIX} SELECT si, sj, edges, round(log10(edges), 6) AS log10_edges FROM matrix")
def sink_export(spark, d):
    """The report of a shard matrix, written as CSV and read back."""
    where = _fresh(spark, "export")
    sinks.export(sinks.report(metrics.matrix(e9(spark, d), nation(spark, d))), where)
    return spark.read.csv(where, header=True, schema="si int, sj int, edges long, log10_edges double").withColumn("log10_edges", r6("log10_edges"))


@query(f"WITH {G9}, {NATION()}, e AS (SELECT a.shard AS si, b.shard AS sj FROM edges JOIN m a ON a.node = src JOIN m b ON b.node = dst) SELECT si AS shard, count_if(si = sj)::BIGINT AS inside, count_if(si <> sj)::BIGINT AS cut FROM e GROUP BY 1")
def layout_shards(spark, d):
    """Local and cut edges of each shard, from the graph as it is stored."""
    where = _fresh(spark, "layout")
    layout.write_sharded(e9(spark, d), nation(spark, d), where)
    per = lambda part: spark.read.parquet(f"{where}/{part}").groupBy("shard").agg(F.count(F.lit(1)).alias(part))
    both = per("local").join(per("cut"), "shard", "full")
    return both.select("shard", F.coalesce("local", F.lit(0)).alias("inside"), F.coalesce("cut", F.lit(0)).alias("cut"))


@query(f"WITH {G9}, {NATION()} SELECT src, dst FROM edges JOIN m a ON a.node = src JOIN m b ON b.node = dst WHERE a.shard <> b.shard")
def filter_cut_edges(spark, d):
    return model.filter_edges(e9(spark, d), nation(spark, d), "cut")


DRAW = f"(({HASH} // 1024) % 1000)"


@query(f"SELECT c_custkey AS node FROM customer WHERE {DRAW} < 300")
def sample_nodes(spark, d):
    """Three tenths of the nodes, the same on every run."""
    return model.sample_nodes(nodes9(spark, d), 300)


@query(f"SELECT c_custkey AS node, c_mktsegment AS segment FROM customer WHERE {DRAW} < CASE c_mktsegment WHEN 'BUILDING' THEN 500 WHEN 'MACHINERY' THEN 100 ELSE 0 END")
def sample_strata(spark, d):
    rows = table(spark, d, "customer").select(F.col("c_custkey").alias("node"), F.col("c_mktsegment").alias("segment"))
    return model.sample_strata(rows, "segment", {"BUILDING": 500, "MACHINERY": 100})


@query("SELECT event_id AS query_id, 1000.0 * (event_id % 20) AS ms FROM events WHERE event_id % 20 <= 10".replace("1000.0 *", "1000::DOUBLE *"))
def stream_match(spark, d):
    """Queries and their replies, which come after 0 to 19 seconds, within 10 seconds."""
    replies = live(spark, d).select("query_id", (F.col("ts") + F.make_dt_interval(secs=(F.col("query_id") % 20).cast("decimal(18,6)"))).alias("ts"))
    return _drain(stream.match(live(spark, d), replies, "10 seconds"), "append").select("query_id", "ms")


@query(f"WITH {G9} SELECT count(*)::BIGINT AS result, true AS measured FROM edges")
def job_cost(spark, d):
    """A count, with the seconds, stages and tasks that it took."""
    e = e9(spark, d)
    c = metrics.job_cost(spark, lambda: e.count())
    return spark.createDataFrame([(c["result"], c["seconds"] > 0 and c["stages"] > 0 and c["tasks"] >= c["stages"])], "result long, measured boolean")


@query("WITH e AS (SELECT a.label AS x, b.label AS y, list_inner_product(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) / sqrt(list_inner_product(a.embedding::DOUBLE[], a.embedding::DOUBLE[]) * list_inner_product(b.embedding::DOUBLE[], b.embedding::DOUBLE[])) AS c FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1) SELECT x = y AS same_label, count(*)::BIGINT AS pairs, round(avg(c), 6) AS mean_cosine FROM e GROUP BY 1")
def vector_dot(spark, d):
    return W.vector_dot(spark, d).withColumn("mean_cosine", r6("mean_cosine"))


def _workload(name, f):
    def run(spark: SparkSession, d: str) -> DataFrame:
        return f(spark, d)

    run.__name__ = name
    QUERIES[name] = run


# Eight machines: beyond SQL, whose form on two machines is wl_*_two above; times; and the sweep over the number of shards.
for _name in ("wl_geo_run", "wl_random_run", "wl_restraint", "wl_matrices", "wl_shard_sweep", "wl_utility_curve", "wl_city_shards", "wl_three_systems", "wl_serving_cost", "wl_pass_ratio", "wl_stress"):
    _workload(_name, W.WORKLOADS[_name])


def flagship(spark: SparkSession, d: str, n: int = 4) -> DataFrame:
    """One round of size-bounded propagation: the new shard map."""
    nodes = nodes9(spark, d)
    return propagate.round(sym9(spark, d), mod(spark, d, n), sizing.symmetric(nodes.count(), n)).shard_map

import datetime as dt

from shardloom import ballots, metrics, queries, session, stream
from shardloom.graph import model
from shardloom.io import sinks, sources
from shardloom.serve import fof, occupancy, plan

UTC = dt.timezone.utc


def at(minute, second=0):
    return dt.datetime(2024, 1, 1, 0, 0, tzinfo=UTC) + dt.timedelta(minutes=minute, seconds=second)


def files(spark, tmp_path, name, batches, schema):
    """A folder of files, one for each batch, read in this order."""
    import os
    import time

    where = tmp_path / name
    for k, rows in enumerate(batches):
        spark.createDataFrame(rows, schema).coalesce(1).write.mode("append").parquet(str(where))
        for f in where.glob("*.parquet"):
            if f.stat().st_mtime > 1_000_000_000:
                os.utime(f, (k * 100 + 1000, k * 100 + 1000))
        time.sleep(0.05)
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(str(where))


def drain(df, tmp_path, mode="append", **more):
    name = f"t{abs(hash((str(tmp_path), mode, tuple(more)))) % 10**9}"
    q = sinks.start(df, more.get("kind", "memory"), str(tmp_path / f"c{name}"), name=name, mode=mode, batch=more.get("batch"))
    q.awaitTermination()
    return q, (df.sparkSession.table(name).collect() if "kind" not in more else [])


def test_late_rows_are_dropped_and_counted(spark, tmp_path):
    schema = "query_id long, ts timestamp, node long"
    s = files(spark, tmp_path, "q", [[(1, at(5), 1)], [(2, at(200), 1)], [(5, at(202), 1)], [(3, at(6), 1), (4, at(203), 1)]], schema)  # Spark drops by the watermark of the batch before
    fan = spark.createDataFrame([(1, 3, 2)], "node long, machines long, nonlocal long")
    q, rows = drain(stream.fanout(s, fan, "1 hour", "10 minutes"), tmp_path)
    assert [(r["queries"], r["machines"], r["nonlocal"]) for r in rows] == [(1, 3, 2)]
    assert stream.dropped_late(q) == 1


def test_match_within(spark, tmp_path):
    a = files(spark, tmp_path, "a", [[(1, at(0), 1), (2, at(1), 1), (3, at(2), 1)]], "query_id long, ts timestamp, node long")
    b = files(spark, tmp_path, "b", [[(1, at(0, 4)), (2, at(1, 30)), (9, at(2))]], "query_id long, ts timestamp")
    _, rows = drain(stream.match(a, b, "10 seconds"), tmp_path)
    assert [(r["query_id"], r["ms"]) for r in rows] == [(1, 4000.0)]


def test_regenerate_after_ttl(spark, tmp_path):
    schema = "node long, ts timestamp"
    s = files(spark, tmp_path, "r", [[(1, at(0)), (1, at(5)), (2, at(1))], [(1, at(12)), (2, at(3))]], schema)
    _, rows = drain(stream.regenerate(s, 600), tmp_path)
    assert sorted((r["node"], r["ts"].minute) for r in rows) == [(1, 0), (1, 12), (2, 1)]


def test_edge_stream_keeps_ballots(spark, sf, tmp_path):
    e = [tuple(r) for r in queries.e9(spark, sf).limit(60).collect()]
    m = queries.mod(spark, sf)
    s = files(spark, tmp_path, "e", [e[:20], e[20:50], e[50:]], "src long, dst long")
    out = str(tmp_path / "ballots")
    drain(stream.ballots(s, m), tmp_path, "update", kind="foreachBatch", batch=stream.merge_ballots(out))
    got = spark.read.parquet(f"{out}/version=2")
    all_at_once = ballots.tally(model.symmetric(spark.createDataFrame(e, "src long, dst long")), m)
    assert got.exceptAll(all_at_once).count() == 0 and all_at_once.exceptAll(got).count() == 0


def test_audit_keeps_all(spark, tmp_path):
    s = files(spark, tmp_path, "k", [[(1, at(0))], [(2, at(1))]], "node long, ts timestamp")
    drain(s, tmp_path, kind="foreachBatch", batch=stream.audit(str(tmp_path / "audit")))
    assert spark.read.parquet(str(tmp_path / "audit")).count() == 2


def test_rate_source(spark):
    assert sources.stream_rate(spark, 10, 100).isStreaming


def test_recursive_occupancy(spark):
    a = {(r["d"], r["k"]): round(r["p"], 9) for r in occupancy.recursive(spark, 5, 9).collect()}
    b = {(r["d"], r["k"]): round(r["p"], 9) for r in occupancy.exact(spark, 5, 9).collect()}
    assert a == b


def test_quantiles_samples_cost(spark, sf):
    fan = plan.fanout(queries.W.log_of(spark, sf), queries.sym9(spark, sf), queries.mod(spark, sf, 8))
    assert plan.quantiles(fan).first()["p50"] == plan.summary(fan).first()["median"]
    nodes = queries.nodes9(spark, sf)
    assert 0 < model.sample_nodes(nodes, 300).count() < nodes.count()
    strata = nodes.withColumn("s", nodes["node"] % 3)
    assert {r["s"] for r in model.sample_strata(strata, "s", {0: 1000, 1: 0}).collect()} == {0}
    cost = metrics.job_cost(spark, lambda: nodes.count())
    assert cost["result"] == 150 and cost["seconds"] > 0


def test_learned_weights_prefer_common_neighbours(spark, sf):
    sym = session.commit(queries.sym9(spark, sf), name="symmetric")
    pairs = fof.fof(queries.nodes9(spark, sf), sym, model.degrees(queries.e9(spark, sf)))
    f = fof.features(pairs, model.degrees(queries.e9(spark, sf)))
    w = fof.learn_weights(f.withColumn("label", (f["common"] >= 3).cast("int")))
    assert w["common"] > 0


def test_results_of_streams_stay_out_of_the_driver(spark, sf):
    rows = queries.stream_dedup(spark, sf)
    assert len(rows.inputFiles()) > 0  # files of the shared folder, not a table in the driver's memory
    assert queries.stream_session(spark, sf).inputFiles() and queries.stream_place_new(spark, sf).inputFiles()
    assert spark.conf.get("spark.sql.streaming.noDataMicroBatches.enabled") == "true"


def test_files_in_any_order_of_time_lose_no_row(spark, sf, tmp_path):
    e = spark.read.parquet(f"{sf}/events.parquet")
    e.orderBy(e["ts"].desc()).coalesce(1).write.option("maxRecordsPerFile", e.count() // 3).parquet(str(tmp_path / "events.parquet"))
    for q in (queries.stream_session, queries.stream_dedup, queries.stream_match):
        assert sorted(map(tuple, q(spark, str(tmp_path)).collect())) == sorted(map(tuple, q(spark, sf).collect()))

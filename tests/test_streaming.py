"""Streams against their batch forms, staging that a replay doesn't repeat, drift and alternatives."""

import pytest
from pyspark.sql import functions as F

from spanplan import experiments
from spanplan.functions import ranges as R
from spanplan.operators import baselines
from spanplan.operators.store import Store
from spanplan.plans import gridspec
from spanplan.sources import datasets, workload
from spanplan.streaming import lifecycle
from spanplan.streaming.sessions import query_rate, sessions, stage_stream, staging_sink


def test_batch_sessions_are_the_gap_rule(spark, sf):
    a = sessions(datasets.table(spark, sf, "events")).select("user_id", "lo", "hi", "size", "n_events")
    b = datasets.session_span(spark, sf).select(F.floor(F.col("rid") / 100000).alias("user_id"), "lo", "hi", "size", F.size("events").cast("long").alias("n_events"))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_streamed_sessions_are_batch_sessions(spark, tmp_path):
    rows = [(1, f"2024-01-01 {h:02d}:00:00", 1, "view", 1.0, "{}") for h in (0, 3, 20)] + [(2, "2024-01-05 00:00:00", 1, "view", 1.0, "{}")]
    events = spark.createDataFrame(rows, "event_id long, t string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("t").cast("timestamp_ntz")).drop("t")
    events.write.parquet(str(tmp_path / "in"))
    store = Store(spark, str(tmp_path / "store"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    stage_stream(sessions(stream), store, str(tmp_path / "offsets")).awaitTermination()
    got = sorted((str(r.lo), r.n_events) for r in store.staged().collect())
    # the last session is open until the watermark passes it
    assert got == [("2024-01-01 00:00:00", 2), ("2024-01-01 20:00:00", 1)]


def test_a_replayed_batch_replaces_itself(spark, tmp_path):
    store = Store(spark, str(tmp_path))
    rows = spark.createDataFrame([(1, 1, 2), (2, 5, 3)], "rid long, lo long, hi long")
    for _ in range(2):
        staging_sink(store)(rows, 7)
    assert store.staged().count() == 1
    assert store.quarantined().first().reason == "lo above hi"


def test_query_rate(spark, sf):
    log = workload.event_log(spark, sf)
    assert query_rate(log, "1 day").agg(F.sum("n")).first()[0] == log.count()
    assert query_rate(log, "1 day", "12 hours").agg(F.sum("n")).first()[0] == 2 * log.count()


def test_drift(spark, sf):
    log = workload.order_log(spark, sf)
    grid = gridspec.uniform(R.to_points(datasets.order_span(spark, sf)), 30, 20)
    assert lifecycle.drift(log, log, grid) == 0
    assert lifecycle.drift(log, workload.order_log_shifted(spark, sf), grid) > 0.3


def test_plan_job_and_schedule(spark, sf):
    plan, s = lifecycle.plan_job(spark, datasets.order_span(spark, sf), workload.order_log(spark, sf), 8, nx=40, ny=20)
    assert plan.k_actual == 8 and s.total("records") == datasets.order_span(spark, sf).count()


def test_alternatives(spark, sf):
    p = R.to_points(datasets.order_span(spark, sf))
    x0, _, _, y1 = gridspec.domain(p)
    copies = baselines.replicate_1d(p, 8, x0, y1)
    assert baselines.copy_factor(copies).first()[0] > 1
    assert baselines.read_replicated(copies, x0, y1, 8, x0, y1).count() == p.count()
    packed = baselines.packed_overlap(p, 9)
    assert packed.count() == p.count() and packed.select("part_id").distinct().count() <= 9


@pytest.mark.parametrize("how", ["rows", "json", "column", "nested"])
def test_sizes(spark, sf, how):
    rows = datasets.user_span(spark, sf)
    size = R.size_of(rows, how, {"column": "size", "nested": "events"}.get(how))
    assert rows.select(size.alias("s")).where("s <= 0").isEmpty()


def test_sampled_and_exact_summaries_agree(spark, sf):
    s, t = (experiments.summary_of(spark, sf, "order", 24, 10, h) for h in ("dominance", "euler"))
    b = experiments.uniform_grid(s, 16).layout.blocks().T
    assert s.hits(*b).tolist() == pytest.approx(t.hits(*b).tolist())


def test_late_events_wait_for_the_next_batch(spark):
    rows = [(1, 1, "2024-01-01 00:00:00"), (2, 1, "2024-01-01 02:00:00"), (3, 1, "2024-01-03 00:00:00"), (4, 2, "2024-01-01 00:00:00"), (5, 1, "2024-01-03 01:00:00")]
    events = spark.createDataFrame(rows, "event_id long, user_id long, t string").selectExpr("event_id", "user_id", "CAST(t AS timestamp_ntz) AS ts", "'view' AS event_type", "1.0D AS value", "'{}' AS props")
    closed = sessions(events.where("event_id <= 2")).select("user_id", "lo", "hi")
    from spanplan.streaming.sessions import late_events

    late = late_events(events, closed)
    assert sorted((r.user_id, str(r.lo), r.n_events) for r in late.collect()) == [(1, "2024-01-03 00:00:00", 2), (2, "2024-01-01 00:00:00", 1)]


def test_a_stream_of_queries_reports_drift(spark, sf, tmp_path):
    from spanplan.plans import summary
    from spanplan.streaming.sessions import drift_monitor

    grid = gridspec.uniform(R.to_points(datasets.order_span(spark, sf)), 30, 20)
    old = workload.order_log(spark, sf)
    planned = {(r.cx, r.cy): r.hits for r in summary.query_cells(workload.to_corners(old), grid).collect()}
    for name, log, moved in (("same", old, False), ("other", workload.order_log_shifted(spark, sf), True)):
        log.write.parquet(str(tmp_path / name))
        heard = []
        stream = spark.readStream.schema(log.schema).parquet(str(tmp_path / name))
        drift_monitor(stream, planned, grid, 0.3, heard.append, str(tmp_path / f"{name}-offsets"), f"drift_{name}").awaitTermination()
        assert bool(heard) == moved


def test_stateful_sessions_are_session_windows(spark, tmp_path):
    from spanplan.streaming.sessions import stateful_sessions

    rows = [(k, u, f"2024-01-{d:02d} {h:02d}:00:00") for k, (u, d, h) in enumerate([(1, 1, 0), (1, 1, 3), (2, 1, 4), (1, 1, 20), (2, 2, 0), (1, 2, 1), (3, 9, 0)])]
    events = spark.createDataFrame(rows, "event_id long, user_id long, t string").selectExpr("event_id", "user_id", "CAST(t AS timestamp_ntz) AS ts", "'view' AS event_type", "1.0D AS value", "'{}' AS props")
    # two files, so that state is carried from batch to batch
    for k in (0, 1):
        events.where(f"event_id % 7 {'<' if k == 0 else '>='} 4").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    out = str(tmp_path / "out")
    stateful_sessions(stream).writeStream.format("parquet").option("path", out).option("checkpointLocation", str(tmp_path / "offsets")).outputMode("append").trigger(availableNow=True).start().awaitTermination()
    columns = "user_id", "rid", "lo", "hi", "size", "n_events"
    got = {str(r) for r in spark.read.parquet(out).select(*columns).collect()}
    want = {str(r) for r in sessions(events).select(*columns).collect()}
    # what the last watermark has not passed is open
    assert got <= want and {r for r in want if "user_id=3" not in r} == got

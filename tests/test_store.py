"""Stores: scans equal plain filters, publishing is all or nothing, and bad rows are quarantined."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from spanplan import experiments
from spanplan.functions import ranges as R
from spanplan.operators.store import Store, Version
from spanplan.plans.planners import PLANNERS
from spanplan.sources import datasets, workload

NTZ = "timestamp_ntz"


@pytest.fixture(scope="module")
def made(spark, sf, tmp_path_factory):
    s = experiments.summary_of(spark, sf, "order", 60, 25)
    store = Store(spark, str(tmp_path_factory.mktemp("store")))
    store.publish(datasets.order_span(spark, sf), PLANNERS["greedy_tree"](s, 80), s.grid, summary=s)
    return s, store


@pytest.mark.parametrize("bounds", [("1998-03-01", "1998-06-30"), ("1997-01-01", "1997-01-01"), ("1900-01-01", "1900-02-01"), ("1900-01-01", "2100-01-01"), ("2001-11-04", "2099-01-01")])
def test_scan_is_the_plain_filter(spark, sf, made, bounds):
    _, store = made
    a, b = (F.lit(f"{t} 00:00:00").cast(NTZ) for t in bounds)
    flat = datasets.order_span(spark, sf).where(R.overlaps(F.col("lo"), F.col("hi"), a, b)).select("rid", "lo", "hi")
    laid = store.range_scan(*(f"{t} 00:00:00" for t in bounds), columns=["rid", "lo", "hi"])
    assert laid.exceptAll(flat).isEmpty() and flat.exceptAll(laid).isEmpty()


def test_scan_prunes_parts_and_pushes_bounds(made):
    _, store = made
    df = store.range_scan("1995-03-01 00:00:00", "1995-03-02 00:00:00", ["rid"])
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "PartitionFilters: [isnotnull(part_id" in plan or "part_id#" in plan.split("PartitionFilters")[1][:200]
    assert "LessThanOrEqual(lo" in plan and "Python" not in plan


def test_no_copies_no_splits(spark, sf, made):
    _, store = made
    rows = store.scan_all()
    n = datasets.order_span(spark, sf).count()
    assert rows.count() == rows.select("rid").distinct().count() == rows.select("rid", "part_id").distinct().count() == n


def test_layout_cost_is_what_scans_read(spark, sf, made):
    s, store = made
    per = {r.part_id: r.n for r in store.scan_all().groupBy("part_id").agg(F.count("*").alias("n")).collect()}
    blocks = store.current().layout.blocks()
    assert all(per.get(i, 0) == n for i, n in enumerate(s.mass(*blocks.T, "records")))


def test_log_join_is_exact(spark, sf, made):
    from spanplan.operators.joins import overlap_join_nested

    _, store = made
    log = workload.order_log(spark, sf).where("qid % 35 = 0")
    a, b = store.scan_log(log), overlap_join_nested(datasets.order_span(spark, sf), log)
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_failure_before_the_manifest_keeps_the_old_version(spark, sf, tmp_path):
    s = experiments.summary_of(spark, sf, "order", 20, 10)
    store = Store(spark, str(tmp_path))
    rows = datasets.order_span(spark, sf)
    old = store.publish(rows, PLANNERS["uniform_grid"](s, 4), s.grid)
    with pytest.raises(RuntimeError):
        store.publish(rows, PLANNERS["greedy_tree"](s, 4), s.grid, fail=True)
    assert store.current().name == old.name
    assert store.scan_all().count() == rows.count()
    assert len(list((tmp_path / "active").iterdir())) == 1


def test_new_rows_outside_the_domain_are_found(spark, sf, tmp_path):
    s = experiments.summary_of(spark, sf, "order", 20, 10)
    store = Store(spark, str(tmp_path))
    rows = datasets.order_span(spark, sf)
    store.publish(rows, PLANNERS["greedy_tree"](s, 8), s.grid)
    far = rows.limit(1).withColumns({"rid": F.lit(-1).cast("long"), "lo": F.lit("2050-01-01 00:00:00").cast(NTZ), "hi": F.lit("2050-02-01 00:00:00").cast(NTZ)})
    store.append(far)
    assert [r.rid for r in store.range_scan("2049-12-01 00:00:00", "2050-01-15 00:00:00").collect()] == [-1]


def test_quarantine(spark, tmp_path):
    rows = [(1, 1.0, 2.0), (2, None, 2.0), (3, 1.0, None), (4, float("nan"), 2.0), (5, 3.0, 2.0), (None, 1.0, 2.0)]
    good, bad = R.validate(spark.createDataFrame(rows, "rid long, lo double, hi double"))
    assert [r.rid for r in good.collect()] == [1]
    assert {r.rid: r.reason for r in bad.collect()} == {2: "null lo", 3: "null hi", 4: "NaN bound", 5: "lo above hi", None: "null id"}


def test_exact_split_by_rank(spark, sf):
    from spanplan.operators.selector import assign

    s = experiments.summary_of(spark, sf, "order", 20, 10)
    p = PLANNERS["greedy_tree"](s, 4, objective="records", max_block=s.total("records") / 4)
    per = assign(datasets.order_span(spark, sf), p.layout, s.grid, p.counts, split="rank").groupBy("part_id").count().collect()
    assert max(r["count"] for r in per) <= s.total("records") / 4 + 1


def test_data_source_pushes_bounds(spark, sf, made):
    from spanplan.sources import rangesource

    _, store = made
    rangesource.register(spark)
    df = spark.read.format("spanplan").option("path", store.root).load()
    hit = df.where((F.col("lo") <= F.lit("1998-06-30 00:00:00").cast(NTZ)) & (F.col("hi") >= F.lit("1998-03-01 00:00:00").cast(NTZ)))
    assert hit.count() == store.range_scan("1998-03-01 00:00:00", "1998-06-30 00:00:00").count()


def test_grown_records_merge(spark):
    from spanplan.streaming.lifecycle import merge_by_id

    rows = spark.createDataFrame([(1, 5, 9, 10), (1, 3, 6, 7), (2, 1, 1, 1)], "rid long, lo long, hi long, size long")
    assert sorted(map(tuple, merge_by_id(rows).collect())) == [(1, 3, 9, 17), (2, 1, 1, 1)]


def test_schedule():
    from spanplan.streaming.lifecycle import Schedule

    s = Schedule(plan_every=3, threshold=0.5)
    assert [s.due(), s.due(0.9), s.due(), s.due(), s.due()] == [False, True, False, False, True]


# -- several writers


def small(spark, ids, extra=""):
    return spark.createDataFrame([(i, i % 50, i % 50 + i % 7, 1) for i in ids], "rid long, lo long, hi long, size long").selectExpr("*", *([extra] if extra else []))


def planned(spark, rows, k=4):
    s = experiments.summary.summarise(spark, rows, small(spark, range(5)).selectExpr("rid AS qid", "lo AS q_lo", "hi AS q_hi"), 20, 20)
    return PLANNERS["greedy_tree"](s, k), s


def ids(df):
    return sorted(r.rid for r in df.select("rid").collect())


def test_two_appends_at_once_keep_both(spark, tmp_path, monkeypatch):
    rows = small(spark, range(60))
    plan, s = planned(spark, rows)
    store, other = Store(spark, str(tmp_path)), Store(spark, str(tmp_path))
    store.publish(rows, plan, s.grid, summary=s)
    create, once = Store._create, []

    def interrupted(self, path, text):
        if self is store and "manifests" in path and not once:
            once.append(other.append(small(spark, range(200, 220))))
        return create(self, path, text)

    monkeypatch.setattr(Store, "_create", interrupted)
    store.append(small(spark, range(100, 130)))
    assert ids(store.scan_all()) == [*range(60), *range(100, 130), *range(200, 220)]
    assert sum(d[11] for d in store.current().descriptors) == 110 and store.cells().agg(F.sum("n")).first()[0] == 110
    assert len(store.numbers()) == 3


@pytest.mark.parametrize("merged", [False, True])
def test_a_relayout_loses_neither_late_batches_nor_late_appends(spark, tmp_path, monkeypatch, merged):
    from spanplan.streaming.lifecycle import merge_by_id

    rows = small(spark, range(60))
    plan, s = planned(spark, rows)
    store, other = Store(spark, str(tmp_path)), Store(spark, str(tmp_path))
    store.publish(rows, plan, s.grid, summary=s)
    store.stage(small(spark, range(60, 70)))
    create, once = Store._create, []

    def interrupted(self, path, text):
        if self is store and "manifests" in path and not once:
            once.append(other.append(small(spark, range(100, 110))))
            other.stage(small(spark, range(200, 205)))
        return create(self, path, text)

    monkeypatch.setattr(Store, "_create", interrupted)
    store.relayout(planned(spark, rows, 6)[0], s.grid, s, merge=merge_by_id if merged else None)
    # with merge all is done again, the late batch included
    assert ids(store.scan_all()) == [*range(70), *range(100, 110), *(range(200, 205) if merged else ())]
    assert ids(store.everything()) == [*range(70), *range(100, 110), *range(200, 205)]
    store.relayout(plan, s.grid, s)
    assert ids(store.scan_all()) == [*range(70), *range(100, 110), *range(200, 205)] and store.staged() is None


def test_an_append_follows_a_relayout(spark, tmp_path, monkeypatch):
    rows = small(spark, range(60))
    plan, s = planned(spark, rows)
    store, other = Store(spark, str(tmp_path)), Store(spark, str(tmp_path))
    store.publish(rows, plan, s.grid, summary=s)
    create, once = Store._create, []

    def interrupted(self, path, text):
        if self is store and "manifests" in path and not once:
            once.append(other.relayout(planned(spark, rows, 7)[0], s.grid, s))
        return create(self, path, text)

    monkeypatch.setattr(Store, "_create", interrupted)
    v = store.append(small(spark, range(100, 110)))
    assert v.name == once[0].name and ids(store.scan_all()) == [*range(60), *range(100, 110)]
    assert ids(store.range_scan(10, 20)) == sorted(i for i in [*range(60), *range(100, 110)] if i % 50 <= 20 and i % 50 + i % 7 >= 10)


def test_a_crash_after_the_manifest_doubles_nothing(spark, tmp_path, monkeypatch):
    rows = small(spark, range(60))
    plan, s = planned(spark, rows)
    store = Store(spark, str(tmp_path))
    store.publish(rows, plan, s.grid, summary=s)
    store.stage(small(spark, range(60, 70)))
    monkeypatch.setattr(Store, "drop_taken", lambda self, v=None: (_ for _ in ()).throw(KeyboardInterrupt()))
    with pytest.raises(KeyboardInterrupt):
        store.relayout(plan, s.grid, s)
    monkeypatch.undo()
    assert ids(store.everything()) == [*range(70)] and store.staged() is None
    store.relayout(plan, s.grid, s)
    assert ids(store.everything()) == [*range(70)]
    store.drop_taken()
    assert not list((tmp_path / "staged").iterdir()) and not list((tmp_path / "staging").iterdir())


def test_batches_and_streams_wait_together(spark, tmp_path):
    from spanplan.streaming.sessions import staging_sink

    rows = small(spark, range(20))
    plan, s = planned(spark, rows)
    store, sink = Store(spark, str(tmp_path)), None
    store.publish(rows, plan, s.grid, summary=s)
    store.stage(small(spark, range(20, 23)))
    sink = staging_sink(store)
    sink(small(spark, range(30, 33)), 0)
    sink(small(spark, range(30, 33)), 0)
    sink(small(spark, range(40, 43), "'x' AS note"), 1)
    store.stage(small(spark, range(50, 52)))
    want = [*range(23), *range(30, 33), *range(40, 43), 50, 51]
    assert ids(store.everything()) == want and store.everything().columns == ["rid", "lo", "hi", "size", "note"]
    store.relayout(plan, s.grid, s)
    sink(small(spark, range(40, 43), "'x' AS note"), 1)  # the stream's last batch comes again after it was laid out
    assert store.staged() is None and ids(store.scan_all()) == want
    sink(small(spark, range(60, 61)), 2)
    assert ids(store.staged()) == [60]


def test_compaction_and_cleaning(spark, tmp_path):
    rows = small(spark, range(60))
    plan, s = planned(spark, rows)
    store = Store(spark, str(tmp_path))
    store.publish(rows, plan, s.grid, summary=s, salts=3)
    for k in range(3):
        store.append(small(spark, range(100 + k, 200 + k, 10), f"{k} AS more"))
    before = sorted(map(str, store.scan_all().drop("part_id").collect()))
    assert len(store.current().data) == 4
    store.compact()
    assert len(store.current().data) == 1 and sorted(map(str, store.scan_all().drop("part_id").collect())) == before
    (tmp_path / "active" / "layout_id=left" / "write_id=behind").mkdir(parents=True)
    assert store.clean(keep=1) == 8 and store.clean(keep=1, orphan_seconds=0) == 1
    assert sorted(map(str, store.scan_all().drop("part_id").collect())) == before and len(store.numbers()) == 1
    with pytest.raises(ValueError):
        store.append(rows.withColumn("size", F.lit("text")))


def test_empty_stores_and_empty_batches(spark, tmp_path):
    rows = small(spark, range(20))
    plan, s = planned(spark, rows)
    store = Store(spark, str(tmp_path))
    with pytest.raises(FileNotFoundError):
        store.current()
    store.publish(rows.limit(0), plan, s.grid, summary=s)
    assert store.scan_all().count() == 0 and store.range_scan(0, 9).count() == 0
    store.stage(rows.limit(0))
    store.append(rows)
    assert ids(store.everything()) == [*range(20)]


def test_served_queries_are_logged(spark, tmp_path):
    store = Store(spark, str(tmp_path))
    store.log_query(1, 5, 9, "a")
    store.log_query(2, 6, 7)
    assert sorted((r.qid, r.q_lo, r.q_hi, r.tag) for r in store.log().collect()) == [(1, 5, 9, "a"), (2, 6, 7, "")]


def test_what_a_scan_opens(made):
    _, store = made
    part, whole = store.observed("1998-03-01 00:00:00", "1998-03-10 00:00:00"), store.observed("1900-01-01 00:00:00", "2100-01-01 00:00:00")
    assert 0 < part["files"] < whole["files"] and 0 < part["bytes"] < whole["bytes"] and part["rows"] < whole["rows"] == store.scan_all().count()


def test_checks_see_what_is_stored(spark, tmp_path):
    """Each check fails on a store that breaks it."""
    rows = small(spark, range(60))
    plan, s = planned(spark, rows)
    total = s.total()

    def wrong(store, source, k=4, least=0.0, most=float("inf")):
        return {c for c, ok, _ in store.checks(source, k, least, most) if not ok}

    store = Store(spark, str(tmp_path / "a"))
    store.publish(rows, plan, s.grid, summary=s)
    assert wrong(store, rows) == set()
    assert wrong(store, rows, least=total) == {"least_size"} and wrong(store, rows, most=1.0) == {"most_size"} and wrong(store, rows, k=1) == {"count_bounds"}
    store.append(rows.limit(1))
    assert wrong(store, rows) == {"mass_conserved", "whole_once"}
    other = Store(spark, str(tmp_path / "b"))
    other.publish(rows, plan, s.grid, summary=s)
    v = other.current()
    other._write(rows, v.name, planned(spark, rows, 3)[0].layout, v.grid, np.ones(3, dtype=int), v.spec)
    written = next(p for p in (tmp_path / "b" / "active" / f"layout_id={v.name}").iterdir() if str(p) not in v.data)
    other._commit(lambda old: Version(**{**old.__dict__, "data": [str(written)]}))
    assert "in_place" in wrong(other, rows)

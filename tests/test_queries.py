"""Every registered range query against its SQL twin, and the shapes that the experiments should have."""

import pytest

from spanplan import experiments, registry


def rows_of(frame):
    def flat(v):
        return round(v, 6) if isinstance(v, float) else v

    cols = sorted(frame.columns)
    return sorted(str(tuple(None if x != x else flat(x) for x in r)) for r in frame[cols].itertuples(index=False, name=None))


@pytest.mark.parametrize("name", [n for n in registry.queries() if n in registry.oracle_sql() and n not in ("doc_extent",)])
def test_query_is_its_twin(spark, sf, duck, name):
    ours, theirs = registry.queries()[name](spark, sf).toPandas(), duck.sql(registry.oracle_sql()[name]).df()
    assert sorted(ours.columns) == sorted(theirs.columns)
    assert rows_of(ours) == rows_of(theirs)


@pytest.mark.parametrize("name", [n for n in registry.queries() if n not in registry.oracle_sql() and not n.startswith("exp_")])
def test_query_without_twin_has_whole_rows(spark, sf, name):
    rows = registry.queries()[name](spark, sf).collect()
    assert rows and not any(v is None for r in rows for v in r)


def test_observed_scan_counts_the_rows_of_the_scan(spark, sf, duck):
    got = registry.queries()["observed_scan"](spark, sf).first()
    assert got.rows == duck.sql(f"SELECT count(*) FROM ({registry.oracle_sql()['scan_greedy_tree']})").fetchall()[0][0]
    assert 0 < got.parts_with_rows <= got.parts_met <= got.parts_of and got.bytes > 0 and got.seconds > 0


def test_extents_of_documents(spark, sf, duck):
    ours = sorted(map(str, registry.queries()["doc_extent"](spark, sf).select("rid", "lo", "hi", "size", "toxic").collect()))
    theirs = duck.sql(f"SELECT rid, lo, hi, size, toxic FROM ({registry.oracle_sql()['doc_extent']})").fetchall()
    assert ours == sorted(f"Row(rid={a}, lo={b}, hi={c}, size={d}, toxic={e})" for a, b, c, d, e in theirs)


def test_flagship(spark, sf):
    assert registry.flagship(spark, sf).count() > 0


def test_shapes(spark, sf):
    s = experiments.summary_of(spark, sf, "fulfil", 120, 50)
    rows = experiments.parts_sweep(s, (4, 16, 64), generations=30, population=30)
    gain = {(r[0], r[1]): r[8] for r in rows}
    for k in (4, 16, 64):
        best = max(gain[p, k] for p in experiments.AWARE)
        assert all(gain[p, k] > 0 for p in experiments.AWARE)
        assert gain["greedy_tree", k] >= best - 0.02
    assert gain["greedy_tree", 64] > 0.99
    ratios = [r[4] for r in experiments.bounds_sweep(s, k=20)]
    assert all(1 <= r <= 2 for r in ratios) and ratios[-1] <= ratios[0]
    curve = experiments.selectivity_curve(s, 64)
    assert all(abs(c[3] - c[4]) < 0.1 for c in curve)


def test_whole_logs_and_partners(spark, sf):
    """Against brute force over all queries of the log, all partners, and the ladder's queries outside the domain."""
    from spanplan.sources import datasets, workload

    q = registry.queries()
    days = lambda c: c.to_numpy().astype("datetime64[us]").astype("int64")
    d, w = datasets.order_span(spark, sf).toPandas(), workload.order_log(spark, sf).toPandas()
    lo, hi, rid = days(d.lo), days(d.hi), d.rid.to_numpy()
    met = ((lo[:, None] <= days(w.q_hi)) & (hi[:, None] >= days(w.q_lo))).any(1)
    assert sorted(r.rid for r in q["touched_records"](spark, sf).collect()) == sorted(rid[met].tolist())
    assert sorted(r.rid for r in q["cold_records"](spark, sf).collect()) == sorted(rid[~met].tolist())

    c = datasets.customer_span(spark, sf).toPandas()
    pairs = (days(c.lo)[:, None] <= hi) & (days(c.hi)[:, None] >= lo)
    want = {int(k): (int(p.sum()), int(rid[p].sum())) for k, p in zip(c.rid, pairs, strict=True) if p.any()}
    assert {r.rid: (r.n, r.others) for r in q["interval_join"](spark, sf).collect()} == want

    ladder = workload.ladder(spark, float(lo.min()), float(hi.max())).toPandas()
    want = {int(r.qid): int(((lo <= r.q_hi) & (hi >= r.q_lo)).sum()) for r in ladder.itertuples()}
    got = {r.qid: r.relevant for r in q["ladder_relevant"](spark, sf).collect()}
    assert len(got) == 1005 and got == want


def test_experiments_are_registered_whole(monkeypatch):
    """The plane of 1200 x 500, all four planners, K to 2048, and no smaller genetic settings than the planners' own."""
    seen = {}
    monkeypatch.setattr(experiments, "summary_of", lambda spark, sf, pair, nx=1200, ny=500, hits="dominance": (nx, ny))
    monkeypatch.setattr(experiments, "frame", lambda spark, rows, schema: rows)
    for name in ("parts_sweep", "awareness", "selectivity_curve", "scale_sweep", "bounds_sweep", "genetic_settings"):
        monkeypatch.setattr(experiments, name, lambda s, *a, _n=name, **kw: seen.setdefault(_n, []).append((s, a, kw)) or [])
    for name in ("exp_k_sweep", "exp_awareness", "exp_selectivity", "exp_scale", "exp_bounds", "exp_genetic_settings"):
        registry.queries()[name](None, "")
    assert all(s == (1200, 500) for calls in seen.values() for s, _, _ in calls)
    assert not any({"generations", "population"} & set(kw) for calls in seen.values() for _, _, kw in calls)
    assert {512, 2048} <= set(seen["parts_sweep"][0][1][0])
    assert [kw["planner"] for _, _, kw in seen["selectivity_curve"]] == list(experiments.AWARE) == list(seen["scale_sweep"][0][2]["planners"])


def test_costs_of_planned_layouts_by_sql(spark, sf, duck):
    """Each planner's blocks, handed to SQL over the raw tables: what the log scans, needs and saves is what the measures say."""
    from spanplan.plans import metrics
    from spanplan.plans.planners import PLANNERS

    s = experiments.summary_of(spark, sf, "fulfil", registry.NX, registry.NY)
    plane = registry._plane(registry._D2, registry._shifted(registry._W1, "2001-11-05"))
    for name in registry.PLANNED:
        p = PLANNERS[name](s, 16, objective="records")
        blocks = ", ".join(f"({i}, {a}, {b}, {c}, {d})" for i, (a, b, c, d) in enumerate(p.layout.blocks().tolist()))
        sql = f"""{plane}, p AS (SELECT * FROM (VALUES {blocks}) t(block_id, x1, y1, x2, y2)), {registry._BLOCK_FACTS}
          SELECT (SELECT sum(n * hits) FROM m JOIN h USING (block_id)), (SELECT count(*) FROM c JOIN q ON gx <= cx AND gy >= cy), (SELECT count(*) FROM c) * (SELECT count(*) FROM q)"""
        scanned, relevant, whole = map(float, duck.sql(sql).fetchall()[0])
        row = metrics.measure(p, s, None, "records")
        assert row[3] == scanned and row[4] == relevant and row[5] == scanned - relevant, name
        assert row[6] == pytest.approx(1 - (scanned - relevant) / (whole - relevant)) and row[7] == pytest.approx(1 - scanned / whole)


@pytest.mark.parametrize("run_rows", [1, 7, 100, 1 << 20])
@pytest.mark.parametrize("how", ["sum", "min"])
def test_running_by_quantile_runs(spark, run_rows, how):
    import numpy as np

    from spanplan.plans.metrics import running

    rng = np.random.default_rng(6)
    # most values in a narrow band, some far out
    at = sorted({float(x) for x in np.concatenate([rng.normal(0, 1e-3, 150), rng.normal(0, 1e6, 40), [0.0]])})
    v = {x: int(rng.integers(-9, 9)) for x in at}
    asked = sorted({*rng.choice(at, 40).tolist(), -1e9, 1e9, 0.5})
    fold = {"sum": sum, "min": min}[how]
    frames = spark.createDataFrame(list(v.items()), "at double, v long"), spark.createDataFrame([(x,) for x in asked], "at double")
    for inclusive in (True, False):
        got = {r.at: r.upto for r in running(*frames, how, inclusive, run_rows).collect()}
        want = {a: [v[x] for x in at if x < a or (inclusive and x == a)] for a in asked}
        assert got == {a: fold(w) if w else None for a, w in want.items()}
    empty = running(frames[0].limit(0), frames[1], how, True, run_rows)
    assert {r.upto for r in empty.collect()} == {None}


def test_physical_reads(spark, sf):
    """A planned layout opens fewer bytes for the log's queries than one part or sorted files, and all give the same rows."""
    got = {(r[0], r[1]): r for r in experiments.physical(spark, sf, k=16, lengths=(1, 365), asked=2, planners=("greedy_tree", "single_block"))}
    for days in (1, 365):
        assert len({got[name, days][4] for name in ("greedy_tree", "single_block", "sorted_by_lo")}) == 1
        assert got["greedy_tree", days][3] < got["single_block", days][3]

"""Totals of a log's overlaps: those of its pairs, without making them."""

from threading import Timer

import duckdb
import pytest
from pyspark.sql import functions as F

from spanplan import experiments, registry
from spanplan.functions.ranges import to_points
from spanplan.operators import joins
from spanplan.operators import store as stores
from spanplan.plans.planners import PLANNERS
from spanplan.sources import datasets, workload


@pytest.fixture(scope="module")
def crowded(spark, tmp_path_factory):
    """Orders of which most last for decades, so that nearly all 10,000,000,000 pairs of orders and queries overlap; and the totals."""
    root, n = str(tmp_path_factory.mktemp("crowded")), 100_000
    c = duckdb.connect()
    c.sql(f"""CREATE TABLE orders AS SELECT range AS o_orderkey, range % 997 AS o_custkey, TIMESTAMP '1998-01-01' + to_days(CAST(range % 2000 AS INTEGER)) AS o_orderdate,
      (1 + range % 5) || '-ANY' AS o_orderpriority FROM range({n})""")
    c.sql("""CREATE TABLE lineitem AS SELECT o_orderkey AS l_orderkey, line AS l_linenumber, 1.0::DOUBLE AS l_quantity,
      CASE WHEN o_orderkey % 7 = 0 THEN TIMESTAMP '1999-01-01' + to_days(CAST(o_orderkey % 90 + 3 * line AS INTEGER))
        ELSE TIMESTAMP '1990-01-01' + to_days(CAST(o_orderkey % 50 + 7000 * line AS INTEGER)) END AS l_shipdate FROM orders, range(2) t(line)""")
    for t in ("orders", "lineitem"):
        c.sql(f"COPY {t} TO '{root}/{t}.parquet' (FORMAT parquet)")
    totals = c.sql(f"""WITH d AS (SELECT lo, hi, count(*) AS n, sum(rid) AS ids FROM ({registry._D1}) GROUP BY ALL), w AS ({registry._W1}),
      t AS (SELECT q_lo, q_hi, sum(n) AS n, sum(ids) AS ids FROM (SELECT DISTINCT q_lo, q_hi FROM w) JOIN d ON lo <= q_hi AND hi >= q_lo GROUP BY ALL)
      SELECT qid, CAST(n AS BIGINT), CAST(ids AS BIGINT) FROM w JOIN t USING (q_lo, q_hi) ORDER BY qid""")
    return root, totals.fetchall()


@pytest.mark.parametrize("name", ["overlap_join_layout", "overlap_join_nested", "overlap_join_binned"])
def test_crowded_log_makes_no_pairs(spark, crowded, name):
    root, totals = crowded
    stop = Timer(60, spark.sparkContext.cancelAllJobs)
    stop.start()
    try:
        got = registry.queries()[name](spark, root).select("qid", "n", "ids").toPandas()
    finally:
        stop.cancel()
    assert list(got.sort_values("qid").itertuples(index=False, name=None)) == totals


def layout(spark, records, log, tmp_path):
    s = experiments.summary_of(spark, "/root/testdata/sf0.001", "order", 20, 10)
    store = stores.Store(spark, str(tmp_path))
    store.publish(records, PLANNERS["greedy_tree"](s, 6), s.grid)
    return store.total_log(log)


def nested(spark, records, log, tmp_path):
    return joins.overlap_totals_nested(records, log)


def binned(spark, records, log, tmp_path):
    asked = workload.to_corners(log).select("qid", F.col("y").alias("qx"), F.col("x").alias("qy"))
    return joins.overlap_totals_binned(to_points(records), asked, 200 * 86_400e6)


@pytest.mark.parametrize("method", [layout, nested, binned])
def test_totals_of_odd_rows_are_those_of_pairs(spark, sf, method, tmp_path, monkeypatch):
    monkeypatch.setattr(stores, "TASK_ROWS", 50)  # several tasks a part
    spans = datasets.order_span(spark, sf)
    odd = [(2**62, "1991-01-01", "1991-01-02"), (2**62, "1991-03-01", "1991-03-02"), (None, "1985-01-01", "1985-01-02")]  # the first two add up beyond a long
    odd = spark.createDataFrame(odd, "rid long, lo string, hi string").select("rid", F.col("lo").cast("timestamp_ntz"), F.col("hi").cast("timestamp_ntz"), F.lit(1).cast("long").alias("size"))
    rid = F.when(F.col("rid") % 3 == 0, None).when(F.col("rid") % 3 == 1, F.lit(7)).otherwise(F.col("rid"))
    hi = F.when(F.col("rid") % 5 == 0, F.col("lo")).otherwise(F.col("hi"))  # points
    spans = spans.select(rid.alias("rid"), "lo", hi.alias("hi"), "size").unionByName(odd)
    log = workload.order_log(spark, sf).select(F.when(F.col("qid") % 11 == 0, None).otherwise(F.col("qid") % 400).alias("qid"), "q_lo", "q_hi")
    asked = [(1000, "1980-01-01", "1980-02-01"), (1001, None, "1999-01-01"), (1002, "1991-01-02", "1991-02-28"), (1003, "1985-01-02", "1985-01-02"), (1004, "1991-01-03", "1991-03-01"), (1005, "2090-01-01", "2090-01-01")]
    asked = spark.createDataFrame(asked, "qid long, q_lo string, q_hi string").select("qid", F.col("q_lo").cast("timestamp_ntz"), F.col("q_hi").cast("timestamp_ntz"))
    log = log.unionByName(asked)
    pairs = joins.overlap_join_nested(spans, log).groupBy("qid").agg(F.count("*").alias("n"), F.sum("rid").alias("ids"))
    want = sorted(map(str, pairs.collect()))
    assert "Row(qid=1003, n=1, ids=None)" in want and len(want) > 300
    assert sorted(map(str, method(spark, spans, log, tmp_path / "a").collect())) == want
    assert method(spark, spans, log.limit(0), tmp_path / "b").isEmpty() and method(spark, spans.limit(0), log, tmp_path / "c").isEmpty()
    with pytest.raises(Exception, match="a range ends before it begins"):
        method(spark, spans, log.select("qid", F.col("q_hi").alias("q_lo"), F.col("q_lo").alias("q_hi")), tmp_path / "d").collect()

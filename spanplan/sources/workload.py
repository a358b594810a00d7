"""Query logs: (qid, q_lo, q_hi, submit_ts, weight, tag), their shifting, and their corners in the plane."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.ranges import numeric_key
from .datasets import FIGURE_QUERIES, doc_extent, table

#: Days of a query by the first character of the order's priority.
DAYS_BY_PRIORITY = {"1": 1, "2": 7, "3": 30, "4": 90, "5": 365}


def _log(df: DataFrame, q_lo, q_hi, submit, weight=1.0, tag="") -> DataFrame:
    return df.select(F.col("qid").cast("long"), q_lo.alias("q_lo"), q_hi.alias("q_hi"), submit.alias("submit_ts"), F.lit(weight).cast("double").alias("weight"), F.lit(tag).alias("tag"))


def figure_queries(spark: SparkSession) -> DataFrame:
    rows = [(i + 1, lo, hi, 1.0, name) for i, (name, lo, hi) in enumerate(FIGURE_QUERIES)]
    return spark.createDataFrame(rows, "qid long, q_lo long, q_hi long, weight double, tag string")


def order_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = table(spark, sf_dir, "orders").withColumnRenamed("o_orderkey", "qid")
    days = F.coalesce(*(F.when(F.substring("o_orderpriority", 1, 1) == k, F.lit(d)) for k, d in DAYS_BY_PRIORITY.items()))
    hi = F.col("o_orderdate") - F.make_dt_interval(F.pmod("o_custkey", F.lit(30)).cast("int"))
    o = o.withColumn("_hi", hi).withColumn("_days", days)
    return _log(o, F.col("_hi") - F.make_dt_interval(F.col("_days") - 1), F.col("_hi"), F.col("o_orderdate"), tag="order")


def event_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events").where("event_type = 'view'").withColumnRenamed("event_id", "qid")
    hi = F.col("ts") - F.make_dt_interval(F.lit(0), F.pmod("user_id", F.lit(24)).cast("int"))
    hours = F.get_json_object("props", "$.k").cast("int") * 7 + 1
    e = e.withColumn("_hi", hi).withColumn("_hours", hours)
    return _log(e, F.col("_hi") - F.make_dt_interval(F.lit(0), F.col("_hours")), F.col("_hi"), F.col("ts"), tag="event")


def shift(log: DataFrame, reference: str, unit: str = "day") -> DataFrame:
    """Moves each query by the time from its submission to the reference: whole days, or exactly."""
    ref = F.lit(reference).cast("timestamp_ntz")
    if unit == "day":
        by = F.make_dt_interval(F.date_diff(ref, F.col("submit_ts")))
        return log.withColumns({"q_lo": F.col("q_lo") + by, "q_hi": F.col("q_hi") + by})
    by = ref - F.col("submit_ts")
    return log.withColumns({"q_lo": F.col("q_lo") + by, "q_hi": F.col("q_hi") + by})


def order_log_shifted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shift(order_log(spark, sf_dir), "2001-11-05 00:00:00")


def event_log_shifted(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shift(event_log(spark, sf_dir), "2024-01-31 00:00:00")


def campaign_hot(spark: SparkSession, sf_dir: str, weight: float = 10.0) -> DataFrame:
    """order_log with more weight on the busiest tenth of submission months."""
    log = order_log(spark, sf_dir).withColumn("_month", F.date_trunc("month", "submit_ts"))
    months = log.groupBy("_month").agg(F.count("*").alias("n"))
    # one row a month: a few hundred rows at any size
    months = months.withColumn("_hot", F.ntile(10).over(Window.orderBy(F.desc("n"), "_month")) == 1)
    log = log.join(F.broadcast(months.select("_month", "_hot")), "_month")
    return log.withColumn("weight", F.when(F.col("_hot"), weight).otherwise(1.0)).select("qid", "q_lo", "q_hi", "submit_ts", "weight", "tag")


def ladder(spark: SparkSession, low: float, high: float, centres: int = 40, widths: int = 25) -> DataFrame:
    """A lattice of centres and widths over a numeric domain, and a few queries outside it on both sides."""
    span = high - low
    n = spark.range(centres * widths).select("id", (F.col("id") % widths).alias("w"), F.floor(F.col("id") / widths).alias("c"))
    centre, half = F.lit(low) + (F.col("c") + 0.5) * F.lit(span / centres), F.col("w") * F.lit(span / (widths - 1) / 2)
    inside = n.select(F.col("id").alias("qid"), (centre - half).alias("q_lo"), (centre + half).alias("q_hi"))
    out = [(low - span, low - span / 2), (low - span, low), (high, high + span), (high + span / 2, high + span), (low - span, high + span)]
    outside = spark.createDataFrame([(centres * widths + i, float(a), float(b)) for i, (a, b) in enumerate(out)], "qid long, q_lo double, q_hi double")
    return inside.union(outside).withColumns({"weight": F.lit(1.0), "tag": F.lit("ladder")})


def price_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = table(spark, sf_dir, "part")
    lo = (F.col("p_partkey") % 100).cast("double") * 1000
    return p.select(F.col("p_partkey").alias("qid"), lo.alias("q_lo"), (lo + F.col("p_size") * 500).alias("q_hi"), F.lit(1.0).alias("weight"), F.lit("price").alias("tag"))


def extent_log(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = doc_extent(spark, sf_dir)
    return d.select(F.col("rid").alias("qid"), (F.col("lo") - F.col("size")).alias("q_lo"), (F.col("hi") + F.col("size")).alias("q_hi"), F.lit(1.0).alias("weight"), F.col("source").alias("tag"))


def to_corners(log: DataFrame) -> DataFrame:
    """Adds x and y: a query as the corner (q_hi, q_lo) of its rectangle."""
    return log.withColumns({"x": numeric_key(log, "q_hi"), "y": numeric_key(log, "q_lo")})

"""Range sets derived from the given tables, each with rid, lo, hi, size and payload."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Ten ranges and two queries of the worked example: fixed values.
FIGURE_RECORDS = [("r1", 2, 9), ("r2", 4, 12), ("r3", 9, 13), ("r4", 1, 3), ("r5", 8, 10), ("r6", 13, 19), ("r7", 16, 21), ("r8", 3, 6), ("r9", 12, 14), ("r10", 5, 18)]
FIGURE_QUERIES = [("q1", 7, 11), ("q2", 17, 20)]


def figure_ten(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame([(i + 1, lo, hi, 1, name) for i, (name, lo, hi) in enumerate(FIGURE_RECORDS)], "rid long, lo long, hi long, size long, name string")


def order_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem")
    g = lines.groupBy(F.col("l_orderkey").alias("rid"))
    return g.agg(F.min("l_shipdate").alias("lo"), F.max("l_shipdate").alias("hi"), (F.count("*") * 64).alias("size"), F.count("*").alias("n_lines"), F.sum("l_quantity").alias("quantity"))


def fulfil_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = table(spark, sf_dir, "lineitem")
    # (l_orderkey, l_linenumber) repeats: number the repeats by everything else
    rest = [c for c in lines.columns if c not in ("l_orderkey", "l_linenumber")]
    again = F.row_number().over(Window.partitionBy("l_orderkey", "l_linenumber").orderBy(*rest))
    lines = lines.withColumn("again", again)
    both = lines.join(table(spark, sf_dir, "orders"), F.col("l_orderkey") == F.col("o_orderkey"))
    rid = (F.col("l_orderkey") * 16 + F.col("l_linenumber")) * 64 + F.col("again")
    return both.select(
        rid.alias("rid"),
        F.least("o_orderdate", "l_shipdate").alias("lo"),
        F.greatest("o_orderdate", "l_shipdate").alias("hi"),
        (F.length("o_orderpriority") + 64).cast("long").alias("size"),
        "o_orderkey", "o_custkey", "o_orderpriority", "o_totalprice", "l_quantity", "l_extendedprice", "l_returnflag",
    )


def _sessions(spark: SparkSession, sf_dir: str, gap_hours: int = 6) -> DataFrame:
    events = table(spark, sf_dir, "events")
    by_user = Window.partitionBy("user_id").orderBy("ts", "event_id")
    late = F.col("ts") > F.lag("ts").over(by_user) + F.expr(f"INTERVAL {gap_hours} HOURS")
    return events.withColumn("session", F.sum(F.coalesce(late, F.lit(False)).cast("int")).over(by_user))


EVENT = ("event_id", "ts", "event_type", "value", "props")


def _nested(rows: DataFrame, *keys: str) -> DataFrame:
    return rows.groupBy(*keys).agg(
        F.min("ts").alias("lo"),
        F.max("ts").alias("hi"),
        F.sum(F.length("props") + 32).cast("long").alias("size"),
        F.array_sort(F.collect_list(F.struct(*EVENT))).alias("events"),
    )


def session_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _nested(_sessions(spark, sf_dir), "user_id", "session").select((F.col("user_id") * 100000 + F.col("session")).alias("rid"), "lo", "hi", "size", "events")


def user_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _nested(table(spark, sf_dir, "events"), "user_id").select(F.col("user_id").alias("rid"), "lo", "hi", "size", "events")


def customer_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = table(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("rid"))
    spans = g.agg(F.min("o_orderdate").alias("lo"), F.max("o_orderdate").alias("hi"), (F.count("*") * 32).alias("size"))
    people = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("rid"), "c_mktsegment", "c_nationkey")
    lands = table(spark, sf_dir, "nation").select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_name").alias("nation"))
    return spans.join(people, "rid").join(lands, "c_nationkey").select("rid", "lo", "hi", "size", "c_mktsegment", "nation")


def event_point(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.select(F.col("event_id").alias("rid"), F.col("ts").alias("lo"), F.col("ts").alias("hi"), F.lit(32).cast("long").alias("size"), "user_id", "event_type", "value")


def price_span(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = table(spark, sf_dir, "lineitem").groupBy(F.col("l_orderkey").alias("rid"))
    return g.agg(F.min("l_extendedprice").alias("lo"), F.max("l_extendedprice").alias("hi"), (F.count("*") * 64).alias("size"), F.count("*").alias("n_lines"))


def doc_extent(spark: SparkSession, sf_dir: str, run: int = 4096) -> DataFrame:
    """Extents of documents laid end to end per source; two-level running sums, so no source meets in one task."""
    docs = table(spark, sf_dir, "documents").select("doc_id", "source", "lang", "n_chars").withColumn("run", F.floor(F.col("doc_id") / run))
    runs = docs.groupBy("source", "run").agg(F.sum("n_chars").alias("total"))
    before = Window.partitionBy("source").orderBy("run").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.select("source", "run", F.coalesce(F.sum("total").over(before), F.lit(0)).alias("base"))
    inner = Window.partitionBy("source", "run").orderBy("doc_id").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    hi = F.col("base") + F.sum("n_chars").over(inner)
    toxic = table(spark, sf_dir, "labels").select("doc_id", "toxic")
    out = docs.join(runs, ["source", "run"]).withColumn("hi", hi).join(toxic, "doc_id", "left")
    return out.select(F.col("doc_id").alias("rid"), (F.col("hi") - F.col("n_chars") + 1).alias("lo"), "hi", F.col("n_chars").alias("size"), "source", "lang", "toxic")


def conv_extent(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("rid"))
    return g.agg(F.min("turn").alias("lo"), F.max("turn").alias("hi"), F.sum(F.length("text")).alias("size"), F.array_sort(F.collect_list(F.struct("turn", "role", "text"))).alias("turns"))


def vec_extent(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("rid"), F.array_min("embedding").alias("lo"), F.array_max("embedding").alias("hi"), F.lit(256).cast("long").alias("size"), "label")

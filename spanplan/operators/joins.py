"""Joins of ranges with ranges and queries, and layout-independent range operations."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.ranges import overlaps
from ..plans.metrics import running


def overlap_join_nested(records: DataFrame, log: DataFrame) -> DataFrame:
    """(qid, rid) by a nested loop over the smaller side. For small logs."""
    r, q = records.select("rid", "lo", "hi"), log.select("qid", "q_lo", "q_hi")
    return r.join(q, overlaps(F.col("lo"), F.col("hi"), F.col("q_lo"), F.col("q_hi"))).select("qid", "rid")


def overlap_join_binned(records: DataFrame, log: DataFrame, width: float) -> DataFrame:
    """(qid, rid) of overlaps by an equi-join on bins; records and queries have numeric bounds (x, y) and (qx, qy).

    A pair is emitted only in the bin of the later of the two beginnings, so no pair comes twice.
    """
    r = records.select("rid", "x", "y").withColumn("bin", F.explode(F.sequence(F.floor(F.col("x") / width), F.floor(F.col("y") / width))))
    q = log.select("qid", "qx", "qy").withColumn("bin", F.explode(F.sequence(F.floor(F.col("qx") / width), F.floor(F.col("qy") / width))))
    both = r.join(q, "bin").where((F.col("x") <= F.col("qy")) & (F.col("y") >= F.col("qx")))
    return both.where(F.floor(F.greatest("x", "qx") / width) == F.col("bin")).select("qid", "rid")


def interval_join(a: DataFrame, b: DataFrame, width: float) -> DataFrame:
    """(rid, other) of overlapping records of two sets with numeric x, y."""
    other = b.select(F.col("rid").alias("qid"), F.col("x").alias("qx"), F.col("y").alias("qy"))
    return overlap_join_binned(a, other, width).select("rid", F.col("qid").alias("other"))


#: What records add up to: rows, rows with an id, and the sum of their ids (which may pass the range of long on the way).
TOTALS = ("n", "known", "ids")


def _ends(df: DataFrame, lo, hi, columns: list) -> DataFrame:
    """Two rows a range: side 0 at lo and side 1 at hi. Ranges without a bound go; one that ends before it begins is an error."""
    whole = F.when(lo <= hi, F.lit(True)).when(lo > hi, F.raise_error("a range ends before it begins").cast("boolean"))
    both = F.array(F.struct(F.lit(0).alias("side"), lo.alias("at")), F.struct(F.lit(1).alias("side"), hi.alias("at")))
    return df.where(whole).select(*columns, F.inline(both))


def ends_of_records(records: DataFrame, by: tuple = (), rid: str = "rid", lo: str = "lo", hi: str = "hi") -> DataFrame:
    """(by, side, at, totals): what begins at each distinct beginning (side 0) and ends at each distinct end (side 1)."""
    sums = F.count("*").alias("n"), F.count("rid").alias("known"), F.sum(F.col("rid").cast("decimal(19,0)")).alias("ids")
    return _ends(records, F.col(lo), F.col(hi), [*by, F.col(rid).alias("rid")]).groupBy(*by, "side", "at").agg(*sums)


def ends_of_queries(ranges: DataFrame, by: tuple = ()) -> DataFrame:
    """(by, q_lo, q_hi, side, at): where each range of queries looks, at beginnings up to q_hi (side 0) and at ends before q_lo (side 1)."""
    asked = _ends(ranges, F.col("q_lo"), F.col("q_hi"), [*by, "q_lo", "q_hi"])
    return asked.withColumns({"side": 1 - F.col("side")})


def running_totals(values: DataFrame, asked: DataFrame, by: tuple) -> DataFrame:
    """(q_lo, q_hi, side, totals): for each asked end the sum of the values up to it (side 0) or before it (side 1), inside one group of `by`."""
    # among equals a beginning counts and an end doesn't
    kinds = {f.name: f.dataType for f in [*values.schema, *asked.schema]}
    none = [F.lit(None).cast(kinds[c]).alias(c) for c in ("q_lo", "q_hi")], [F.lit(None).cast(kinds[c]).alias(c) for c in TOTALS]
    rows = values.select(*by, "side", "at", F.col("side").alias("turn"), F.lit(False).alias("ask"), *none[0], *TOTALS)
    rows = rows.union(asked.select(*by, "side", "at", 1 - F.col("side"), F.lit(True), "q_lo", "q_hi", *none[1]))
    upto = Window.partitionBy(*by, "side").orderBy("at", "turn").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return rows.select("ask", "q_lo", "q_hi", "side", *(F.sum(c).over(upto).alias(c) for c in TOTALS)).where("ask").drop("ask")


def totals_of_log(found: DataFrame, log: DataFrame) -> DataFrame:
    """(qid, n, ids) of the queries that overlap records: how many, and the sum of their ids.

    found: (q_lo, q_hi, side, totals) in any number of pieces. Records that begin by a query's end, less those that end before
    its beginning, are those that overlap it, as the latter are among the former.
    """
    signed = (F.sum(F.when(F.col("side") == 0, F.col(c)).otherwise(-F.col(c))).alias(c) for c in TOTALS)
    per = found.groupBy("q_lo", "q_hi").agg(*signed).where("n > 0")
    each = log.select("qid", "q_lo", "q_hi").join(per, ["q_lo", "q_hi"]).groupBy("qid")
    return each.agg(F.sum("n").alias("n"), F.when(F.sum("known") > 0, F.sum("ids")).cast("long").alias("ids"))


def overlap_totals_nested(records: DataFrame, log: DataFrame) -> DataFrame:
    """(qid, n, ids) as the pairs of overlap_join_nested add up, by nested loops over totals.

    Bounds of records are dealt to runs that are cut at quantiles of the queries' distinct bounds, as many as the root of their
    number. A bound of a query meets the totals of all runs before its own in a nested loop, and single bounds in its own run only.
    """
    values, asked = ends_of_records(records), ends_of_queries(log.select("q_lo", "q_hi").distinct())
    bounds = asked.select("side", "at").distinct()
    runs = max(1, math.isqrt(bounds.count() // 2))
    cuts = bounds.groupBy("side").agg(F.percentile_approx("at", [k / runs for k in range(1, runs + 1)], 10 * runs + 100).alias("cuts"))
    # fixed here: quantiles that are found again may differ, and all sides must be cut alike
    cuts = log.sparkSession.createDataFrame(cuts.collect(), cuts.schema)

    def with_run(ends: DataFrame) -> DataFrame:
        # runs of both sides are numbered in one row, so that a range of numbers says which totals come before
        first = F.col("side") * (runs + 1)
        return ends.join(F.broadcast(cuts), "side").withColumns({"first": first, "run": first + F.size(F.filter("cuts", lambda c: c < F.col("at")))}).drop("cuts")

    values, asked = with_run(values), with_run(asked)
    sums = values.groupBy(F.col("run").alias("_run")).agg(*(F.sum(c).alias(c) for c in TOTALS))
    whole = asked.join(F.broadcast(sums), (F.col("_run") >= F.col("first")) & (F.col("_run") < F.col("run")))
    near = values.select(F.col("run"), F.col("at").alias("_at"), *TOTALS)
    own = asked.join(near, "run").where((F.col("_at") < F.col("at")) | ((F.col("_at") == F.col("at")) & (F.col("side") == 0)))
    columns = "q_lo", "q_hi", "side", *TOTALS
    return totals_of_log(whole.select(*columns).union(own.select(*columns)), log)


def overlap_totals_binned(records: DataFrame, log: DataFrame, width: float) -> DataFrame:
    """(qid, n, ids) as the pairs of overlap_join_binned add up: totals of all bins before a query's bound, and running sums in its own bin."""
    log = log.select("qid", F.col("qx").alias("q_lo"), F.col("qy").alias("q_hi"))
    bin_of = F.floor(F.col("at") / width)
    values = ends_of_records(records, lo="x", hi="y").withColumn("bin", bin_of)
    asked = ends_of_queries(log.select("q_lo", "q_hi").distinct()).withColumn("bin", bin_of)
    own = running_totals(values, asked, ("bin",))
    # one row a side and bin; bins that only queries have hold nothing
    bins = values.select("side", "bin", *TOTALS).unionByName(asked.select("side", "bin").distinct(), allowMissingColumns=True)
    bins = bins.groupBy("side", "bin").agg(*(F.sum(c).alias(c) for c in TOTALS))
    earlier = Window.partitionBy("side").orderBy("bin").rowsBetween(Window.unboundedPreceding, -1)
    before = asked.join(bins.select("side", "bin", *(F.sum(c).over(earlier).alias(c) for c in TOTALS)), ["side", "bin"])
    return totals_of_log(own.union(before.select(*own.columns)), log)


def asof(left: DataFrame, right: DataFrame, by: list[str], at: str, right_at: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the last right row of its key at or before it; null where there is none."""
    a = left.select(*by, F.col(at).alias("_at"), F.lit(1).alias("_turn"), F.struct(*left.columns).alias("_row"), F.lit(None).cast(right.select(F.struct(*values)).schema[0].dataType).alias("_held"))
    b = right.select(*by, F.col(right_at).alias("_at"), F.lit(0).alias("_turn"), F.lit(None).cast(a.schema["_row"].dataType).alias("_row"), F.struct(*values).alias("_held"))
    order = Window.partitionBy(*by).orderBy("_at", "_turn").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = a.union(b).withColumn("_held", F.last("_held", ignorenulls=True).over(order)).where("_turn = 1")
    return found.select("_row.*", *(F.col(f"_held.{v}").alias(f"asof_{v}") for v in values))


def asof_small(left: DataFrame, right: DataFrame, at: str, right_at: str, value: str) -> DataFrame:
    """left with the value of the last right row at or before it, for a right side of a few rows (versions): no shuffle of left."""
    rows = right.select(F.col(right_at), F.col(value)).orderBy(right_at).collect()
    if not rows:
        return left.withColumn(value, F.lit(None).cast(right.schema[value].dataType))
    held = F.array(*(F.struct(F.lit(r[0]).cast(right.schema[right_at].dataType).alias("at"), F.lit(r[1]).alias("v")) for r in rows))
    return left.withColumn(value, F.try_element_at(F.filter(held, lambda r: r.at <= F.col(at)), F.lit(-1)).v)


def touched(records: DataFrame, cells: DataFrame, cold: bool = False) -> DataFrame:
    """Records that some query meets, or that none does (cold). records and cells carry exact corner values.

    A record is met if some query with an end at or after its beginning begins by its end: the smallest beginning over
    queries that end no sooner decides, so a running minimum over distinct query ends replaces a range join.
    """
    q = cells.groupBy((-F.col("qy").cast("double")).alias("at")).agg(F.min(F.col("qx").cast("double")).alias("v"))
    starts = records.select((-F.col("x").cast("double")).alias("at")).distinct()
    held = running(q, starts, "min").select((-F.col("at")).alias("_x"), F.col("upto").alias("_least"))
    both = records.join(held, F.col("x").cast("double") == F.col("_x"), "left")
    met = F.coalesce(F.col("_least") <= F.col("y"), F.lit(False))
    return both.where(~met if cold else met).select(*records.columns)


def active_over_time(cells: DataFrame) -> DataFrame:
    """(g, alive): how many records are alive in each cell of one axis, from starts and ends per cell.

    cells: (a, b, n) with the records' first and last cell; +1 and -1 are added up, then run along the axis.
    """
    step = cells.select(F.col("a").alias("g"), F.col("n").alias("d")).union(cells.select(F.col("b") + 1, -F.col("n")))
    step = step.groupBy("g").agg(F.sum("d").alias("d"))
    # one row a cell of the axis
    return step.select("g", F.sum("d").over(Window.orderBy("g")).alias("alive"))

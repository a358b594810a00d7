"""Measures: what a log reads through a layout, what it had to, and the reductions in between."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .constraints import masses
from .cost import layout_cost
from .summary import SummaryGrid


def scanned(layout, s: SummaryGrid, kind: str = "bytes") -> float:
    return layout_cost(layout, s, kind)


def unneeded(layout, s: SummaryGrid, kind: str = "bytes") -> float:
    return scanned(layout, s, kind) - s.relevant(kind)


def reduction(layout, s: SummaryGrid, kind: str = "bytes", of: str = "unneeded") -> float | None:
    """Share of the reading without a layout that is saved: of the unneeded part, or of all."""
    whole = s.queries * s.total(kind)
    if of == "unneeded":
        waste = whole - s.relevant(kind)
        return 1 - unneeded(layout, s, kind) / waste if waste else None
    return 1 - scanned(layout, s, kind) / whole if whole else None


def gain_over(layout, base, s: SummaryGrid, kind: str = "bytes") -> float | None:
    """Share of the base layout's unneeded reading that is saved; 1 is all of it."""
    waste = unneeded(base, s, kind)
    return 1 - unneeded(layout, s, kind) / waste if waste else None


def gain_points(layout, base, s: SummaryGrid, kind: str = "bytes") -> float | None:
    a, b = reduction(layout, s, kind), reduction(base, s, kind)
    return None if a is None or b is None else a - b


def skew(layout, s: SummaryGrid, least: float = 0.0, kind: str = "bytes") -> dict:
    held = masses(layout.blocks(), s, kind)
    return {"max_over_mean": float(held.max() / held.mean()) if held.mean() else 0.0, "below_least": float((held < least).mean())}


def resolution_floor(s: SummaryGrid, exact_relevant: float, kind: str = "bytes") -> float:
    """What any layout on this plane reads beyond need, as cells that a query cuts are read whole."""
    return s.relevant(kind) - exact_relevant


MEASURES = "planner string, k_target int, k_actual int, scanned double, relevant double, unneeded double, reduction_unneeded double, reduction_total double, gain_over_uniform double, gain_points double, count_ratio double, seconds double"


def measure(plan, s: SummaryGrid, base=None, kind: str = "bytes") -> tuple:
    """One row of MEASURES."""
    lay = plan.layout
    return (
        plan.planner, plan.k_target, plan.k_actual, scanned(lay, s, kind), s.relevant(kind), unneeded(lay, s, kind), reduction(lay, s, kind), reduction(lay, s, kind, "total"),
        gain_over(lay, base.layout, s, kind) if base else None, gain_points(lay, base.layout, s, kind) if base else None, plan.k_actual / plan.k_target, plan.seconds,
    )


def relevant_per_query(points: DataFrame, corners: DataFrame, weight: str | None = None) -> DataFrame:
    """(qid, relevant, total): records (or their weight) that overlap each query, without a range join.

    All records less those that begin after the query's end and those that end before its beginning; a record can't do both.
    """
    w = F.sum(weight) if weight else F.count("*")
    total = points.agg(F.coalesce(w, F.lit(0)).alias("total"))
    asked = corners.select("qid", F.col("x").cast("double").alias("_x"), F.col("y").cast("double").alias("_y"))

    def upto(side: str, inclusive: bool) -> DataFrame:
        values = points.groupBy(F.col(side).cast("double").alias("at")).agg(w.alias("v"))
        return running(values, asked.select(F.col(f"_{side}").alias("at")).distinct(), "sum", inclusive)

    # begun by the query's end, less those that ended before its beginning
    begun = upto("x", True).select(F.col("at").alias("_x"), F.col("upto").alias("_begun"))
    ended = upto("y", False).select(F.col("at").alias("_y"), F.col("upto").alias("_ended"))
    found = asked.join(begun, "_x").join(ended, "_y").crossJoin(F.broadcast(total))
    return found.select("qid", (F.coalesce("_begun", F.lit(0)) - F.coalesce("_ended", F.lit(0))).cast("long").alias("relevant"), "total")


#: Distinct values in a run, about: what one task sorts.
RUN_ROWS = 1 << 20


def running(values: DataFrame, asked: DataFrame, how: str, inclusive: bool = True, run_rows: int | None = None) -> DataFrame:
    """(at, upto) for each asked `at`: the sum or min of v over values (at, v) at most (or below) it; null where there are none.

    `at` are distinct doubles on both sides. Runs are cut at quantiles of the values, so each holds about run_rows of them however they
    are spread; run totals are one row a run.
    """
    run_rows = run_rows or RUN_ROWS
    fold = {"sum": F.sum, "min": F.min}[how]
    runs = -(-values.count() // run_rows)
    cuts = [] if runs <= 1 else sorted(set(values.agg(F.percentile_approx("at", [k / runs for k in range(1, runs)], 10 * runs + 100)).first()[0]))
    # two levels of cuts, so that a row meets about twice their number's root
    side = max(1, int(np.ceil(np.sqrt(len(cuts) + 1))))
    groups = [cuts[k : k + side] for k in range(0, len(cuts), side)]

    def run_of(at):
        if not cuts:
            return F.lit(0)
        tops, inner = F.lit(np.array([g[-1] for g in groups])), F.array(*(F.array(*map(F.lit, g)) for g in groups), F.array().cast("array<double>"))
        g = F.size(F.filter(tops, lambda c: c < at))
        return g * side + F.size(F.filter(F.element_at(inner, g + 1), lambda c: c < at))

    # an asked row comes behind equal values if they count, before them if not
    kind = values.schema["v"].dataType
    rows = values.select("at", F.lit(0 if inclusive else 1).alias("turn"), F.lit(False).alias("ask"), "v")
    rows = rows.union(asked.select("at", F.lit(1 if inclusive else 0), F.lit(True), F.lit(None).cast(kind))).withColumn("run", run_of(F.col("at")))
    per = rows.groupBy("run").agg(fold("v").alias("t"))
    base = per.select("run", fold("t").over(Window.orderBy("run").rowsBetween(Window.unboundedPreceding, -1)).alias("base"))
    inner = Window.partitionBy("run").orderBy("at", "turn").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    found = rows.withColumn("own", fold("v").over(inner)).join(F.broadcast(base), "run").where("ask")
    both = F.coalesce("base", F.lit(0)) + F.coalesce("own", F.lit(0)) if how == "sum" else F.least("base", "own")
    return found.select("at", (F.when(F.col("base").isNotNull() | F.col("own").isNotNull(), both) if how == "sum" else both).alias("upto"))


def selectivity(per_query: DataFrame, bins: int = 10) -> DataFrame:
    """Adds selectivity, the share of records that a query may skip, and its bin."""
    s = F.lit(1.0) - F.col("relevant") / F.col("total")
    return per_query.withColumn("selectivity", s).withColumn("bin", F.least(F.lit(bins - 1), F.floor(s * bins)).cast("int"))


def per_query_scan(layout, s: SummaryGrid, kind: str = "records") -> pd.DataFrame:
    """Per corner cell: what a query there reads through the layout and had to read, for every corner of the summary."""
    blocks = layout.blocks()
    mass = masses(blocks, s, kind)
    table = s.n if kind == "records" else s.bytes
    rows = []
    for cx, cy, w in zip(s.cx.tolist(), s.cy.tolist(), s.weight.tolist(), strict=True):
        met = (blocks[:, 0] <= cx) & (blocks[:, 3] >= cy)
        x, y = min(cx, s.nx), min(cy, s.ny + 1)
        rows.append((cx, cy, w, float(mass[met].sum()), float(table[x, s.ny] - table[x, y - 1]), int(met.sum())))
    return pd.DataFrame(rows, columns=["cx", "cy", "weight", "scanned", "relevant", "parts"])


def distance(old: np.ndarray, new: np.ndarray) -> float:
    """Half the L1 distance of two normalised hit matrices: 0 same, 1 disjoint."""
    a, b = (m / m.sum() if m.sum() else m for m in (old, new))
    return float(np.abs(a - b).sum() / 2)

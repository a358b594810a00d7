"""The processes of a store in time: planning on schedule or on drift, partitioning, loading."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.ranges import RangeSpec, to_points
from ..plans import gridspec, metrics, summary
from ..plans.planners import PLANNERS
from ..sources.workload import to_corners


def plan_job(spark: SparkSession, records: DataFrame, log: DataFrame, k_target: int, planner: str = "greedy_tree", nx: int = 1200, ny: int = 500, spec: RangeSpec = RangeSpec(), **kw):
    """Analyser and planner: (plan, summary). Only bounds and sizes of the records are read."""
    s = summary.summarise(spark, records, log, nx, ny, spec)
    return PLANNERS[planner](s, k_target, **kw), s


def hit_matrix(corners: DataFrame, grid: gridspec.GridSpec) -> np.ndarray:
    out = np.zeros((grid.nx + 1, grid.ny + 2))
    for r in summary.query_cells(corners, grid).collect():  # at most one row a cell of the plane
        out[r.cx, r.cy] = r.hits
    return out


def drift(old_log: DataFrame, new_log: DataFrame, grid: gridspec.GridSpec) -> float:
    """How far two logs are apart on the plane: 0 the same, 1 disjoint."""
    return metrics.distance(hit_matrix(to_corners(old_log), grid), hit_matrix(to_corners(new_log), grid))


def outside(records: DataFrame, grid: gridspec.GridSpec, spec: RangeSpec = RangeSpec()) -> float:
    """Share of records beyond the planned domain: another sign that a plan is old."""
    p = to_points(records, spec)
    out = (F.col("x") < grid.x_low) | (F.col("x") > grid.x_high) | (F.col("y") < grid.y_low) | (F.col("y") > grid.y_high)
    return p.agg(F.avg(out.cast("double"))).first()[0] or 0.0


@dataclass
class Schedule:
    """Planning every `plan_every` partitionings, or sooner when the log has moved by `threshold`."""

    plan_every: int = 7
    threshold: float = 0.3
    since_plan: int = 0

    def due(self, moved: float = 0.0) -> bool:
        self.since_plan += 1
        if self.since_plan >= self.plan_every or moved > self.threshold:
            self.since_plan = 0
            return True
        return False


def merge_by_id(rows: DataFrame, nested: str | None = None, spec: RangeSpec = RangeSpec()) -> DataFrame:
    """Rows of one id as one: the widest range, summed size, and nested entries together. A grown record moves to its new block."""
    aggs = [F.min(spec.lo).alias(spec.lo), F.max(spec.hi).alias(spec.hi)]
    if spec.size:
        aggs.append(F.sum(spec.size).alias(spec.size))
    if nested:
        aggs.append(F.array_sort(F.flatten(F.collect_list(nested))).alias(nested))
    done = {spec.rid, spec.lo, spec.hi, spec.size, nested}
    aggs += [F.max(c).alias(c) for c in rows.columns if c not in done]
    return rows.groupBy(spec.rid).agg(*aggs).select(*rows.columns)

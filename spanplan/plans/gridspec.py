"""The resolution of the plane: cell edges on both axes, and the cells of points and query corners."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class GridSpec:
    """nx by ny cells. Edges are uniform between low and high unless inner edges are given."""

    nx: int
    ny: int
    x_low: float
    x_high: float
    y_low: float
    y_high: float
    x_inner: tuple[float, ...] | None = None
    y_inner: tuple[float, ...] | None = None

    def _cell(self, at: Column, axis: str) -> Column:
        """1 .. n, where the outermost cells are open; inner cells hold their lower edge."""
        n, low, high, inner = (self.nx, self.x_low, self.x_high, self.x_inner) if axis == "x" else (self.ny, self.y_low, self.y_high, self.y_inner)
        if inner is not None:
            # the edges are a literal array of a fixed size
            edges = F.lit(np.asarray(inner, dtype=float))
            found = F.size(F.filter(edges, lambda e: e <= at.cast("double"))) + 1
            return found.cast("int")
        if high <= low:
            return F.lit(1)
        step = F.floor((at.cast("double") - F.lit(float(low))) * F.lit(float(n)) / F.lit(float(high - low)))
        return F.least(F.lit(n), F.greatest(F.lit(1), step + 1)).cast("int")

    def with_cells(self, points: DataFrame) -> DataFrame:
        """Adds gx and gy to rows with x and y."""
        return points.withColumns({"gx": self._cell(F.col("x"), "x"), "gy": self._cell(F.col("y"), "y")})

    def with_corners(self, corners: DataFrame) -> DataFrame:
        """Adds cx (0 where the query ends before everything) and cy (ny + 1 where it begins after everything)."""
        cx = F.when(F.col("x") < F.lit(self.x_low), 0).otherwise(self._cell(F.col("x"), "x"))
        cy = F.when(F.col("y") > F.lit(self.y_high), self.ny + 1).otherwise(self._cell(F.col("y"), "y"))
        return corners.withColumns({"cx": cx.cast("int"), "cy": cy.cast("int")})

    def edge(self, axis: str, k: int) -> float:
        """The edge behind cell k (0: before the first)."""
        n, low, high, inner = (self.nx, self.x_low, self.x_high, self.x_inner) if axis == "x" else (self.ny, self.y_low, self.y_high, self.y_inner)
        if k <= 0:
            return low
        if k >= n:
            return high
        return inner[k - 1] if inner is not None else low + (high - low) * k / n


def domain(points: DataFrame) -> tuple[float, float, float, float]:
    r = points.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    return tuple(0.0 if v is None else v for v in r)


def uniform(points: DataFrame, nx: int = 1200, ny: int = 500, bounds=None) -> GridSpec:
    return GridSpec(nx, ny, *(bounds or domain(points)))


def quantile(points: DataFrame, nx: int, ny: int, accuracy: int = 10_000) -> GridSpec:
    """Edges at approximate quantiles; repeated quantiles are one edge, so the plane may be coarser."""
    bounds = domain(points)
    r = points.agg(
        F.percentile_approx("x", [k / nx for k in range(1, nx)] or [0.5], accuracy), F.percentile_approx("y", [k / ny for k in range(1, ny)] or [0.5], accuracy)
    ).first()
    x, y = (tuple(sorted({float(v) for v in (r[i] or []) if v > low})) for i, low in ((0, bounds[0]), (1, bounds[2])))
    return GridSpec(len(x) + 1, len(y) + 1, *bounds, x, y)


def natural(points: DataFrame, unit: float) -> GridSpec:
    """One cell for each unit between the least and the greatest bound, on both axes."""
    x0, x1, y0, y1 = domain(points)
    low, high = min(x0, y0), max(x1, y1)
    n = int(round((high - low) / unit)) + 1
    inner = tuple(low + unit * k for k in range(1, n))
    return GridSpec(n, n, low, high, low, high, inner, inner)

"""Summaries of records and queries on the plane: one distributed pass each, then constant-time lookups.

Everything a planner asks is answered from matrices of the plane's size, whatever the number of rows.
"""

from __future__ import annotations

import time

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.ranges import RangeSpec, to_points
from ..sources.workload import to_corners
from .gridspec import GridSpec


def record_cells(points: DataFrame, grid: GridSpec, size: str | None = "size", sample: float | None = None, seed: int = 42) -> DataFrame:
    """(gx, gy, n, bytes) of the cells that hold records, in one pass; a sample's counts are scaled up."""
    if sample is not None:
        points = points.sample(sample, seed)
    bytes_ = F.sum(size) if size else F.count("*")
    cells = grid.with_cells(points).groupBy("gx", "gy").agg(F.count("*").alias("n"), bytes_.cast("long").alias("bytes"))
    if sample is not None:
        cells = cells.withColumns({c: F.round(F.col(c) / sample).cast("long") for c in ("n", "bytes")})
    return cells


def query_cells(corners: DataFrame, grid: GridSpec) -> DataFrame:
    """(cx, cy, hits): the weight of the queries in each corner cell."""
    weight = F.sum("weight") if "weight" in corners.columns else F.count("*")
    return grid.with_corners(corners).groupBy("cx", "cy").agg(weight.cast("double").alias("hits"))


def combined(*cells: DataFrame) -> DataFrame:
    """Cells of several batches on one grid, added up: a new batch never makes old rows be read again."""
    out = cells[0]
    for c in cells[1:]:
        out = out.unionByName(c)
    keys = out.columns[:2]
    return out.groupBy(*keys).agg(*(F.sum(c).alias(c) for c in out.columns[2:]))


def prefix_sql(cells: DataFrame, grid: GridSpec) -> DataFrame:
    """(gx, gy, n): records in all cells up to (gx, gy), for every cell, by two windows. The plane bounds the rows."""
    from pyspark.sql import Window

    spark = cells.sparkSession
    every = spark.range(grid.nx * grid.ny).select((F.floor(F.col("id") / grid.ny) + 1).cast("int").alias("gx"), (F.col("id") % grid.ny + 1).cast("int").alias("gy"))
    dense = every.join(cells.select("gx", "gy", "n"), ["gx", "gy"], "left").fillna(0, ["n"])
    up = Window.partitionBy("gx").orderBy("gy").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    along = Window.partitionBy("gy").orderBy("gx").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return dense.withColumn("n", F.sum("n").over(up)).withColumn("n", F.sum("n").over(along))


def _prefix(dense: np.ndarray) -> np.ndarray:
    """A matrix with a zero row and column in front: sums over all cells up to each."""
    out = np.zeros((dense.shape[0] + 1, dense.shape[1] + 1), dtype=dense.dtype)
    np.cumsum(np.cumsum(dense, axis=0), axis=1, out=out[1:, 1:])
    return out


def _block_sum(prefix: np.ndarray, x1, y1, x2, y2):
    return prefix[x2, y2] - prefix[x1 - 1, y2] - prefix[x2, y1 - 1] + prefix[x1 - 1, y1 - 1]


class DominanceHits:
    """Queries that meet a block: all query rectangles share the plane's top-left corner, so those with cx >= x1 and cy <= y2."""

    def __init__(self, nx: int, ny: int, cx: np.ndarray, cy: np.ndarray, weight: np.ndarray):
        dense = np.zeros((nx + 2, ny + 2))
        np.add.at(dense, (cx, cy), weight)
        self.table = np.cumsum(np.cumsum(dense[::-1], axis=0)[::-1], axis=1)

    def hits(self, x1, y1, x2, y2):
        return self.table[x1, y2]


class EulerHistogram:
    """Queries that meet a block, as cells minus inner edges plus inner vertices: each query counts once.

    Works for any rectangles; built from corner differences in time of queries plus cells.
    """

    def __init__(self, nx: int, ny: int, x1, y1, x2, y2, weight):
        x1, y1, x2, y2 = (np.asarray(v) for v in (x1, y1, x2, y2))
        weight = np.asarray(weight, dtype=float)
        some = (x2 >= x1) & (y2 >= y1)
        x1, y1, x2, y2, weight = (v[some] for v in (x1, y1, x2, y2, weight))

        def plane(ex: int, ey: int) -> np.ndarray:
            """Sums over cells (0, 0), edges between columns (1, 0) or rows (0, 1), or vertices (1, 1)."""
            step = np.zeros((nx + 2, ny + 2))
            for px, sx in ((x1, 1), (x2 + 1 - ex, -1)):
                for py, sy in ((y1, 1), (y2 + 1 - ey, -1)):
                    np.add.at(step, (px, py), sx * sy * weight)
            return _prefix(np.cumsum(np.cumsum(step, axis=0), axis=1)[1:-1, 1:-1])

        self.faces, self.columns, self.rows, self.vertices = plane(0, 0), plane(1, 0), plane(0, 1), plane(1, 1)

    @classmethod
    def from_corners(cls, nx: int, ny: int, cx, cy, weight) -> EulerHistogram:
        one = np.ones(len(cx), dtype=int)
        return cls(nx, ny, one, cy, cx, one * ny, weight)

    def hits(self, x1, y1, x2, y2):
        return (
            _block_sum(self.faces, x1, y1, x2, y2)
            - _block_sum(self.columns, x1, y1, x2 - 1, y2)
            - _block_sum(self.rows, x1, y1, x2, y2 - 1)
            + _block_sum(self.vertices, x1, y1, x2 - 1, y2 - 1)
        )


class SummaryGrid:
    """What the planners see: record counts, bytes and query hits of any block, in constant time."""

    def __init__(self, n: np.ndarray, bytes_: np.ndarray, cx, cy, weight, grid: GridSpec | None = None, hits: str = "dominance"):
        self.nx, self.ny = n.shape
        self.grid = grid
        self.n, self.bytes = _prefix(n.astype(np.float64)), _prefix(bytes_.astype(np.float64))
        self.cx, self.cy, self.weight = (np.asarray(v) for v in (cx, cy, weight))
        self.queries = float(self.weight.sum())
        make = DominanceHits if hits == "dominance" else EulerHistogram.from_corners
        self.hit_table = make(self.nx, self.ny, self.cx, self.cy, self.weight)
        self.seconds = 0.0

    def mass(self, x1, y1, x2, y2, kind: str = "bytes"):
        return _block_sum(self.n if kind == "records" else self.bytes, x1, y1, x2, y2)

    def hits(self, x1, y1, x2, y2):
        return self.hit_table.hits(x1, y1, x2, y2)

    def total(self, kind: str = "bytes") -> float:
        return float((self.n if kind == "records" else self.bytes)[-1, -1])

    def relevant(self, kind: str = "bytes") -> float:
        """Summed over queries: mass of the cells that a query's rectangle holds (cell resolution)."""
        p = self.n if kind == "records" else self.bytes
        cx, cy = np.minimum(self.cx, self.nx), np.minimum(self.cy, self.ny + 1)
        inside = p[cx, self.ny] - p[cx, cy - 1]
        return float((self.weight * inside).sum())

    def coarsened(self, factor: float, mode: str = "coarsen") -> SummaryGrid:
        """A plane with `factor` times the cells: merged cells, or a cropped corner. Factors above 1 split cells."""
        side = float(np.sqrt(factor))
        nx, ny = max(1, round(self.nx * side)), max(1, round(self.ny * side))
        if mode == "crop":
            nx, ny = min(nx, self.nx), min(ny, self.ny)
            return SummaryGrid(np.diff(np.diff(self.n, axis=0), axis=1)[:nx, :ny], np.diff(np.diff(self.bytes, axis=0), axis=1)[:nx, :ny], np.minimum(self.cx, nx), np.minimum(self.cy, ny + 1), self.weight)
        to_x, to_y = (np.arange(self.nx) * nx // self.nx), (np.arange(self.ny) * ny // self.ny)
        dense = []
        for p in (self.n, self.bytes):
            d = np.zeros((nx, ny))
            np.add.at(d, (to_x[:, None], to_y[None, :]), np.diff(np.diff(p, axis=0), axis=1))
            dense.append(d)
        cx = np.where(self.cx > 0, to_x[np.maximum(self.cx, 1) - 1] + 1, 0)
        cy = np.where(self.cy <= self.ny, to_y[np.minimum(self.cy, self.ny) - 1] + 1, ny + 1)
        return SummaryGrid(*dense, cx, cy, self.weight)


def collect(cells: DataFrame, corners: DataFrame, grid: GridSpec, hits: str = "dominance") -> SummaryGrid:
    """Brings both summaries to the driver: at most one row a cell of the plane each."""
    began = time.perf_counter()
    c, q = cells.toPandas(), corners.toPandas()
    n, size = np.zeros((grid.nx, grid.ny)), np.zeros((grid.nx, grid.ny))
    n[c.gx.to_numpy() - 1, c.gy.to_numpy() - 1] = c.n.to_numpy()
    size[c.gx.to_numpy() - 1, c.gy.to_numpy() - 1] = c.bytes.to_numpy()
    out = SummaryGrid(n, size, q.cx.to_numpy(), q.cy.to_numpy(), q.hits.to_numpy(), grid, hits)
    out.seconds = time.perf_counter() - began
    return out


def summarise(spark: SparkSession, records: DataFrame, log: DataFrame, nx: int = 1200, ny: int = 500, spec: RangeSpec = RangeSpec(), grid: GridSpec | None = None, hits: str = "dominance") -> SummaryGrid:
    """records and log to a SummaryGrid. Only bounds and size of the records are read."""
    from .gridspec import uniform

    narrow = records.select(*dict.fromkeys(c for c in (spec.rid, spec.lo, spec.hi, spec.size) if c))
    points = to_points(narrow, spec)
    grid = grid or uniform(points, nx, ny)
    return collect(record_cells(points, grid, spec.size), query_cells(to_corners(log), grid), grid, hits)

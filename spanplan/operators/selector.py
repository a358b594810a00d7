"""The selector: which block a record belongs to, and which blocks a query meets."""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.ranges import RangeSpec, to_points
from ..plans.gridspec import GridSpec
from ..plans.layouts import GridLayout, TreeLayout

#: Trees up to this many leaves become one nested expression; larger ones a table of cell runs.
NESTED_LEAVES = 64


def _nested(node, ids: dict) -> Column:
    if node.low is None:
        return F.lit(ids[node.box])
    at = F.col("gx" if node.axis == 0 else "gy") <= node.at
    return F.when(at, _nested(node.low, ids)).otherwise(_nested(node.high, ids))


def block_of_cell(layout, points: DataFrame) -> DataFrame:
    """Adds block_id to rows with gx and gy: border arithmetic, a nested expression, or a broadcast of cell runs."""
    if isinstance(layout, GridLayout):

        def slab(cell: str, borders) -> Column:
            if len(borders) <= NESTED_LEAVES:
                return sum((F.when(F.col(cell) > b, 1).otherwise(0) for b in borders), F.lit(0))
            return F.size(F.filter(F.lit(np.asarray(borders, dtype=np.int32)), lambda b: b < F.col(cell)))

        return points.withColumn("block_id", (slab("gx", layout.x_borders) * (len(layout.y_borders) + 1) + slab("gy", layout.y_borders)).cast("int"))
    blocks = layout.blocks()
    if isinstance(layout, TreeLayout) and len(blocks) <= NESTED_LEAVES:
        return points.withColumn("block_id", _nested(layout.root, {tuple(b): i for i, b in enumerate(blocks.tolist())}).cast("int"))
    # one row a column of the plane and block: at most nx * leaves, and never more than the plane's cells
    runs = [(x, int(y1), int(y2), i) for i, (x1, y1, x2, y2) in enumerate(blocks.tolist()) for x in range(x1, x2 + 1)]
    table = points.sparkSession.createDataFrame(runs, "gx int, y1 int, y2 int, block_id int")
    return points.join(F.broadcast(table), "gx").where("gy BETWEEN y1 AND y2").drop("y1", "y2")


def sub_part(rid: Column, counts: Column, how: str = "hash") -> Column:
    """Which of its block's parts a record goes to, by its id."""
    return F.pmod(F.xxhash64(rid) if how == "hash" else rid, counts).cast("int")


def assign(df: DataFrame, layout, grid: GridSpec, counts: np.ndarray | None = None, spec: RangeSpec = RangeSpec(), split: str = "hash") -> DataFrame:
    """Adds part_id to records; rows stay whole, each in one part.

    split: hash or pmod of the id, or rank (exactly even parts, by rank of the id within its block).
    """
    found = block_of_cell(layout, grid.with_cells(to_points(df, spec)))
    blocks = layout.blocks()
    counts = np.ones(len(blocks), dtype=np.int64) if counts is None else counts
    if (counts == 1).all():
        return found.withColumn("part_id", F.col("block_id")).drop("x", "y", "gx", "gy", "block_id")
    first = np.cumsum(counts) - counts
    facts = F.broadcast(df.sparkSession.createDataFrame([(i, int(a), int(c)) for i, (a, c) in enumerate(zip(first, counts))], "block_id int, first_part int, sub_count int"))
    found = found.join(facts, "block_id")
    if split == "rank":
        # the rank within a block by two levels: a block is too large for one task by definition
        from pyspark.sql import Window

        found = found.withColumn("_cell", F.pmod(F.xxhash64(F.lit(3), spec.rid), F.col("sub_count") * 64))
        n = found.groupBy("block_id", "_cell").agg(F.count("*").alias("_n"))
        n = n.withColumn("_first", F.sum("_n").over(Window.partitionBy("block_id").orderBy("_cell").rowsBetween(Window.unboundedPreceding, -1))).drop("_n")
        rank = F.coalesce("_first", F.lit(0)) + F.row_number().over(Window.partitionBy("block_id", "_cell").orderBy(spec.rid)) - 1
        found = found.join(n, ["block_id", "_cell"]).withColumn("_sub", F.pmod(rank, F.col("sub_count")).cast("int")).drop("_cell", "_first")
    else:
        found = found.withColumn("_sub", sub_part(F.col(spec.rid), F.col("sub_count"), split))
    return found.withColumn("part_id", (F.col("first_part") + F.col("_sub")).cast("int")).drop("x", "y", "gx", "gy", "block_id", "first_part", "sub_count", "_sub")


DESCRIPTORS = "block_id int, part_first int, sub_count int, x1 int, y1 int, x2 int, y2 int, lo_from double, lo_to double, hi_from double, hi_to double, n double, bytes double"


def describe(plan, grid: GridSpec, summary=None) -> list[tuple]:
    """Rows of DESCRIPTORS. Outermost blocks are open-ended: their outer edges are infinite."""
    blocks, counts = plan.layout.blocks(), plan.counts
    first = np.cumsum(counts) - counts
    out = []
    for i, (x1, y1, x2, y2) in enumerate(blocks.tolist()):
        edges = (
            -np.inf if x1 == 1 else grid.edge("x", x1 - 1),
            np.inf if x2 == grid.nx else grid.edge("x", x2),
            -np.inf if y1 == 1 else grid.edge("y", y1 - 1),
            np.inf if y2 == grid.ny else grid.edge("y", y2),
        )
        n, size = (float(summary.mass(x1, y1, x2, y2, k)) for k in ("records", "bytes")) if summary else (0.0, 0.0)
        out.append((i, int(first[i]), int(counts[i]), x1, y1, x2, y2, *map(float, edges), n, size))
    return out


def parts_for(descriptors: list, q_lo: float, q_hi: float) -> list[int]:
    """Parts whose block a query meets: it begins by the query's end and ends after its beginning."""
    found = []
    for d in descriptors:
        if d[7] <= q_hi and d[10] >= q_lo:
            found.extend(range(d[1], d[1] + d[2]))
    return found


def match(log: DataFrame, descriptors: DataFrame) -> DataFrame:
    """(log row, part_id) for each part that a query of the log meets. log has x, y; descriptors are a few thousand rows."""
    d = F.broadcast(descriptors.select("part_first", "sub_count", "lo_from", "hi_to"))
    hit = log.join(d, (F.col("lo_from") <= F.col("x")) & (F.col("hi_to") >= F.col("y")))
    return hit.withColumn("part_id", F.explode(F.sequence("part_first", F.col("part_first") + F.col("sub_count") - 1))).drop("part_first", "sub_count", "lo_from", "hi_to")

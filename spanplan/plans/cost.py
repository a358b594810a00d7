"""What a layout costs: for each block the queries that meet it times what it holds, summed."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .summary import DominanceHits, SummaryGrid


def block_costs(blocks: np.ndarray, s: SummaryGrid, objective: str = "bytes") -> np.ndarray:
    """objective: records, bytes, or balance (records squared; the queries are ignored)."""
    x1, y1, x2, y2 = blocks.T
    if objective == "balance":
        return s.mass(x1, y1, x2, y2, "records") ** 2
    return s.hits(x1, y1, x2, y2) * s.mass(x1, y1, x2, y2, objective)


def layout_cost(layout, s: SummaryGrid, objective: str = "bytes") -> float:
    return float(block_costs(layout.blocks(), s, objective).sum())


def split_gains(box, s: SummaryGrid, objective: str = "bytes", least: float = 0.0, kind: str = "bytes") -> tuple[np.ndarray, np.ndarray]:
    """Cost drops of cutting a block behind each cell: first all columns, then all rows; -inf where a side is below `least`."""
    x1, y1, x2, y2 = box
    if least <= 0 and objective in ("records", "bytes") and isinstance(s.hit_table, DominanceHits):
        return _gains_by_slices(x1, y1, x2, y2, s.n if objective == "records" else s.bytes, s.hit_table.table)
    whole = block_costs(np.array([box]), s, objective)[0]
    out = []
    for axis in (0, 1):
        at = np.arange(x1, x2) if axis == 0 else np.arange(y1, y2)
        one = np.ones(len(at), dtype=np.int64)
        if axis == 0:
            low = np.stack([one * x1, one * y1, at, one * y2], 1)
            high = np.stack([at + 1, one * y1, one * x2, one * y2], 1)
        else:
            low = np.stack([one * x1, one * y1, one * x2, at], 1)
            high = np.stack([one * x1, at + 1, one * x2, one * y2], 1)
        gain = whole - block_costs(low, s, objective) - block_costs(high, s, objective)
        if least > 0:
            fits = (s.mass(*low.T, kind) >= least) & (s.mass(*high.T, kind) >= least)
            gain = np.where(fits, gain, -np.inf)
        out.append(gain)
    return out[0], out[1]


def _gains_by_slices(x1: int, y1: int, x2: int, y2: int, p: np.ndarray, hits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """split_gains where a block's hits depend on its first column and last row alone: two slices of each table.

    Of a cut between columns the low side keeps the block's hits, of one between rows the high side does.
    """
    own = hits[x1, y2]
    left = p[x1:x2, y2] - p[x1:x2, y1 - 1] - (p[x1 - 1, y2] - p[x1 - 1, y1 - 1])
    below = p[x2, y1:y2] - p[x1 - 1, y1:y2] - (p[x2, y1 - 1] - p[x1 - 1, y1 - 1])
    whole = p[x2, y2] - p[x1 - 1, y2] - p[x2, y1 - 1] + p[x1 - 1, y1 - 1]
    return (whole - left) * (own - hits[x1 + 1 : x2 + 1, y2]), below * (own - hits[x1, y1:y2])


def layout_cost_sql(blocks: DataFrame, cells: DataFrame, corners: DataFrame) -> DataFrame:
    """(block_id, n, bytes, hits) by joining a layout's few blocks to the summaries; the cost is their product's sum."""
    mass = blocks.join(cells, (F.col("gx") >= F.col("x1")) & (F.col("gx") <= F.col("x2")) & (F.col("gy") >= F.col("y1")) & (F.col("gy") <= F.col("y2")), "left")
    mass = mass.groupBy("block_id").agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("bytes"))
    hits = blocks.join(corners, (F.col("cx") >= F.col("x1")) & (F.col("cy") <= F.col("y2")), "left")
    hits = hits.groupBy("block_id").agg(F.coalesce(F.sum("hits"), F.lit(0.0)).alias("hits"))
    return mass.join(hits, "block_id")

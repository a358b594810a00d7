"""What the layouts are argued against, built to be measured: copies, split rows, overlapping parts, sorted files."""

from __future__ import annotations


import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F



def replicate_1d(points: DataFrame, parts: int, low: float, high: float) -> DataFrame:
    """One row for each of the equal intervals of the axis that a record crosses: copies, to be removed when read."""
    width = (high - low) / parts

    def cell(c):
        return F.least(F.lit(parts - 1), F.greatest(F.lit(0), F.floor((F.col(c).cast("double") - low) / width))).cast("int")

    return points.withColumn("part_id", F.explode(F.sequence(cell("x"), cell("y"))))


def read_replicated(parted: DataFrame, q_x: float, q_y: float, parts: int, low: float, high: float) -> DataFrame:
    width = (high - low) / parts
    a, b = (int(min(parts - 1, max(0, np.floor((q - low) / width)))) for q in (q_x, q_y))
    hit = parted.where(F.col("part_id").between(a, b) & (F.col("x") <= q_y) & (F.col("y") >= q_x))
    return hit.dropDuplicates(["rid"])


def copy_factor(parted: DataFrame) -> DataFrame:
    return parted.agg((F.count("*") / F.count_distinct("rid")).alias("copies_per_record"))


def split_nested_1d(rows: DataFrame, nested: str, at: str, parts: int, low: float, high: float) -> DataFrame:
    """Each part gets the nested entries in its interval: a record's pieces lie in several parts."""
    width = (high - low) / parts
    e = rows.select("rid", F.explode(nested).alias("e"))
    t = F.unix_micros(F.col(f"e.{at}").cast("timestamp"))
    part = F.least(F.lit(parts - 1), F.greatest(F.lit(0), F.floor((t - low) / width))).cast("int")
    return e.withColumn("part_id", part).groupBy("rid", "part_id").agg(F.array_sort(F.collect_list("e")).alias(nested))


def rejoined(pieces: DataFrame, nested: str) -> DataFrame:
    """The whole records again: a shuffle of everything."""
    return pieces.groupBy("rid").agg(F.array_sort(F.flatten(F.collect_list(nested))).alias(nested), F.count("*").alias("pieces"))


def packed_overlap(points: DataFrame, parts: int) -> DataFrame:
    """Sort-tile packing: part_id of rectangles that may overlap in range space; each record in one part.

    Tiles come from quantiles of x, then of y within each, so nothing is sorted in one task.
    """
    side = max(1, round(np.sqrt(parts)))
    cuts = points.agg(F.percentile_approx("x", [i / side for i in range(1, side)] or [0.5])).first()[0]
    cuts = cuts if side > 1 else []
    tile = sum((F.when(F.col("x") > float(c), 1).otherwise(0) for c in cuts), F.lit(0))
    tiled = points.withColumn("tile", tile)
    inner = tiled.groupBy("tile").agg(F.percentile_approx("y", [i / side for i in range(1, side)] or [0.5]).alias("cuts"))
    row = F.size(F.filter("cuts", lambda c: c < F.col("y"))) if side > 1 else F.lit(0)
    return tiled.join(F.broadcast(inner), "tile").withColumn("part_id", (F.col("tile") * side + row).cast("int")).drop("tile", "cuts")


def part_boxes(parted: DataFrame) -> DataFrame:
    return parted.groupBy("part_id").agg(F.min("x").alias("x_min"), F.max("x").alias("x_max"), F.min("y").alias("y_min"), F.max("y").alias("y_max"), F.count("*").alias("n"))


def overlap_degree(boxes: DataFrame, corners: DataFrame) -> DataFrame:
    """(qid, parts, rows): parts whose 1-D extent [x_min, y_max] a query meets, and what they hold."""
    hit = corners.join(F.broadcast(boxes), (F.col("x_min") <= F.col("x")) & (F.col("y_max") >= F.col("y")))
    return hit.groupBy("qid").agg(F.count("*").alias("parts"), F.sum("n").alias("rows"))


def sorted_by_lo(points: DataFrame, parts: int) -> DataFrame:
    """Plain files sorted by the beginning: what a scan skips then comes from row group statistics alone."""
    return points.repartitionByRange(parts, "x").sortWithinPartitions("x").withColumn("part_id", F.spark_partition_id())


def row_groups(spark, path: str, lo: str, hi: str):
    """(file, lo, hi, bytes) of each row group of a folder, from the files' footers: the least beginning and the greatest end."""
    import pandas as pd

    fs = spark._jvm.org.apache.hadoop.fs.Path(path).getFileSystem(spark._jsc.hadoopConfiguration())
    names = [s.getPath().toString() for s in fs.listStatus(spark._jvm.org.apache.hadoop.fs.Path(path)) if s.getPath().getName().endswith(".parquet")]
    from ..sources.rangesource import _place

    import pyarrow.parquet as pq

    rows = []
    for name in names:
        held, inner = _place(name)
        meta = pq.read_metadata(held.open_input_file(inner))
        at = {meta.schema.column(i).name: i for i in range(meta.num_columns)}
        for g in range(meta.num_row_groups):
            group = meta.row_group(g)
            rows.append((name, group.column(at[lo]).statistics.min, group.column(at[hi]).statistics.max, sum(group.column(c).total_compressed_size for c in range(meta.num_columns))))
    return pd.DataFrame(rows, columns=["file", "lo", "hi", "bytes"])


class ScanCounter:
    """Counts by a scan of the data for each block: what pre-aggregation saves."""

    def __init__(self, records: DataFrame, corners: DataFrame):
        self.records, self.corners = records, corners

    def mass(self, x1, y1, x2, y2) -> int:
        return self.records.where(F.col("gx").between(x1, x2) & F.col("gy").between(y1, y2)).count()

    def hits(self, x1, y1, x2, y2) -> int:
        return self.corners.where((F.col("cx") >= x1) & (F.col("cy") <= y2)).count()


class TreeCounter:
    """Counts by a packed R-tree over points on the driver: one visit of the tree for each block."""

    def __init__(self, x: np.ndarray, y: np.ndarray, weight: np.ndarray, leaf: int = 64):
        order = np.lexsort([y, x])
        self.x, self.y, self.weight = x[order], y[order], weight[order]
        self.levels = []
        edges = np.arange(0, len(x), leaf)
        boxes = [(self.x[a : a + leaf].min(), self.y[a : a + leaf].min(), self.x[a : a + leaf].max(), self.y[a : a + leaf].max(), self.weight[a : a + leaf].sum()) for a in edges]
        self.leaf = leaf
        self.levels.append(np.array(boxes, dtype=float).reshape(-1, 5))
        while len(self.levels[-1]) > 1:
            low = self.levels[-1]
            up = [np.concatenate([low[a : a + leaf, :2].min(0), low[a : a + leaf, 2:4].max(0), [low[a : a + leaf, 4].sum()]]) for a in range(0, len(low), leaf)]
            self.levels.append(np.array(up))

    def count(self, x1, y1, x2, y2) -> float:
        total, stack = 0.0, [(len(self.levels) - 1, i) for i in range(len(self.levels[-1]))]
        while stack:
            level, i = stack.pop()
            a, b, c, d, w = self.levels[level][i]
            if c < x1 or a > x2 or d < y1 or b > y2:
                continue
            if x1 <= a and c <= x2 and y1 <= b and d <= y2:
                total += w
            elif level:
                stack += [(level - 1, j) for j in range(i * self.leaf, min((i + 1) * self.leaf, len(self.levels[level - 1])))]
            else:
                s = slice(i * self.leaf, (i + 1) * self.leaf)
                inside = (self.x[s] >= x1) & (self.x[s] <= x2) & (self.y[s] >= y1) & (self.y[s] <= y2)
                total += self.weight[s][inside].sum()
        return float(total)

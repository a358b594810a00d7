"""Embeddings: exact top-k search with KD-trees, and near-duplicates by an exact metric range join."""

from __future__ import annotations

import hashlib
import heapq
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import components, keep, meet, smallest_labels, table


def is_finite(vector: str = "embedding") -> Column:
    """Whether a vector is neither null nor empty and holds only finite components."""
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x) | (F.abs(x.cast("double")) == float("inf")))
    return F.coalesce(F.col(vector).isNotNull() & (F.size(vector) > 0) & ~bad, F.lit(False))


def as_matrix(column: pa.Array) -> np.ndarray:
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(len(column), -1 if len(column) else 0)


# ---------------------------------------------------------------- top-k search

#: Products of whole doubles are whole and exact in double arithmetic while the norms' product stays below this.
EXACT = 2.0**52
LONGEST = 2**63 - 1


class BoxTree:
    """A KD-tree: median splits on the widest side, tight bounding boxes, leaves of points in id order. Components are whole doubles."""

    def __init__(self, points: np.ndarray, ids: np.ndarray, leaf: int = 128):
        self.points, self.ids = points, ids
        self.norm = float(np.sqrt((points * points).sum(1).max())) if len(ids) else 0.0
        self.low, self.high, self.kids, self.rows = [], [], [], []
        if len(ids):
            self._grow(np.argsort(ids, kind="stable"), leaf)
        self.low, self.high = np.array(self.low), np.array(self.high)

    def _grow(self, rows: np.ndarray, leaf: int) -> int:
        box = self.points[rows]
        low, high = box.min(0), box.max(0)
        k = len(self.kids)
        self.low.append(low)
        self.high.append(high)
        self.kids.append(None)
        self.rows.append(None)
        axis = int((high - low).argmax())
        if len(rows) <= leaf or high[axis] == low[axis]:
            self.rows[k] = rows
            return k
        order = np.argpartition(box[:, axis], len(rows) // 2)
        left = np.zeros(len(rows), dtype=bool)
        left[order[: len(rows) // 2]] = True
        self.kids[k] = self._grow(rows[left], leaf), self._grow(rows[~left], leaf)
        return k

    def scores(self, rows: np.ndarray, query: np.ndarray) -> list[int]:
        """Exact inner products, in doubles where those are exact, else in Python's integers; cut to the range of long."""
        if self.norm * float(np.sqrt(query @ query)) < EXACT:
            return (self.points[rows] @ query).astype(np.int64).tolist()
        whole = [int(x) for x in query.tolist()]
        exact = (sum(int(x) * y for x, y in zip(p, whole, strict=True)) for p in self.points[rows].tolist())
        return [max(-LONGEST, min(LONGEST, s)) for s in exact]

    def best(self, query: np.ndarray, k: int, floor: int | None, skip: int | None) -> list[tuple[int, int]]:
        """Up to k (score, id) of score at least `floor`, by falling score and rising id; `skip` is left out.

        Boxes are opened by falling bound; the k-th best score so far, at first `floor`, closes the search.
        """
        if not len(self.ids):
            return []
        bound = most_products(query[None, :], self.low, self.high)[0]
        least = -np.inf if floor is None else floor
        open_boxes = [(-bound[0], 0)]
        held: list[tuple[int, int]] = []  # the worst of the best is first: (score, -id)
        while open_boxes:
            b, node = heapq.heappop(open_boxes)
            limit = held[0][0] if len(held) == k else least
            if -b < limit:
                break
            if self.kids[node]:
                for x in self.kids[node]:
                    if bound[x] >= limit:
                        heapq.heappush(open_boxes, (-bound[x], x))
                continue
            rows = self.rows[node]
            for i, score in zip(self.ids[rows].tolist(), self.scores(rows, query), strict=True):
                if score < limit or i == skip:
                    continue
                if len(held) < k:
                    heapq.heappush(held, (score, -i))
                elif (score, -i) > held[0]:
                    heapq.heapreplace(held, (score, -i))
                limit = held[0][0] if len(held) == k else least
        return [(s, -i) for s, i in sorted(held, reverse=True)]


def most_products(queries: np.ndarray, low: np.ndarray, high: np.ndarray) -> np.ndarray:
    """For each query and box a bound on the product of any point in the box with the query, rounded up."""
    up, down = np.maximum(queries, 0), np.minimum(queries, 0)
    size = np.abs(queries) @ np.maximum(np.abs(low), np.abs(high)).T
    return np.maximum(up @ high.T + down @ low.T + size * 1e-12 + 1, -9.2e18)


def integer_vectors(rows: DataFrame, scale: int = 1024) -> DataFrame:
    """(vec_id, point array<double>): each component x becomes floor(scale * x), x as double, a whole double.

    Rows without an id, and vectors that are null, empty or hold null or non-finite components (before or after scaling), are left out.
    """

    def whole(x):
        y = F.lit(float(scale)) * x.cast("double")
        return F.when(F.abs(y) < 2.0**53, F.floor(y).cast("double")).otherwise(y)

    points = rows.where(F.col("vec_id").isNotNull() & is_finite("embedding"))
    points = points.select(F.col("vec_id").cast("long"), F.transform("embedding", whole).alias("point"))
    return points.where(~F.exists("point", lambda x: F.abs(x) == float("inf")))


FOUND = "query_id long, vec_id long, score long"
#: Rows that the shards' split planes are fitted on, about, and of these in a leaf of the planes, at least.
SAMPLED, SAMPLED_IN_LEAF = 32_768, 32
#: Queries that search one copy of a shard, about.
ASKED = 1 << 20


def split_planes(sample: np.ndarray, leaves: int) -> list[tuple]:
    """Median splits of the sample on the widest side: nodes (axis, at, low, high) or (-1, leaf number, 0, 0); points up to `at` go low."""
    nodes: list = []
    count = 0

    def grow(x: np.ndarray, want: int) -> int:
        nonlocal count
        k = len(nodes)
        nodes.append(None)
        spread = x.max(0) - x.min(0) if len(x) else np.zeros(1)
        axis = int(spread.argmax())
        at = float(np.median(x[:, axis])) if want > 1 and len(x) >= 2 * SAMPLED_IN_LEAF else 0.0
        low = x[:, axis] <= at if len(x) else np.zeros(0, bool)
        if want <= 1 or len(x) < 2 * SAMPLED_IN_LEAF or low.all():
            nodes[k] = -1, count, 0, 0
            count += 1
        else:
            nodes[k] = axis, at, grow(x[low], -(-want // 2)), grow(x[~low], want // 2)
        return k

    grow(sample, leaves)
    return nodes


def leaf_of(points: np.ndarray, nodes: list[tuple]) -> np.ndarray:
    out, stack = np.zeros(len(points), dtype=np.int64), [(0, np.arange(len(points)))]
    while stack:
        k, rows = stack.pop()
        axis, at, low, high = nodes[k]
        if axis < 0:
            out[rows] = at
        elif len(rows):
            under = points[rows, axis] <= at
            stack += [(low, rows[under]), (high, rows[~under])]
    return out


def _runs(batch: pa.RecordBatch, keys: list[str]) -> Iterator[tuple[tuple, pa.RecordBatch]]:
    """(key, slice) of each stretch of rows with equal keys."""
    if batch.num_rows:
        cols = [batch.column(batch.schema.get_field_index(k)).to_numpy(zero_copy_only=False) for k in keys]
        new = np.zeros(batch.num_rows, dtype=bool)
        for c in cols:
            new[1:] |= c[1:] != c[:-1]
        at = [0, *np.flatnonzero(new).tolist(), batch.num_rows]
        for a, z in zip(at, at[1:]):
            yield tuple(int(c[a]) for c in cols), batch.slice(a, z - a)


def top_products(points: DataFrame, is_query, k: int = 10, shard_rows: int = 8192) -> DataFrame:
    """(query_id, rank, vec_id, score): each query's k greatest inner products among all other rows.

    points: (vec_id, point). Ties go to the smaller vec_id; a query with fewer candidates gets them all. Points of another
    length than the query's have no score with it; rows with the query's vec_id are its own, and of repeated query ids the
    smallest vector asks; other repeated rows are candidates each. Scores are exact whatever the components; those beyond the
    range of long count as its end. No rows give no rows.

    Rows are dealt to regions by median splits of a bounded sample, and a region's rows by hash to shards of about shard_rows (more
    where queries are many), with a tree each. A first round searches the shard that a query's own vector is in; its k-th score and the
    regions' tight boxes then tell which other shards the query visits, with that score as floor. A task reads a shard's points, builds
    the tree once, and streams the queries through it. SAMPLED rows, one box a region and one row a length reach the driver.
    """
    points = points.withColumn("dim", F.size("point"))
    per_dim = {r.dim: (r.n, r.asked) for r in points.groupBy("dim").agg(F.count("*").alias("n"), F.count_if(is_query).alias("asked")).collect()}
    n, asked_rows = sum(a for a, _ in per_dim.values()), sum(b for _, b in per_dim.values())
    shard_rows = max(shard_rows, min(16 * shard_rows, asked_rows))
    share = min(1.0, SAMPLED / max(1, n))
    drawn = points.where(F.pmod(F.xxhash64(F.lit(11), "vec_id"), F.lit(1 << 30)) < share * (1 << 30)).limit(2 * SAMPLED).select("dim", "point").toArrow()
    planes = {d: split_planes(as_matrix(drawn.filter(pc.equal(drawn.column("dim"), d)).column("point")).reshape(-1, d), -(-m // shard_rows)) for d, (m, _) in per_dim.items()}
    held = points.sparkSession.sparkContext.broadcast(planes)

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for (d,), part in _runs(b, ["dim"]):
                leaf = leaf_of(as_matrix(part.column(1)), held.value[d])
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(leaf, pa.int32())], names=["vec_id", "point", "dim", "leaf"])

    placed = points.select("vec_id", "point", "dim").mapInArrow(place, "vec_id long, point array<double>, dim int, leaf int")
    placed = keep(placed.withColumn("row", F.monotonically_increasing_id()), "points")
    regions = region_boxes(placed, per_dim, shard_rows)
    subs = {d: r[2] for d, r in regions.items()}
    # how many shards a region has: a literal for each length of vectors
    of_region = F.coalesce(*(F.when(F.col("dim") == d, F.element_at(F.lit(np.asarray(s, dtype=np.int64)), F.col("leaf") + 1)) for d, s in subs.items()), F.lit(1)).cast("long")
    sub = F.pmod(F.xxhash64("row"), of_region).cast("long")
    own = F.struct(F.col("dim"), F.col("point"), F.col("leaf"), sub.alias("sub"))
    asked = keep(placed.where(is_query).groupBy("vec_id").agg(F.min(own).alias("q")).select("vec_id", "q.*"), "asked")
    salts = max(1, -(-asked_rows // ASKED))
    shards = sum(int(s.sum()) for s in subs.values())
    shard_points = placed.select("dim", "leaf", sub.alias("sub"), F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), F.lit(0).alias("role"), "vec_id", "point", F.lit(None).cast("long").alias("floor"))

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, tree, parts = None, None, []
        for b in batches:
            out: tuple[list, list, list] = ([], [], [])
            for key, part in _runs(b, ["dim", "leaf", "sub", "salt", "role"]):
                if key[:4] != at:
                    at, tree, parts = key[:4], None, []
                ids = part.column(part.schema.get_field_index("vec_id")).to_numpy()
                x = as_matrix(part.column(part.schema.get_field_index("point")))
                if key[4] == 0:
                    parts.append((x, ids))
                    continue
                if tree is None:
                    tree = BoxTree(np.concatenate([p for p, _ in parts]), np.concatenate([i for _, i in parts])) if parts else BoxTree(x[:0], ids[:0])
                    parts = []
                floors = part.column(part.schema.get_field_index("floor")).to_pylist()
                for q, query, floor in zip(ids.tolist(), x, floors, strict=True):
                    for score, i in tree.best(query, k, floor, q):
                        out[0].append(q)
                        out[1].append(i)
                        out[2].append(score)
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=["query_id", "vec_id", "score"])

    def searched(visits: DataFrame) -> DataFrame:
        salt = F.pmod(F.xxhash64(F.lit(5), "vec_id"), F.lit(salts)).cast("int")
        asking = visits.select("dim", "leaf", "sub", salt.alias("salt"), F.lit(1).alias("role"), "vec_id", "point", "floor")
        dealt = shard_points.union(asking).repartition(max(1, shards * salts), "dim", "leaf", "sub", "salt")
        return dealt.sortWithinPartitions("dim", "leaf", "sub", "salt", "role").mapInArrow(search, FOUND)

    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    first = keep(searched(asked.withColumn("floor", F.lit(None).cast("long"))), "first")
    kth = first.withColumn("rank", F.row_number().over(best)).where(F.col("rank") == k).select(F.col("query_id").alias("q"), F.col("score").alias("floor"))
    asked = asked.join(kth, F.col("vec_id") == F.col("q"), "left").drop("q")
    rest = searched(shard_visits(asked, regions))
    ranked = first.union(rest).withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k)
    return ranked.select("query_id", "rank", "vec_id", "score")


def region_boxes(placed: DataFrame, per_dim: dict, shard_rows: int) -> dict:
    """By length: lows and highs of the regions' tight boxes, and the number of shards of each."""

    def partial(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        boxes: dict = {}
        for b in batches:
            for (d,), part in _runs(b, ["dim"]):
                x, leaf = as_matrix(part.column(part.schema.get_field_index("point"))), part.column(part.schema.get_field_index("leaf")).to_numpy()
                for v in np.unique(leaf).tolist():
                    own = x[leaf == v]
                    low, high, n = boxes.get((d, v), (np.inf, -np.inf, 0))
                    boxes[d, v] = np.minimum(low, own.min(0)), np.maximum(high, own.max(0)), n + len(own)
        rows = [(d, v, a, low, high, n) for (d, v), (lows, highs, n) in boxes.items() for a, (low, high) in enumerate(zip(lows.tolist(), highs.tolist(), strict=True))]
        cols = list(zip(*rows, strict=True)) or [()] * 6
        kinds = pa.int32(), pa.int32(), pa.int32(), pa.float64(), pa.float64(), pa.int64()
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=True)], names=["dim", "leaf", "axis", "low", "high", "n"])

    sides = placed.select("dim", "leaf", "point").mapInArrow(partial, "dim int, leaf int, axis int, low double, high double, n long")
    got = sides.groupBy("dim", "leaf", "axis").agg(F.min("low").alias("low"), F.max("high").alias("high"), F.sum("n").alias("n")).toPandas()
    out = {}
    for d in per_dim:
        g = got[got.dim == d]
        m = int(g.leaf.max()) + 1
        low, high, subs = np.full((m, d), np.inf), np.full((m, d), -np.inf), np.zeros(m, dtype=np.int64)
        low[g.leaf, g.axis], high[g.leaf, g.axis] = g.low, g.high
        subs[g.leaf] = -(-g.n.to_numpy() // shard_rows)
        low[subs == 0], high[subs == 0] = 0, 0  # no rows: no shards to visit
        out[d] = low, high, subs
    return out


def shard_visits(asked: DataFrame, regions: dict) -> DataFrame:
    """asked once for each shard other than its own whose region can hold a score of at least the floor."""
    held = asked.sparkSession.sparkContext.broadcast(regions)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for (d,), part in _runs(b, ["dim"]):
                low, high, subs = held.value[d]
                q = as_matrix(part.column(part.schema.get_field_index("point")))
                floor = part.column(part.schema.get_field_index("floor")).cast(pa.float64(), safe=False).fill_null(-np.inf).to_numpy(zero_copy_only=False)
                # a long floor as a double may be rounded up a little
                open_ = (most_products(q, low, high) >= (floor - np.abs(floor) * 1e-12)[:, None]) | (np.abs(floor) >= LONGEST)[:, None]
                who, leaf = np.nonzero(open_ & (subs > 0))
                out = part.take(pa.array(who))
                leaf = pa.array(leaf, pa.int32())
                yield pa.RecordBatch.from_arrays([*out.columns, leaf, pa.array(subs[leaf.to_numpy()], pa.int64())], names=[*out.schema.names, "to", "subs"])

    columns = ["vec_id", "dim", "point", "leaf", "sub", "floor"]
    visits = asked.select(*columns).mapInArrow(run, "vec_id long, dim int, point array<double>, leaf int, sub long, floor long, to int, subs long")
    visits = visits.withColumn("to_sub", F.explode(F.sequence(F.lit(0).cast("long"), F.col("subs") - 1))).where((F.col("to") != F.col("leaf")) | (F.col("to_sub") != F.col("sub")))
    return visits.select("dim", F.col("to").alias("leaf"), F.col("to_sub").alias("sub"), "vec_id", "point", "floor")


def op5_box_tree_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """top_products() of 1024-fold embeddings, asked by vec_id % 100 = 0; hard rows as there and in integer_vectors()."""
    points = integer_vectors(table(spark, sf_dir, "embeddings"))
    return top_products(points, F.col("vec_id") % 100 == 0)


OP5_SQL = """
WITH v AS (SELECT CAST(vec_id AS BIGINT) AS vec_id, list_transform(embedding, lambda x: CAST(floor(1024 * CAST(x AS DOUBLE)) AS BIGINT)) AS p
  FROM embeddings WHERE embedding IS NOT NULL AND len(embedding) > 0
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_sum(list_transform(list_zip(q.p, c.p), lambda z: z[1] * z[2])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id % 100 = 0 AND q.vec_id <> c.vec_id AND len(q.p) = len(c.p)),
r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score FROM r WHERE rank <= 10
"""


# ---------------------------------------------------------------- near-duplicates

#: Pivots of a split, at least and at most; classes below which a group of vectors is not split at all; levels of splits.
PIVOTS, UNSPLIT, LEVELS = (8, 128), 64, 12
#: Rows of a group in one task of a split, rows in a block of comparisons, and classes from which on a core is worth its bookkeeping.
SPLIT_ROWS, BLOCK, CORE = 65_536, 4096, 32
#: Room for rounding in angles.
SLACK = 1e-7

STATE = "label long, dim int, path string, home boolean, row long, copies long, raw binary, far double"


def _unit_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(vec_id, label, dim, key, raw): a digest of the exact vector and its float64 bytes; null for vectors that take no part."""
    for b in batches:
        out = []
        for i, label, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2), strict=True):
            x = v.values.to_numpy(zero_copy_only=False).astype(np.float64) + 0.0 if v.is_valid else np.zeros(0)
            if len(x) and np.any(x):
                x = x / np.abs(x).max() if not 1e-100 < np.abs(x).max() < 1e100 else x  # squares neither vanish nor overflow
                raw = x.tobytes()
                out.append((i, label, len(x), hashlib.blake2b(raw, digest_size=16).digest(), raw))
            else:
                out.append((i, label, None, None, None))
        cols = list(zip(*out, strict=True)) or [()] * 5
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.binary(), pa.binary()), strict=True)], names=["vec_id", "label", "dim", "key", "raw"])


def _vectors(column: pa.Array) -> np.ndarray:
    values = column.to_pylist()
    return np.frombuffer(b"".join(values), dtype=np.float64).reshape(len(values), -1)


def _units(x: np.ndarray) -> np.ndarray:
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _cosines(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Cosines of rows a[i], b[i] in double precision, as dot over the product of norms."""
    return np.einsum("ij,ij->i", a, b) / np.sqrt(np.einsum("ij,ij->i", a, a) * np.einsum("ij,ij->i", b, b))


def block_links(left: pa.Table, right: pa.Table, within: bool, least: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(rows, linked copies of each, a, b): all pairs of left and right, and, if within, of left; stars (a, b) connect what is linked."""
    ids = np.concatenate([left.column("row").to_numpy(), right.column("row").to_numpy()])
    copies = np.concatenate([left.column("copies").to_numpy(), right.column("copies").to_numpy()])
    m, total, roots = left.num_rows, np.zeros(len(ids), dtype=np.int64), np.arange(len(ids))
    if m:
        raw = _vectors(pa.concat_arrays([*left.column("raw").chunks, *right.column("raw").chunks]))
        unit = _units(raw)
        for s in range(0, m, 512):
            e = min(m, s + 512)
            first = s if within else m
            i, j = np.nonzero(unit[s:e] @ unit[first:].T >= least - 1e-9)
            i, j = i + s, j + first
            i, j = (x[i < j] for x in (i, j)) if within else (i, j)
            sure = _cosines(raw[i], raw[j]) >= least
            i, j = i[sure], j[sure]
            np.add.at(total, i, copies[j])
            np.add.at(total, j, copies[i])
            # fold into what is connected so far
            roots = smallest_labels(len(ids), np.concatenate([np.arange(len(ids)), i]), np.concatenate([roots, j]))
    off, some = roots != np.arange(len(ids)), total > 0
    return ids[some], total[some], ids[off], ids[roots[off]]


def thinned(pivots: np.ndarray, apart: float) -> np.ndarray:
    """The pivots without those that lie within `apart` of an earlier one."""
    kept: list[int] = []
    near = pivots @ pivots.T > np.cos(apart)
    for i in range(len(pivots)):
        if not near[i, kept].any():
            kept.append(i)
    return pivots[kept]


def split_cells(x: np.ndarray, home: np.ndarray, pivots: np.ndarray, least: float) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(row, cell, is home there, angle to the cell's pivot) of unit rows x: homes in the cell of the nearest pivot, guests where a link can be.

    A vector of cell p is no nearer to any other pivot q, so it lies on p's side of the plane between them; what is linked to it and
    nearest to q is beyond that plane by the range at most. Of two homes in different cells one visits the other, by the cells' numbers.
    """
    cos = x @ pivots.T
    near = cos.argmax(1)
    gap = np.sqrt(np.maximum(0.0, 2 - 2 * pivots @ pivots.T))
    reach = np.sqrt(1 - least * least) if least > 0 else np.inf
    visit = cos.max(1)[:, None] - cos <= reach * gap[near] + 1e-9
    p, q = np.arange(len(pivots))[None, :], near[:, None]
    turn = np.where((p + q) % 2 == 1, p < q, p > q)
    visit &= np.where(home[:, None], turn, True)
    who, cell = np.nonzero(visit)
    own = np.flatnonzero(home)
    row, cell = np.concatenate([own, who]), np.concatenate([near[own], cell])
    return row, cell, np.arange(len(row)) < len(own), np.arccos(np.clip(cos[row, cell], -1, 1))


def split_groups(state: DataFrame, sizes: DataFrame, level: int, cell: int, least: float) -> DataFrame:
    """The rows of groups in sizes (label, dim, path, homes, guests), dealt to the cells of pivots drawn from each group."""
    by = ["label", "dim", "path"]
    few, most = PIVOTS
    drawn = F.greatest(F.lit(few), F.least(F.lit(most), F.ceil(F.lit(4.0) * F.col("homes") / cell)))
    sizes = sizes.select(*by, (drawn / F.col("homes")).alias("share"), F.ceil((F.col("homes") + F.col("guests")) / SPLIT_ROWS).alias("salts"))
    rows = state.join(sizes, by).withColumn("salt", F.pmod(F.xxhash64("row", "home"), F.col("salts")))
    luck = F.pmod(F.xxhash64(F.lit(level), "row"), F.lit(1 << 30)) / float(1 << 30)
    pivots = rows.where(F.col("home") & (luck < F.col("share")))
    pivots = pivots.select(*(F.col(c).alias(f"p_{c}") for c in by), F.explode(F.sequence(F.lit(0).cast("long"), F.col("salts") - 1)).alias("p_salt"), F.col("row").alias("p_row"), F.col("raw").alias("p_raw"))
    names = STATE.replace(",", "").split()[::2]

    def run(left: pa.Table, right: pa.Table) -> pa.Table:
        left, right = left.select(names).combine_chunks(), right.combine_chunks()
        if not left.num_rows:
            return left
        if not right.num_rows:  # no pivot was drawn: the group waits for the next level
            return left.set_column(2, "path", pa.array([f"{p}/-" for p in left.column("path").to_pylist()])).set_column(7, "far", pa.nulls(left.num_rows, pa.float64()))
        pivots = _units(_vectors(right.take(pc.sort_indices(right, [("p_row", "ascending")])).column("p_raw")))
        pivots = thinned(pivots, np.arccos(least) / 2)
        row, at, home, far = split_cells(_units(_vectors(left.column("raw"))), left.column("home").to_numpy(zero_copy_only=False), pivots, least)
        path = left.column("path")[0].as_py()
        out = left.take(pa.array(row)).set_column(2, "path", pa.array([f"{path}/{c}" for c in at.tolist()], pa.string()))
        return out.set_column(3, "home", pa.array(home)).set_column(7, "far", pa.array(far))

    keys = [*by, "salt"]
    return rows.groupBy(*keys).cogroup(pivots.groupBy(*(f"p_{c}" for c in keys))).applyInArrow(run, STATE)


def cell_facts(state: DataFrame, half: float, whole: float) -> DataFrame:
    """Of each cell: homes, homes outside its core, guests in reach, the core's radius, classes, copies and first row."""
    core = F.col("home") & (F.col("far") <= half)
    reach = state.groupBy("label", "dim", "path").agg(F.max(F.when(F.col("home"), F.col("far"))).alias("reach"))
    # guests beyond the cell's own radius plus the range meet nothing
    state = state.join(reach, ["label", "dim", "path"]).where(F.col("home") | F.col("far").isNull() | (F.col("far") <= F.col("reach") + whole))
    return state.groupBy("label", "dim", "path").agg(
        F.max("reach").alias("reach"), F.count_if("home").alias("homes"), F.count_if(F.col("home") & ~F.coalesce(core, F.lit(False))).alias("loose"), F.count_if(~F.col("home")).alias("guests"),
        F.max(F.when(core, F.col("far"))).alias("radius"), F.count_if(core).alias("cores"), F.sum(F.when(core, F.col("copies"))).alias("core_copies"), F.min(F.when(core, F.col("row"))).alias("core_row"),
    )


def range_links(rows: DataFrame, least: float = 0.93, cell: int = 8192) -> DataFrame:
    """(vec_id, n_links, component_id, kept), a row for each row of (vec_id, embedding, label).

    Links join vectors of one label and length with cosine of at least `least` (above -1); vectors without label or id, with
    null or non-finite components, zero or empty ones link with nothing: their component is their id, and they are kept. Rows that
    repeat an id are vectors each. kept is vec_id = component_id; a null id has a null component and is kept. No rows give no rows.

    Equal vectors are one class, counted by their number. Angles are the metric. Groups (label and length first) are split into the cells
    of pivots drawn from them: a class is at home in the cell of its nearest pivot and visits, once for each pair of cells, those
    that the triangle inequality lets hold a link. Cells with more than `cell` classes outside their core are split again. A
    cell's core are the classes within half the range of its pivot: they link with one another without a look, and with others
    whose distance to the pivot tells. All else is compared in blocks. So a great group of near copies costs what its size is, not its square.
    """
    by = ["label", "dim", "path"]
    whole = float(np.arccos(least)) + SLACK
    half = (whole - 3 * SLACK) / 2
    takes_part = F.col("label").isNotNull() & F.col("vec_id").isNotNull() & is_finite("embedding")
    given = rows.select(F.col("vec_id").cast("long"), F.col("label").cast("long"), F.when(takes_part, F.col("embedding")).alias("embedding"))
    # rows get numbers when they are written, so later plans agree on them
    vectors = keep(given.mapInArrow(_unit_rows, "vec_id long, label long, dim int, key binary, raw binary").withColumn("row", F.monotonically_increasing_id()), "vectors")
    classes = vectors.where("key IS NOT NULL").groupBy("label", "dim", "key").agg(F.min("row").alias("row"), F.min("vec_id").alias("first"), F.count("*").alias("copies"), F.min_by("raw", "row").alias("raw"))
    classes = keep(classes, "classes")
    state = classes.select("label", "dim", F.lit("").alias("path"), F.lit(True).alias("home"), "row", "copies", "raw", F.lit(None).cast("double").alias("far"))
    done, facts = [], []
    for level in range(LEVELS + 1):
        sizes = keep(cell_facts(state, half, whole), "cells")
        again = F.col("loose") > (cell if level else UNSPLIT)
        left = sizes.where(again) if level < LEVELS else sizes.where(F.lit(False))
        done.append(state.join(sizes.where(~again) if level < LEVELS else sizes, by).where(F.col("home") | F.col("far").isNull() | (F.col("far") <= F.col("reach") + whole)))
        if left.isEmpty():
            break
        near = state.join(left.select(*by, "reach"), by).where(F.col("home") | F.col("far").isNull() | (F.col("far") <= F.col("reach") + whole)).drop("reach")
        state = keep(split_groups(near, left, level, cell, least), "split")
    counts, stars = cell_links(done, whole, least)
    label = components(stars).toDF("row", "node")
    linked = classes.select("label", "dim", "key", "row", "first", "copies").join(counts, "row", "left").join(label, "row", "left")
    linked = linked.withColumn("node", F.coalesce("node", "row"))
    smallest = linked.groupBy("node").agg(F.min("first").alias("component"))
    linked = linked.join(smallest, "node").select("label", "dim", "key", (F.coalesce("others", F.lit(0)) + F.col("copies") - 1).alias("links"), "component", "copies")
    known = meet(vectors.select("vec_id", "label", "dim", "key"), keep(linked, "linked"), ["label", "dim", "key"], F.col("copies") > (1 << 16))
    component = F.coalesce("component", "vec_id")
    return known.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


def cell_links(done: list[DataFrame], whole: float, least: float) -> tuple[DataFrame, DataFrame]:
    """(row, others) and stars (a, b) of cells that are not split further. done: rows of STATE with their cell's facts."""
    by = ["label", "dim", "path"]
    rows = done[0]
    for d in done[1:]:
        rows = rows.union(d)
    half, cored = (whole - 3 * SLACK) / 2, F.col("cores") >= CORE
    core = F.coalesce(F.col("home") & cored & (F.col("far") <= half), F.lit(False))
    sure = F.coalesce(~core & cored & (F.col("far") + F.col("radius") <= whole - 2 * SLACK), F.lit(False))
    close = F.coalesce(~core & ~sure & cored & (F.col("far") <= F.col("radius") + whole), F.lit(False))
    rows = rows.withColumns({"core": core, "sure": sure, "close": close, "loose": F.when(cored, F.col("loose")).otherwise(F.col("homes"))})
    rows = keep(rows, "cell-rows")
    # what the distances to the pivot tell
    met = rows.where("core OR sure").groupBy(*by).agg(F.sum(F.when(F.col("sure"), F.col("copies")).otherwise(0)).alias("sure_copies"))
    told = rows.where("core OR sure").select(*by, "row", "core", "copies", "core_copies", "core_row").join(met, by)
    told = told.select("row", F.when(F.col("core"), F.col("core_copies") - F.col("copies") + F.col("sure_copies")).otherwise(F.col("core_copies")).alias("n"), "core_row")
    # all else meets in blocks: parts of homes outside the core, then pieces of guests; and parts of the core with what is close to it
    wide = rows.groupBy(*by).agg(F.count_if("close").alias("n_close"))
    rows = rows.join(wide, by)

    def pieces(n: str, size: int) -> Column:
        return F.ceil(F.col(n) / size)

    def upto(a: Column, z: Column) -> Column:
        return F.when(z >= a, F.sequence(a, z)).otherwise(F.array().cast("array<long>"))

    zero = F.lit(0).cast("long")
    parts, guests, cores, closes = pieces("loose", BLOCK), pieces("guests", 4 * BLOCK), pieces("cores", BLOCK), pieces("n_close", 4 * BLOCK)
    part, piece, own_core, own_close = (F.pmod(F.xxhash64(F.lit(13), "row"), F.greatest(F.lit(1).cast("long"), x)) for x in (parts, guests, cores, closes))

    def place(kind: str, low, high, left: bool):
        return F.struct(F.lit(kind).alias("kind"), low.cast("long").alias("low"), high.cast("long").alias("high"), F.lit(left).alias("is_left"))

    none = F.array().cast("array<struct<kind:string,low:bigint,high:bigint,is_left:boolean>>")
    at_home = F.concat(F.transform(upto(part, F.greatest(parts - 1, part + guests - 1)), lambda r: place("n", part, r, True)), F.transform(upto(zero, part - 1), lambda u: place("n", u, part, False)))
    visiting = F.transform(upto(zero, parts - 1), lambda u: place("n", u, u + piece, False))
    beside = F.transform(upto(zero, cores - 1), lambda w: place("c", w, own_close, False))
    of_core = F.transform(upto(zero, closes - 1), lambda j: place("c", own_core, j, True))
    where = F.when(F.col("core"), of_core).otherwise(F.concat(F.when(F.col("home"), at_home).otherwise(visiting), F.when(F.col("close"), beside).otherwise(none)))
    dealt = rows.select(*by, "row", "copies", "raw", F.explode(where).alias("at")).select(*by, "at.*", "row", "copies", "raw")

    def run(block: pa.Table) -> pa.Table:
        block = block.combine_chunks()
        sides = block.column("is_left").combine_chunks()
        left, right = block.filter(sides), block.filter(pc.invert(sides))
        within = block.column("kind")[0].as_py() == "n" and block.column("low")[0].as_py() == block.column("high")[0].as_py()
        ids, total, a, b = block_links(left, right, within, least)
        nothing = pa.nulls(len(ids), pa.int64())
        return pa.table({"a": pa.array(np.concatenate([ids, a]), pa.int64()), "b": pa.concat_arrays([nothing, pa.array(b, pa.int64())]), "n": pa.array(np.concatenate([total, np.zeros(len(a), np.int64)]), pa.int64())})

    found = keep(dealt.groupBy(*by, "kind", "low", "high").applyInArrow(run, "a long, b long, n long"), "links")
    counts = found.where("b IS NULL").select(F.col("a").alias("row"), "n").union(told.select("row", "n")).groupBy("row").agg(F.sum("n").alias("others"))
    return counts, found.where("b IS NOT NULL").select("a", "b").union(told.select(F.col("row").alias("a"), F.col("core_row").alias("b")))


def op10_pivot_range_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """range_links() over embeddings with a cosine of 0.93; hard rows as there."""
    return range_links(table(spark, sf_dir, "embeddings"))


OP10_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS x, b.vec_id AS y FROM v a JOIN v b ON a.label = b.label AND len(a.e) = len(b.e) AND a.vec_id <> b.vec_id WHERE list_cosine_similarity(a.e, b.e) >= 0.93),
r AS (SELECT vec_id AS x, vec_id AS y FROM embeddings UNION SELECT r.x, l.y FROM r JOIN l ON r.y = l.x),
n AS (SELECT x, count(*) AS n FROM l GROUP BY 1), c AS (SELECT x, min(y) AS c FROM r GROUP BY 1)
SELECT c.x AS vec_id, coalesce(n, 0) AS n_links, c AS component_id, c.x = c AS kept FROM c LEFT JOIN n USING (x)
"""

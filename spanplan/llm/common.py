"""What the operators share: shared scratch tables, byte hashing, distributed prefix sums and components."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# ---------------------------------------------------------------- scratch tables


def scratch_root(spark: SparkSession) -> str:
    """The shared folder that the cluster names; a temporary one only where none is named and all runs on one machine (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if held.isDefined():
            return held.get()
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("name a folder that all executors share in spark.checkpoint.dir")
        root = tempfile.mkdtemp(prefix="llm-scratch-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def keep(df: DataFrame, name: str = "t") -> DataFrame:
    """Writes df to the shared folder and returns the written table, which has no lineage to recompute."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/llm-{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._scratch = path
    return out


def discard(*tables: DataFrame) -> None:
    """Deletes tables made by keep() that no later plan reads."""
    for t in tables:
        path = getattr(t, "_scratch", None)
        if path:
            spark = t.sparkSession
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


# ---------------------------------------------------------------- joins with heavy keys


def meet(rows: DataFrame, facts: DataFrame, keys: list[str], heavy: Column) -> DataFrame:
    """rows with the facts of their key, null where it has none or is null. facts: one row a key.

    `heavy` marks facts of keys that many rows hold; there must be few of these, and they meet their rows by broadcast, so no
    task gets all rows of one. Rows without a key are not shuffled.
    """
    more = [c for c in facts.columns if c not in keys]
    null = F.col(keys[0]).isNull()
    for k in keys[1:]:
        null = null | F.col(k).isNull()
    known = rows.where(~null).join(F.broadcast(facts.where(heavy).withColumn("_met", F.lit(True))), keys, "left")
    light = known.where("_met IS NULL").select(*rows.columns).join(facts.where(~F.coalesce(heavy, F.lit(False))), keys, "left")
    names = [*rows.columns, *more]
    bare = rows.where(null).select(*rows.columns, *(F.lit(None).cast(facts.schema[c].dataType).alias(c) for c in more))
    return known.where("_met").select(*names).union(light.select(*names)).union(bare.select(*names))


# ---------------------------------------------------------------- prefix sums


def running_offsets(cells: DataFrame, part: list[str], index: str, value: str, out: str, fan: int = 1024) -> DataFrame:
    """Adds to each cell the sum of `value` over the cells of its part with a smaller index.

    Two levels: runs of `fan` indices are summed first, so no window holds more than about
    max(fan, cells/fan) rows of one part. (part, index) must be unique and part not null.
    """
    run = F.floor(F.col(index) / F.lit(fan))
    cells = cells.withColumn("_run", run)
    runs = cells.groupBy(*part, "_run").agg(F.sum(value).alias("_total"))
    before = Window.partitionBy(*part).orderBy("_run").rowsBetween(Window.unboundedPreceding, -1)
    runs = runs.select(*part, "_run", F.coalesce(F.sum("_total").over(before), F.lit(0)).alias("_base"))
    inner = Window.partitionBy(*part, "_run").orderBy(index).rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.withColumn("_inner", F.coalesce(F.sum(value).over(inner), F.lit(0)))
    joined = cells.join(runs, [*part, "_run"])
    return joined.withColumn(out, (F.col("_base") + F.col("_inner")).cast("long")).drop("_run", "_base", "_inner")


# ---------------------------------------------------------------- components


def _local_stars(batches):
    """Replaces the edges of a partition by stars around the smallest node of each local component."""
    a, b = [], []
    for x in batches:
        a.append(x.column(0).to_numpy())
        b.append(x.column(1).to_numpy())
    if not a:
        return
    nodes, flat = np.unique(np.concatenate(a + b), return_inverse=True)
    root = smallest_labels(len(nodes), flat[: len(flat) // 2], flat[len(flat) // 2 :])
    off = root != np.arange(len(nodes))
    yield pa.RecordBatch.from_arrays([pa.array(nodes[off]), pa.array(nodes[root[off]])], names=["a", "b"])


def smallest_labels(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """For nodes 0..n-1 and edges a-b: the smallest node that each reaches."""
    root = np.arange(n)
    while len(a):
        low = np.minimum(root[a], root[b])
        high = np.maximum(root[a], root[b])
        np.minimum.at(root, high, low)
        while True:
            jumped = root[root]
            if (jumped == root).all():
                break
            root = jumped
        left = root[a] != root[b]
        a, b = a[left], b[left]
    return root


def components(edges: DataFrame) -> DataFrame:
    """(node, component): the smallest node that each node of an edge (a, b) reaches.

    Rounds of star contraction over aggregates and joins; each round's edges are a written table, so
    the lineage stays short and a lost executor costs one round at most.
    """
    spark = edges.sparkSession
    edges = edges.select(F.col("a").cast("long"), F.col("b").cast("long")).where("a <> b")
    now = keep(edges.mapInArrow(_local_stars, "a long, b long"), "stars")
    state = None
    while True:
        both = now.union(now.select("b", "a")).toDF("a", "b")
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        # every larger neighbour hangs below the smallest node around it
        big = both.where("b > a").join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        big = keep(big, "large")
        low2 = big.groupBy("a").agg(F.min("b").alias("m"))
        new = big.join(low2, "a").select("a", "b", "m")
        new = new.select("a", "m").union(new.where("b > m").select("b", "m")).toDF("a", "b").where("a <> b").distinct()
        new = keep(new, "stars")
        mark = new.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        discard(now, big)
        now = new
        if mark == state:
            break
        state = mark
    return now.groupBy("a").agg(F.min("b").alias("component")).withColumnRenamed("a", "node").union(
        now.select("b", "b").distinct()
    )


# ---------------------------------------------------------------- hashing of text bytes

_RNG = np.random.default_rng(20240229)
BYTE_CODE = _RNG.integers(1, 2**64, 256, dtype=np.uint64, endpoint=False) | np.uint64(1)
BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
INVERSE = np.uint64(pow(int(BASE), -1, 2**64))


def powers(base: np.uint64, n: int) -> np.ndarray:
    out = np.full(n, base, dtype=np.uint64)
    out[:1] = 1
    return np.multiply.accumulate(out)


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser of 64-bit words (the public splitmix64 constants)."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def joined_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string or binary column laid end to end, and the n+1 offsets; null is empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    column = column.cast(pa.large_binary())
    if column.null_count:
        column = column.fill_null(b"")
    offsets = np.frombuffer(column.buffers()[1], dtype=np.int64)[column.offset : column.offset + len(column) + 1]
    if not len(column) or column.buffers()[2] is None:
        return np.zeros(0, dtype=np.uint8), np.zeros(len(column) + 1, dtype=np.int64)
    data = np.frombuffer(column.buffers()[2], dtype=np.uint8)[offsets[0] : offsets[-1]]
    return data, offsets - offsets[0]


def release() -> None:
    """Gives memory that a task is done with back to the system: a worker stays for a while beside others."""
    import ctypes
    import gc

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library: nothing to trim


def slices(batch: pa.RecordBatch, text: str, most: int = 8 << 20):
    """Cuts a batch so that each slice holds about `most` text bytes, one row at least."""
    column = batch.column(batch.schema.get_field_index(text))
    _, offsets = joined_bytes(column)
    at = 0
    while at < len(column):
        end = max(at + 1, int(np.searchsorted(offsets, offsets[at] + most, side="right")) - 1)
        yield batch.slice(at, end - at)
        at = end

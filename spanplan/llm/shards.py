"""Sharding: longest-processing-time scheduling of groups that must stay together.

Groups of equal texts go, largest first, to the least-loaded shard. Groups of one size are alike, so the schedule runs
over sizes: how many of a size's groups each shard gets is what a heap would give them one after another. Which
of them, a rank within the size decides. Slots within a shard come from prefix sums over small cells, so no task ever
holds a shard, a size or a large group.
"""

from __future__ import annotations

import heapq

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import keep, meet, running_offsets, table

LAW = "bytes"
#: Rows in a cell, about; and a group of at least one row in this many is joined by broadcast (there are no more of those).
CELL_ROWS, HOT_SHARE = 200, 1024


def least_loaded(loads: list[int], size: int, n: int) -> list[int]:
    """How many of n groups of one size each shard gets, when each goes to the least load (then the smallest number); adds them to loads.

    A shard's loads before its 1st, 2nd, ... of these groups are a progression; the n smallest members of all progressions are
    taken. Those surely among them are taken at once, the last few by a heap.
    """
    given = [0] * len(loads)
    if size > 0 and n > len(loads):
        low, high = min(loads), max(loads) + size * n

        def under(level: int) -> int:
            return sum(max(0, -(-(level - x) // size)) for x in loads)

        while low < high:  # the greatest level with at most n members below it
            mid = (low + high + 1) // 2
            low, high = (mid, high) if under(mid) <= n else (low, mid - 1)
        given = [max(0, -(-(low - x) // size)) for x in loads]
    heap = [(x + g * size, s) for s, (x, g) in enumerate(zip(loads, given, strict=True))]
    heapq.heapify(heap)
    for _ in range(n - sum(given)):
        load, s = heapq.heappop(heap)
        given[s] += 1
        heapq.heappush(heap, (load + size, s))
    for s, g in enumerate(given):
        loads[s] += g * size
    return given


def schedule(sizes: list[tuple[int, int]], shards: int) -> list[tuple[int, int, list[tuple[int, int]]]]:
    """LPT over (size, number of groups): (size, number, [(upto, shard)]), where a shard gets the ranks from the last `upto` to its own."""
    loads, out = [0] * shards, []
    for size, n in sorted(sizes, reverse=True):
        upto, ends = 0, []
        for s, g in enumerate(least_loaded(loads, size, n)):
            if g:
                upto += g
                ends.append((upto, s))
        out.append((size, n, ends))
    return out


def shard_documents(docs: DataFrame, shards: int = 24) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard) for every row of docs.

    Law `bytes`: shard sizes are near equal; size is the text's UTF-8 bytes plus 8. Null texts have no bytes,
    their checksum is that of no bytes (0), and they form a group apart from empty texts. Null and repeated ids are rows
    like any other and get slots of their own. Slots within a shard follow a hash of the row's number, then doc_id, and agree
    in reruns over the same files. No rows give no rows. One row a group size reaches the driver: with texts of b bytes in all
    at most the root of 2 * b sizes differ.
    """
    spark = docs.sparkSession
    raw = F.col("text").cast("binary")
    base = keep(
        docs.select(
            F.col("doc_id").cast("long"),
            (F.coalesce(F.octet_length("text"), F.lit(0)) + 8).cast("long").alias("size"),
            F.coalesce(F.crc32(raw), F.lit(0)).cast("long").alias("text_crc32"),
            F.coalesce(F.md5(raw), F.lit("null")).alias("same"),
            F.monotonically_increasing_id().alias("row"),
        ),
        "sized",
    )
    groups = keep(base.groupBy("same").agg(F.sum("size").alias("bytes"), F.count("*").alias("rows")), "groups")
    sizes = groups.groupBy("bytes").agg(F.count("*").alias("n"), F.sum("rows").alias("rows")).collect()
    total = sum(r.rows for r in sizes)
    plan = schedule([(r.bytes, r.n) for r in sizes], shards)
    kind = pa.schema([("bytes", pa.int64()), ("n_groups", pa.int64()), ("ends", pa.list_(pa.struct([("upto", pa.int64()), ("shard", pa.int32())])))])
    ends = [[{"upto": u, "shard": s} for u, s in e] for _, _, e in plan]
    where = spark.createDataFrame(pa.table([[b for b, _, _ in plan], [n for _, n, _ in plan], ends], schema=kind))
    # the rank of a group among those of its size: cells of a size are counted first
    ranked = groups.join(where, "bytes").withColumn("cell", F.pmod(F.xxhash64("same"), F.ceil(F.col("n_groups") / CELL_ROWS)))
    counts = running_offsets(ranked.groupBy("bytes", "cell").agg(F.count("*").alias("n")), ["bytes"], "cell", "n", "start")
    in_cell = Window.partitionBy("bytes", "cell").orderBy("same")
    ranked = ranked.join(counts.select("bytes", "cell", "start"), ["bytes", "cell"]).withColumn("rank", F.col("start") + F.row_number().over(in_cell) - 1)
    dealt = keep(ranked.select("same", "rows", F.filter("ends", lambda e: e.upto > F.col("rank"))[0].shard.alias("shard")), "dealt")
    placed = meet(base, dealt, ["same"], F.col("rows") * HOT_SHARE >= F.lit(total))
    cells = max(1, -(-total // (shards * CELL_ROWS)))
    placed = keep(placed.select("doc_id", "size", "text_crc32", "row", "shard", F.pmod(F.xxhash64("row"), F.lit(cells)).alias("cell")), "placed")
    starts = running_offsets(placed.groupBy("shard", "cell").agg(F.count("*").alias("n")), ["shard"], "cell", "n", "start")
    in_cell = Window.partitionBy("shard", "cell").orderBy("doc_id", "row")
    slot = F.col("start") + F.row_number().over(in_cell) - 1
    out = placed.join(starts.select("shard", "cell", "start"), ["shard", "cell"]).withColumn("slot", slot)
    return out.select("doc_id", "size", "text_crc32", F.lit(LAW).alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op4_lpt_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """shard_documents() over documents with 24 shards; hard rows as there."""
    return shard_documents(table(spark, sf_dir, "documents"))

"""Mixing sources to target weights with a low-discrepancy schedule.

Golden-ratio points fall on the cumulative weights of the sources, so that any run of slots holds each source
in proportion. The k-th slot of a source takes the k-th block of that source's shuffled stream of words, going
round when the blocks are used up; blocks of a source hold equally many words. Slots are made, ranked and joined to
blocks as tables; one row a source is all that the driver sees.
"""

from __future__ import annotations

from typing import NamedTuple

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import keep, running_offsets, table

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (1, 2, 3)
MOST = 3
#: Words in a block, and blocks that a source has at least (where it has the words), so that half a block is little of it.
BLOCK_WORDS, LEAST_BLOCKS = 2000, 1 << 13
#: The golden ratio's fraction to 18 places: slots' points are exact decimals.
GOLDEN = "0.618033988749894848"


def capped_targets(sizes: list[int], weights: list[int], most: int = MOST) -> list[float]:
    """Shares of the total by weight, none above `most` times its size; what is cut goes to the others by weight."""
    target = [0.0] * len(sizes)
    free, left = [i for i in range(len(sizes))], float(sum(sizes))
    while free:
        whole = sum(weights[i] for i in free)
        over = [i for i in free if left * weights[i] / whole > most * sizes[i]]
        if not over:
            for i in free:
                target[i] = left * weights[i] / whole
            break
        for i in over:
            target[i] = float(most * sizes[i])
        free = [i for i in free if i not in set(over)]
        left = float(sum(sizes)) - sum(target)
    return target


def schedule(spark: SparkSession, used: list[int]) -> DataFrame:
    """(slot, source_no, rank): each source has as many slots as `used` says, and rank of them come before a slot.

    The slots' golden-ratio points in order go to the sources by cumulative numbers. Two-level sums: no single window.
    """
    n = sum(used)
    points = spark.range(n).select(F.col("id").alias("slot"), F.expr(f"pmod(CAST(id + 1 AS DECIMAL(19, 0)) * {GOLDEN}BD, 1BD)").alias("u"))
    points = points.withColumns({"all": F.lit(0), "cell": F.floor(F.col("u").cast("double") * max(1, -(-n // 256)))})
    before = running_offsets(points.groupBy("all", "cell").agg(F.count("*").alias("n")), ["all"], "cell", "n", "base")
    place = F.col("base") + F.row_number().over(Window.partitionBy("cell").orderBy("u", "slot")) - 1
    ends = F.lit(np.cumsum(np.asarray(used, dtype=np.int64)))
    placed = points.join(before.select("cell", "base"), "cell").withColumn("place", place)
    s = placed.select("slot", F.size(F.filter(ends, lambda e: e <= F.col("place"))).alias("source_no"), F.floor(F.col("slot") / 256).alias("run"))
    runs = running_offsets(s.groupBy("source_no", "run").agg(F.count("*").alias("n")), ["source_no"], "run", "n", "base")
    in_run = Window.partitionBy("source_no", "run").orderBy("slot")
    return s.join(runs.drop("n"), ["source_no", "run"]).select("slot", "source_no", (F.col("base") + F.row_number().over(in_run) - 1).alias("rank"))


def mix(docs: DataFrame, weights: tuple[int, ...] = WEIGHTS, most: int = MOST, seed: int = 17) -> DataFrame:
    """docs with size, source_size, target, taken (words the mix takes), copies (times its first word is taken) and slots.

    slots are the places of those copies in the mixed order, ascending; rows of one slot are one block.

    All rows and columns stay. Sources go by code point, null last, and weigh 1, 2, 3, 1, ...; null and empty
    texts have size 0 and are taken 0 times. Each source's taken words differ from its target by half a
    block at most; no document is taken more than `most` times. Reruns over the same files agree: order within a source
    comes from a hash of doc_id and size (of the row's number where the id is null), then doc_id. Repeated rows are rows each.
    No rows give no rows. One row a source reaches the driver.
    """
    names = [c for c in docs.columns if c not in ("size", "source_size", "target", "taken", "copies", "slots")]
    # written once, so that words are counted once, rows have numbers, and the plan reads sizes without texts
    sized = keep(counted(docs.select(*names)), "sized")
    at = placed(sized.select("_mix_row", "doc_id", "source", "size"), weights, most, seed)
    own = at.docs.select("_mix_row", "source_no", "_block", "source_size", "target", "taken", "copies").join(
        at.taken_slots.select("source_no", F.col("block").alias("_block"), "slots"), ["source_no", "_block"], "left"
    )
    slots = F.when(F.col("copies") > 0, F.col("slots")).otherwise(F.array().cast("array<long>"))
    own = own.select("_mix_row", "source_size", "target", "taken", "copies", slots.alias("slots"))
    return sized.join(own, "_mix_row").select(*names, "size", "source_size", "target", "taken", "copies", "slots")


def counted(docs: DataFrame) -> DataFrame:
    """docs with size, the number of words, and _mix_row, a number of the row that holds once this is written."""
    words = F.coalesce(F.regexp_count("text", F.lit(WORD)), F.lit(0)).cast("long")
    return docs.withColumns({"size": words, "_mix_row": F.monotonically_increasing_id()})


def plan(sources: list, weights: tuple[int, ...], most: int):
    """Per source: target, number of blocks, and the number of slots it needs. sources: rows of (source, size)."""
    sources = sorted(sources, key=lambda r: (r.source is None, (r.source or "").encode()))
    sizes = [r.size for r in sources]
    target = capped_targets(sizes, [weights[i % len(weights)] for i in range(len(sizes))], most)
    blocks = [max(1, min(s, max(LEAST_BLOCKS, -(-s // BLOCK_WORDS)))) for s in sizes]
    need = [t * b / s if s else 0.0 for t, b, s in zip(target, blocks, sizes, strict=True)]
    return sources, sizes, target, blocks, need


class Placed(NamedTuple):
    """Rows with their place (source_no, _start, _block, n_blocks), and per (source_no, block) the slots that take it."""

    docs: DataFrame
    taken_slots: DataFrame


def placed(sized: DataFrame, weights, most, seed) -> Placed:
    """sized: (_mix_row, doc_id, source, size)."""
    spark = sized.sparkSession
    per = sized.groupBy("source").agg(F.sum("size").alias("size"), F.count("*").alias("rows")).collect()
    rows = {r.source: r.rows for r in per}
    sources, sizes, target, blocks, need = plan(per, weights, most)
    used = [min(round(n), most * b) for n, b in zip(need, blocks, strict=True)]
    facts = []
    for i, r in enumerate(sources):
        full, extra = divmod(used[i], blocks[i])
        end = -(-extra * sizes[i] // blocks[i])  # words of the stream that are taken once more
        facts.append((r.source, i, sizes[i], target[i], full, end, -(-rows[r.source] // 200), blocks[i]))
    facts = F.broadcast(spark.createDataFrame(facts, "s string, source_no int, source_size long, target double, full long, more long, cells long, n_blocks long"))
    # the k-th slot of a source takes its k-th block, going round
    ranked = schedule(spark, used).join(facts.select("source_no", "n_blocks"), "source_no")
    taken_slots = ranked.groupBy("source_no", F.pmod("rank", "n_blocks").alias("block")).agg(F.sort_array(F.collect_list("slot")).alias("slots"))
    # rows without an id have one hash: their numbers keep them apart
    key = F.xxhash64(F.lit(seed), "doc_id", "size", F.when(F.col("doc_id").isNull(), F.col("_mix_row")))
    dealt = sized.join(facts, sized.source.eqNullSafe(F.col("s"))).withColumn("_key", key)
    dealt = dealt.withColumn("cell", F.pmod("_key", "cells"))
    cells = dealt.groupBy("source_no", "cell").agg(F.sum("size").alias("n"))
    starts = running_offsets(cells, ["source_no"], "cell", "n", "base").select("source_no", "cell", "base")
    with_cell = dealt.join(starts, ["source_no", "cell"])
    before = Window.partitionBy("source_no", "cell").orderBy("_key", "doc_id", "size", "_mix_row").rowsBetween(Window.unboundedPreceding, -1)
    start = F.col("base") + F.coalesce(F.sum("size").over(before), F.lit(0))
    docs = (
        with_cell.withColumn("_start", start)
        .withColumn("_block", F.when(F.col("size") > 0, F.expr("_start * n_blocks DIV source_size")))
        .withColumn("taken", (F.col("full") * F.col("size") + F.greatest(F.lit(0), F.least(F.col("_start") + F.col("size"), F.col("more")) - F.col("_start"))).cast("long"))
        .withColumn("copies", F.when(F.col("size") > 0, F.col("full") + (F.col("_start") < F.col("more")).cast("long")).otherwise(0))
        .drop("cell", "cells", "base", "_key", "full", "more", "s")
    )
    return Placed(docs, taken_slots)


def parts(at: Placed) -> DataFrame:
    """(_mix_row, slot, first_word, words): the mixed order, a row for each stretch of a document in a slot."""
    # block j holds the words from ceil(j * source_size / n_blocks)
    d = at.docs.where("taken > 0").select("_mix_row", "source_no", "_start", "size", "source_size", "n_blocks", F.explode(F.expr("sequence(_block, (_start + size - 1) * n_blocks DIV source_size)")).alias("block"))
    d = d.join(at.taken_slots, ["source_no", "block"]).select("*", F.explode("slots").alias("slot"))
    low, high = (F.expr(f"({e} * source_size + n_blocks - 1) DIV n_blocks - _start") for e in ("block", "(block + 1)"))
    first = F.greatest(F.lit(0).cast("long"), low)
    return d.select("_mix_row", "slot", first.alias("first_word"), (F.least("size", high) - first).alias("words"))


def op9_source_mixture(spark: SparkSession, sf_dir: str) -> DataFrame:
    """mix() over documents, with the parts (slot, first word, words) of each in the mixed order; hard rows as there."""
    docs = table(spark, sf_dir, "documents")
    # the counted words are a few bytes a document, read thrice, and so are their places
    sized = keep(counted(docs).select("_mix_row", F.col("doc_id").cast("long"), "source", "size"), "sized")
    at = placed(sized, WEIGHTS, MOST, 17)
    at = at._replace(docs=keep(at.docs, "placed"), taken_slots=keep(at.taken_slots, "slots"))
    own = parts(at).groupBy("_mix_row").agg(F.sort_array(F.collect_list(F.struct("slot", "first_word", "words"))).alias("parts"))
    out = at.docs.join(own, "_mix_row", "left")
    return out.select("doc_id", "size", "source_size", "target", "taken", F.coalesce("parts", F.array().cast(own.schema["parts"].dataType)).alias("parts"))

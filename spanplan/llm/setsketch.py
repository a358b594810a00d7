"""MinHash-type near-duplicate detection with SetSketch registers.

Each element of a set puts exponentially distributed values into the registers, spaced so that its values rise
from register to register and drawing can stop early. A register keeps the smallest value on a
logarithmic scale, truncated to 16 bits. Registers merge by maximum; equal registers mark similar sets. Bands
of registers give candidate pairs, a joint likelihood of two sketches discards hopeless ones with a wide margin,
and the full sets decide.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BYTE_CODE, components, joined_bytes, keep, meet, mix64, release, slices, smallest_labels, table

RATE, SCALE, TOP = 20.0, 1.001, 65534
#: Registers in a band, and the greatest probability that a pair at the threshold shares no band.
ROWS, MISS = 7, 1e-6
#: Members and shingles in a block of a cluster, about.
BLOCK_ROWS, BLOCK_SHINGLES = 512, 400_000


def band_count(similarity: float) -> int:
    return int(np.ceil(np.log(MISS) / np.log1p(-(similarity**ROWS))))


def register_count(bands: int) -> int:
    """The smallest prime that holds the bands: a stride through so many registers meets each once."""
    m = ROWS * bands
    while any(m % k == 0 for k in range(2, int(m**0.5) + 1)):
        m += 1
    return m

_SPACE = np.zeros(256, dtype=bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32


def word_hashes(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of the lower-cased words of each text, and where each text's words begin (n+1 offsets)."""
    if not len(data):
        return np.zeros(0, dtype=np.uint64), np.zeros(len(offsets), dtype=np.int64)
    word = ~_SPACE[data]
    joins = word.copy()
    joins[0] = False
    joins[1:] &= word[:-1]
    inner = offsets[1:-1]
    joins[inner[inner < len(data)]] = False  # a text's first byte continues no word
    starts = np.flatnonzero(word & ~joins)
    follows = np.append(joins[1:], False)
    ends = np.flatnonzero(word & ~follows) + 1
    if not len(starts):
        return np.zeros(0, dtype=np.uint64), np.zeros(len(offsets), dtype=np.int64)
    # a word's hash is a sum over its bytes of a scrambled value of byte and place, so places don't cancel as in polynomials
    first = np.repeat(starts, np.diff(np.append(starts, len(data))))
    place = np.arange(starts[0], len(data)) - first
    value = mix64(BYTE_CODE[_LOWER[data[starts[0] :]]] + place.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    value[~word[starts[0] :]] = 0
    sums = np.add.reduceat(value, starts - starts[0])
    hashes = mix64(sums ^ (ends - starts).astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93))
    return hashes, np.searchsorted(starts, offsets)


def shingle_sets(data: np.ndarray, offsets: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct hashes of `width` consecutive words of each text (fewer words: of the whole), and n+1 offsets."""
    words, at = word_hashes(data, offsets)
    counts = np.diff(at)
    made = np.where(counts >= width, counts - width + 1, np.minimum(counts, 1))
    owner = np.repeat(np.arange(len(counts)), made)
    first = np.cumsum(made) - made
    start = np.arange(len(owner)) - first[owner] + at[:-1][owner]
    length = np.minimum(counts, width)[owner]
    h = np.zeros(len(owner), dtype=np.uint64)
    padded = np.append(words, np.zeros(width, dtype=np.uint64))
    for k in range(width):
        h = mix64(h + np.where(k < length, padded[start + k], np.uint64(k)) * np.uint64(2 * k + 3) + np.uint64(0x9E3779B97F4A7C15))
    order = np.argsort(h, kind="stable")
    order = order[np.argsort(owner[order], kind="stable")]
    h, owner = h[order], owner[order]
    fresh = np.ones(len(h), dtype=bool)
    fresh[1:] = (h[1:] != h[:-1]) | (owner[1:] != owner[:-1])
    h, owner = h[fresh], owner[fresh]
    return h, np.searchsorted(owner, np.arange(len(counts) + 1))


def sketches(hashes: np.ndarray, offsets: np.ndarray, m: int) -> np.ndarray:
    """One row of m registers (uint16) for each set; 0 in every register of an empty set."""
    n = len(offsets) - 1
    least = np.full(n * m, np.inf)
    owner = np.repeat(np.arange(n), np.diff(offsets))
    seed = mix64(hashes ^ np.uint64(0xA24BAED4963EE407))
    place = (seed % np.uint64(m)).astype(np.int64)
    stride = ((seed >> np.uint64(32)) % np.uint64(m - 1)).astype(np.int64) + 1
    # the k-th value of an element lies between the (k-1)-th and the k-th of these bounds
    bounds = np.concatenate([[0.0], np.log1p(np.arange(1, m) / (m - np.arange(1, m))) / RATE, [np.inf]])
    state = hashes
    for k in range(m):
        state = mix64(state + np.uint64(0x9E3779B97F4A7C15))
        u = ((state >> np.uint64(11)).astype(np.float64) + 0.5) / 2.0**53
        low, high = bounds[k], bounds[k + 1]
        # exponential, truncated to the interval
        x = low - np.log1p(-u * (1 - np.exp(-RATE * (high - low)))) / RATE if np.isfinite(high) else low - np.log(u) / RATE
        np.minimum.at(least, owner * m + place, x)
        if k + 1 == m:
            break
        worst = least.reshape(n, m).max(1)
        on = worst[owner] > bounds[k + 1]
        if not on.any():
            break
        owner, place, stride, state = owner[on], place[on], stride[on], state[on]
        place = place + stride
        place -= m * (place >= m)
    with np.errstate(divide="ignore", invalid="ignore"):
        level = np.floor(1 - np.log(least) / np.log(SCALE))
    level = np.where(np.isfinite(least), level + TOP // 2, 0)
    return np.clip(level, 0, TOP + 1).astype(np.uint16).reshape(n, m)


def merged(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The sketch of the union."""
    return np.maximum(a, b)


def likely_similarity(a: np.ndarray, b: np.ndarray, n_a: np.ndarray, n_b: np.ndarray, steps: int = 100) -> np.ndarray:
    """Jaccard similarities of greatest likelihood of pairs of sketches (rows of a and b) of sets of known sizes.

    Joint estimate: of how many registers are larger, smaller and equal, given the sizes.
    """
    up, down = (a > b).sum(-1)[:, None], (a < b).sum(-1)[:, None]
    same = a.shape[-1] - up - down
    n_a, n_b = np.maximum(n_a, 1e-9)[:, None], np.maximum(n_b, 1e-9)[:, None]
    u, v = n_a / (n_a + n_b), n_b / (n_a + n_b)
    j = np.minimum(u / v, v / u) * np.linspace(0, 1, steps)[None, :]

    def p(x):
        return -np.log1p(-np.clip(x, 0, 1) * (SCALE - 1) / SCALE) / np.log(SCALE)

    more, fewer = p(u - v * j), p(v - u * j)
    tiny = 1e-12
    likelihood = up * np.log(more + tiny) + down * np.log(fewer + tiny) + same * np.log(np.maximum(1 - more - fewer, 0) + tiny)
    return np.take_along_axis(j, likelihood.argmax(1)[:, None], 1)[:, 0]


#: Registers that are kept for estimates.
ESTIMATED = 128
SETS = "doc_id long, text_key string, n_shingles long, set_key binary, bands array<long>, sketch binary, packed binary"


def text_key() -> Column:
    """A digest of the text; null texts have one of their own."""
    return F.coalesce(F.md5(F.col("text").cast("binary")), F.lit("null"))


def document_sets(docs: DataFrame, width: int, bands: int) -> DataFrame:
    """SETS of every whole text: size and key of the shingle set, band keys, registers, and the compressed text."""

    registers = register_count(bands)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = zstandard.ZstdCompressor(level=3)
        for whole in batches:
            for b in slices(whole, "text", 1 << 20):
                if not b.num_rows:
                    continue
                data, offsets = joined_bytes(b.column(1))
                h, at = shingle_sets(data, offsets, width)
                regs = sketches(h, at, registers)
                n = np.diff(at)
                # two independent sums over a set's hashes make its key
                sums = [np.append(np.uint64(0), np.cumsum(mix64(h ^ np.uint64(c)))) for c in (0x6A09E667F3BCC909, 0xBB67AE8584CAA73B)]
                keys = np.stack([s[at[1:]] - s[at[:-1]] for s in sums] + [n.astype(np.uint64)], axis=1)
                rows = regs[:, : ROWS * bands].reshape(len(n), bands, ROWS).astype(np.uint64)
                band = np.arange(bands, dtype=np.uint64)[None, :] + np.zeros((len(n), 1), dtype=np.uint64)
                for r in range(ROWS):
                    band = mix64(band * np.uint64(0x9E3779B97F4A7C15) + rows[:, :, r] + np.uint64(1))
                raw = data.tobytes()
                keyed = pa.ListArray.from_arrays(pa.array(np.arange(0, len(n) * bands + 1, bands), pa.int32()), pa.array(band.view(np.int64).ravel()))
                yield pa.RecordBatch.from_arrays(
                    [b.column(0), b.column(2), pa.array(n, pa.int64()), pa.array([x.tobytes() for x in keys], pa.binary()), keyed, pa.array([x.tobytes() for x in regs[:, :ESTIMATED]], pa.binary()), pa.array([packer.compress(raw[offsets[i] : offsets[i + 1]]) for i in range(len(n))], pa.binary())],
                    names=["doc_id", "text_key", "n_shingles", "set_key", "bands", "sketch", "packed"],
                )
        release()

    return docs.select(F.col("doc_id").cast("long"), "text", text_key().alias("text_key")).mapInArrow(run, SETS)


def block_links(ids: np.ndarray, n: np.ndarray, regs: np.ndarray, data: np.ndarray, offsets: np.ndarray, width: int, share: int, whole: int) -> tuple[np.ndarray, np.ndarray]:
    """Stars (a, b) that connect the documents of a block as their links do.

    Estimates discard pairs six standard deviations below the threshold; documents that keep a pair have their full
    sets compared with one another, exactly, as products of incidence rows over the shingles that occur twice.
    """
    j = share / whole
    hopeless = j - 6 * (j * (1 - j) / regs.shape[1]) ** 0.5
    open_rows = np.zeros(len(ids), dtype=bool)
    for i in range(len(ids) - 1):
        if open_rows[i] and open_rows[i + 1 :].all():
            continue
        other = np.arange(i + 1, len(ids))
        other = other[whole * np.minimum(n[i], n[other]) >= share * np.maximum(n[i], n[other])]
        # equal registers alone bound the estimate: the rest only if those are many
        equal = (regs[other] == regs[i]).mean(1)
        other = other[equal >= hopeless - 0.1]
        if len(other):
            kept = other[likely_similarity(regs[i][None, :], regs[other], n[i : i + 1], n[other]) >= hopeless]
            open_rows[kept] = True
            open_rows[i] |= len(kept) > 0
    rows = np.flatnonzero(open_rows)
    if not len(rows):
        return ids[:0], ids[:0]
    parts = [data[offsets[i] : offsets[i + 1]] for i in rows]
    at = np.concatenate([[0], np.cumsum([len(p) for p in parts])])
    h, at = shingle_sets(np.concatenate(parts), at, width)
    owner = np.repeat(np.arange(len(rows)), np.diff(at))
    _, code, times = np.unique(h, return_inverse=True, return_counts=True)
    twice = times > 1
    owner, code = owner[twice[code]], (np.cumsum(twice) - 1)[code[twice[code]]]
    common = np.zeros((len(rows), len(rows)), dtype=np.float32)
    order = np.argsort(code, kind="stable")
    code, owner = code[order], owner[order]
    for start in range(0, int(twice.sum()), 4096):
        lo, hi = np.searchsorted(code, [start, start + 4096])
        dense = np.zeros((len(rows), 4096), dtype=np.float32)
        dense[owner[lo:hi], code[lo:hi] - start] = 1
        common += dense @ dense.T
    size = n[rows].astype(np.float64)
    linked = whole * common.astype(np.float64) >= share * (size[:, None] + size[None, :] - common)
    a, b = np.nonzero(np.triu(linked, 1))
    root = smallest_labels(len(rows), a, b)
    off = root != np.arange(len(rows))
    return ids[rows[off]], ids[rows[root[off]]]


def links(members: DataFrame, width: int, share: int, whole: int) -> DataFrame:
    """Links (a, b) within clusters. members: (cluster, row, n_shingles, sketch, packed)."""
    size = members.groupBy("cluster").agg(F.count("*").alias("rows"), F.sum("n_shingles").alias("shingles"))
    # parts of a large cluster meet two by two; small clusters are packed, several to a block
    parts = F.greatest(F.ceil(F.col("rows") / BLOCK_ROWS), F.ceil(F.col("shingles") / BLOCK_SHINGLES))
    size = size.withColumn("parts", parts)
    small = size.where("parts = 1").agg(F.sum("rows"), F.sum("shingles")).first()
    packs = int(max((small[0] or 0) / BLOCK_ROWS, (small[1] or 0) / BLOCK_SHINGLES)) + 1
    dealt = members.join(size.select("cluster", "parts"), "cluster")
    dealt = dealt.withColumn("part", F.pmod(F.xxhash64("row"), F.col("parts")))
    other = F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("other")
    dealt = dealt.select("*", other)
    alone = F.col("parts") == 1
    dealt = dealt.select(
        F.when(alone, F.lit(-1)).otherwise(F.col("cluster")).alias("cluster"),
        F.when(alone, F.pmod(F.xxhash64("cluster"), F.lit(packs))).otherwise(F.least("part", "other")).alias("low"),
        F.when(alone, F.lit(0)).otherwise(F.greatest("part", "other")).alias("high"),
        "row", "n_shingles", "sketch", "packed",
    )

    def run(block: pa.Table) -> pa.Table:
        opener = zstandard.ZstdDecompressor()
        block = block.combine_chunks()
        texts = [opener.decompress(x) for x in block.column("packed").to_pylist()]
        regs = np.stack([np.frombuffer(x, dtype=np.uint16) for x in block.column("sketch").to_pylist()])
        offsets = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
        a, b = block_links(block.column("row").to_numpy(), block.column("n_shingles").to_numpy(), regs, np.frombuffer(b"".join(texts), dtype=np.uint8), offsets, width, share, whole)
        release()
        return pa.table({"a": pa.array(a, pa.int64()), "b": pa.array(b, pa.int64())})

    return dealt.groupBy("cluster", "low", "high").applyInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, width: int = 5, share: int = 80, whole: int = 100) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept, text_key, stays): components of the links whole * |A & B| >= share * |A | B|.

    One row for each row of docs. Null, empty and blank texts have empty sets and link with nothing; texts with fewer than
    `width` words have one shingle. Rows are told apart by a number of their own: repeated ids are documents each, and a null
    doc_id links like any other. component_id is the smallest id that a row reaches (null where all are null); kept is doc_id =
    component_id, and for a null id whether it is the one that stays. stays marks one row of each component: the smallest id,
    then text digest, then any. text_key is the text's digest. No rows give no rows.

    Equal sets are one class, which one row stands for, so copies are never paired. Classes that share a band, directly or
    through others, form a cluster; all pairs of a cluster are compared in blocks and confirmed on full sets. A pair at
    the threshold is missed with a probability of at most MISS, closer ones with less.
    """
    bands = band_count(share / whole)
    # rows get numbers when they are written, so later plans agree on them
    sets = keep(document_sets(docs, width, bands).withColumn("row", F.monotonically_increasing_id()), "sets")
    full = sets.where("n_shingles > 0")
    order = F.struct(F.col("doc_id").isNull().alias("none"), F.col("doc_id").alias("id"), F.col("text_key").alias("text"), F.col("row").alias("row"))
    classes = keep(full.groupBy("set_key").agg(F.min(order).alias("least"), F.count("*").alias("copies")).select("set_key", F.col("least.row").alias("rep"), "least", "copies"), "classes")
    reps = classes.select(F.col("rep").alias("r"))
    banded = full.select("row", "bands").join(reps, F.col("row") == F.col("r"), "left_semi").select("row", F.explode("bands").alias("band"))
    leaders = banded.groupBy("band").agg(F.min("row").alias("leader"), F.max("row").alias("last")).where("leader < last").select("band", "leader")
    near = keep(banded.join(leaders.hint("merge"), "band").where("row <> leader").select(F.col("row").alias("a"), F.col("leader").alias("b")).distinct(), "near")
    clusters = components(near).toDF("r", "cluster")
    rows = full.select("row", "n_shingles", "sketch", "packed")
    members = keep(rows.join(clusters.hint("merge"), F.col("row") == F.col("r")).select("cluster", "row", "n_shingles", "sketch", "packed"), "members")
    label = components(links(members, width, share, whole)).toDF("rep", "node")
    joined = classes.join(label, "rep", "left").withColumn("node", F.coalesce("node", "rep"))
    best = joined.groupBy("node").agg(F.min("least").alias("best"))
    joined = joined.join(best, "node").select("set_key", F.col("best.id").alias("component"), F.col("best.row").alias("stay"), "copies")
    own = sets.select("row", "doc_id", "text_key", "n_shingles", F.when(F.col("n_shingles") > 0, F.col("set_key")).alias("set_key"))
    out = meet(own, keep(joined, "joined"), ["set_key"], F.col("copies") > (1 << 16))
    stays = F.coalesce(F.col("stay"), F.col("row")) == F.col("row")
    component = F.coalesce("component", "doc_id")
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, stays).alias("kept"), "text_key", stays.alias("stays"))


def op8_setsketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """near_duplicates() over documents with shingles of 3 words and a similarity of 0.85; hard rows as there."""
    return near_duplicates(table(spark, sf_dir, "documents"), width=3, share=85).select("doc_id", "n_shingles", "component_id", "kept")


OP8_SQL = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(words[i : i + 2], ' ') AS sh FROM (SELECT doc_id, words, unnest(range(1, greatest(len(words) - 2, least(len(words), 1)) + 1)) AS i FROM w)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS common FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100 * common >= 85 * (a.n + b.n - common)),
e AS (SELECT x, y FROM l UNION ALL SELECT y, x FROM l),
r AS (SELECT doc_id AS x, doc_id AS y FROM documents UNION SELECT r.x, e.y FROM r JOIN e ON r.y = e.x),
c AS (SELECT x, min(y) AS c FROM r GROUP BY 1)
SELECT c.x AS doc_id, coalesce(n, 0) AS n_shingles, c AS component_id, c.x = c AS kept FROM c LEFT JOIN n ON n.doc_id = c.x
"""

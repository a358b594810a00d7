"""Exact substring dedup: removes what a document shares with documents of smaller id.

Strings of WINDOW bytes are dealt to tasks by the least hash of the short strings in them, so that equal ones meet
wherever they lie, and a stretch of text travels once. Only stretches whose hash occurs in several documents
travel; suffix sorting then finds, exactly, the smallest document of each string. Messages are one row for a
chunk of documents and a task, so that a passage that a third of all documents share is a few rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BASE, BYTE_CODE, INVERSE, joined_bytes, keep, mix64, powers, slices, table
from .suffix import smallest_owner

WINDOW, SEED = 50, 16
CHUNK = 3 << 20
SEGMENT = 1 << 15
TASK_BYTES = 8 << 20


def stretches(data: np.ndarray, offsets: np.ndarray, window: int = WINDOW) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(start, windows, key): runs of windows with one least seed hash; every window of a document is in one run."""
    span = window - SEED + 1
    end_of = np.repeat(offsets[1:], np.diff(offsets))
    starts, counts, keys = [], [], []
    up, down = powers(BASE, SEGMENT + window + 1), powers(INVERSE, SEGMENT + window + 1)
    for at in range(0, len(data), SEGMENT):
        piece = data[at : at + SEGMENT + window - 1]
        n = len(piece) - window + 1
        if n <= 0:
            break
        total = np.empty(len(piece) + 1, dtype=np.uint64)
        total[0] = 0
        np.cumsum(BYTE_CODE[piece] * up[: len(piece)], out=total[1:])
        seeds = mix64((total[SEED:] - total[:-SEED]) * down[: len(piece) - SEED + 1])
        # least of `span` neighbours by doubling
        least, width = seeds, 1
        while width * 2 <= span:
            least = np.minimum(least[:-width], least[width:])
            width *= 2
        if width < span:
            least = np.minimum(least[: len(least) - (span - width)], least[span - width :])
        least = least[:n]
        inside = np.arange(at, at + n) + window <= end_of[at : at + n]
        head = inside.copy()
        head[1:] &= ~inside[:-1] | (least[1:] != least[:-1])
        # a document's first window starts a run of its own
        own = offsets[np.searchsorted(offsets, at, "left") : np.searchsorted(offsets, at + n, "left")] - at
        head[own[own < n]] = inside[own[own < n]]
        first = np.flatnonzero(head)
        many = np.add.reduceat(inside.astype(np.int64), first) if len(first) else first
        starts.append(first + at)
        counts.append(many)
        keys.append(mix64(~least[first]))  # least hashes are small: spread again
    if not starts:
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.uint64)
    return np.concatenate(starts), np.concatenate(counts), np.concatenate(keys)


def _task_of(key: np.ndarray, tasks: int) -> np.ndarray:
    return ((key >> np.uint64(32)) * np.uint64(tasks) >> np.uint64(32)).astype(np.int64)


CHUNKS = "chunk string, ids binary, lengths binary, packed binary"


def chunks(docs: DataFrame, text: str = "text") -> DataFrame:
    """Documents packed by the chunk: ids and lengths as int64 bytes, texts compressed end to end."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import uuid

        packer = zstandard.ZstdCompressor(level=3)
        held, size = [], 0

        def flush():
            b = pa.Table.from_batches(held).combine_chunks()
            data, offsets = joined_bytes(b.column(1))
            ids = b.column(0).to_numpy().astype(np.int64)
            row = [uuid.uuid4().hex], [ids.tobytes()], [np.diff(offsets).tobytes()], [packer.compress(data.tobytes())]
            return pa.RecordBatch.from_arrays([pa.array(row[0]), *(pa.array(x, pa.binary()) for x in row[1:])], names=["chunk", "ids", "lengths", "packed"])

        for whole in batches:
            for b in slices(whole, "text", CHUNK):
                held.append(b)
                size += b.column(1).nbytes
                if size >= CHUNK:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    return docs.where("doc_id IS NOT NULL").select(F.col("doc_id").cast("long"), F.coalesce(F.col(text), F.lit("")).alias("text")).mapInArrow(run, CHUNKS)


class Chunk:
    """A chunk opened again; the same row always gives the same runs and messages."""

    def __init__(self, ids: bytes, lengths: bytes, packed: bytes):
        self.ids = np.frombuffer(ids, dtype=np.int64)
        self.offsets = np.append(0, np.cumsum(np.frombuffer(lengths, dtype=np.int64)))
        self.data = np.frombuffer(zstandard.ZstdDecompressor().decompress(packed), dtype=np.uint8)

    def find_runs(self) -> Chunk:
        self.start, self.windows, self.key = stretches(self.data, self.offsets)
        self.doc = self.owner(self.start)
        return self

    def owner(self, at: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.offsets, at, side="right") - 1

    def key_messages(self, tasks: int):
        """(task, keys, whether several documents of the chunk have each): keys rise."""
        order = np.lexsort([self.doc, self.key])
        key, doc = self.key[order], self.doc[order]
        first = np.append(True, key[1:] != key[:-1])[: len(key)]
        at = np.flatnonzero(first)
        if not len(at):
            return
        several = np.minimum.reduceat(doc, at) != np.maximum.reduceat(doc, at)
        keys = key[at]
        task = _task_of(keys, tasks)
        edge = np.searchsorted(task, np.arange(tasks + 1))
        for t in np.unique(task).tolist():
            lo, hi = edge[t], edge[t + 1]
            yield t, keys[lo:hi], several[lo:hi]

    def wanted(self, tasks: int, replies: dict[int, bytes]) -> np.ndarray:
        """Runs whose key several documents have."""
        good = []
        for t, keys, _ in self.key_messages(tasks):
            bits = np.unpackbits(np.frombuffer(replies[t], dtype=np.uint8), count=len(keys)).astype(bool)
            good.append(keys[bits])
        good = np.concatenate(good) if good else np.zeros(0, np.uint64)
        at = np.minimum(np.searchsorted(good, self.key), max(len(good) - 1, 0))
        return np.flatnonzero(good[at] == self.key) if len(good) else np.zeros(0, np.int64)

    def by_task(self, runs: np.ndarray, tasks: int):
        """(task, its runs), in one order always."""
        if not len(runs):
            return
        task = _task_of(self.key[runs], tasks)
        order = np.argsort(task, kind="stable")
        runs, task = runs[order], task[order]
        edge = np.flatnonzero(np.append(True, task[1:] != task[:-1]))
        for lo, hi in zip(edge, [*edge[1:], len(runs)], strict=True):
            yield int(task[lo]), runs[lo:hi]

    def text_messages(self, runs: np.ndarray, tasks: int):
        """(task, distinct stretches, smallest id of each, and for each of the task's runs its stretch and its start)."""
        raw = self.data.tobytes()
        for t, mine in self.by_task(runs, tasks):
            seen: dict[bytes, int] = {}
            least, which = [], []
            for r in mine.tolist():
                s = int(self.start[r])
                text, owner = raw[s : s + int(self.windows[r]) + WINDOW - 1], int(self.ids[self.doc[r]])
                k = seen.setdefault(text, len(seen))
                which.append(k)
                if k == len(least):
                    least.append(owner)
                elif owner < least[k]:
                    least[k] = owner
            yield t, list(seen), np.array(least, dtype=np.int64), np.array(which, dtype=np.int64), self.start[mine]

    def covered(self, replies: dict[int, tuple[bytes, ...]]) -> np.ndarray:
        """Which bytes lie in a window that a smaller document has, from the answers and what was sent with the questions."""
        edge = np.zeros(len(self.data) + 1, dtype=np.int32)
        opener = zstandard.ZstdDecompressor()
        for t in sorted(replies):
            least, which, start, sizes = (np.frombuffer(opener.decompress(x), dtype=np.int64) for x in replies[t])
            length = sizes - (WINDOW - 1)
            base = np.cumsum(length) - length
            start, many = np.cumsum(start), length[which]
            own = np.repeat(self.ids[self.owner(start)], many)
            inner = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
            hit = least[np.repeat(base[which], many) + inner] < own
            at = (np.repeat(start, many) + inner)[hit]
            np.add.at(edge, at, 1)
            np.add.at(edge, at + WINDOW, -1)
        return np.cumsum(edge[:-1]) > 0


def _repeated_keys(tasks: int):
    def run(rows: pa.Table) -> pa.Table:
        opener = zstandard.ZstdDecompressor()
        keys, several, source = [], [], []
        for i, (k, s) in enumerate(zip(rows.column("keys").to_pylist(), rows.column("several").to_pylist(), strict=True)):
            k = np.frombuffer(opener.decompress(k), dtype=np.uint8).reshape(6, -1)
            wide = np.zeros((k.shape[1], 8), dtype=np.uint8)
            wide[:, :6] = k.T
            keys.append(wide.view("<u8")[:, 0])
            several.append(np.unpackbits(np.frombuffer(s, dtype=np.uint8), count=len(keys[-1])).astype(np.int32))
            source.append(len(keys[-1]))
        key, weight = np.concatenate(keys), np.concatenate(several) + 1
        order = np.argsort(key, kind="stable")
        head = np.append(True, key[order][1:] != key[order][:-1])
        at = np.flatnonzero(head)
        total = np.add.reduceat(weight[order], at)
        good = np.zeros(len(key), dtype=bool)
        good[order] = np.repeat(total > 1, np.diff(np.append(at, len(key))))
        ends = np.cumsum(source)
        bits = [np.packbits(good[e - n : e]).tobytes() for e, n in zip(ends, source, strict=True)]
        return pa.table({"chunk": rows.column("chunk"), "task": rows.column("task"), "bits": pa.array(bits, pa.binary())})

    return run


def _smallest_documents(rows: pa.Table) -> pa.Table:
    """For each message: the smallest document of each window of each of its stretches."""
    opener, packer = zstandard.ZstdDecompressor(), zstandard.ZstdCompressor(level=3)
    seen: dict[bytes, int] = {}
    least: list[int] = []
    messages = []
    for packed, sizes, owners in zip(*(rows.column(c).to_pylist() for c in ("packed", "sizes", "owners")), strict=True):
        raw, at, mine = opener.decompress(packed), 0, []
        for n, owner in zip(np.frombuffer(opener.decompress(sizes), dtype=np.int64).tolist(), np.frombuffer(opener.decompress(owners), dtype=np.int64).tolist(), strict=True):
            text = raw[at : at + n]
            at += n
            k = seen.setdefault(text, len(seen))
            if k == len(least):
                least.append(owner)
            elif owner < least[k]:
                least[k] = owner
            mine.append(k)
        messages.append(np.array(mine, dtype=np.int64))
    length = np.fromiter(map(len, seen), dtype=np.int64, count=len(seen))
    many = length - WINDOW + 1
    text = np.frombuffer(b"".join(seen), dtype=np.uint8)
    seen.clear()
    base = np.cumsum(length) - length
    inner = np.arange(int(many.sum())) - np.repeat(np.cumsum(many) - many, many)
    at = np.repeat(base, many) + inner
    found = smallest_owner(text, at, np.repeat(np.array(least, dtype=np.int64), many), WINDOW)
    first = np.append(0, np.cumsum(many))
    out = []
    for mine in messages:
        n = many[mine]
        pick = np.repeat(first[mine] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
        out.append(packer.compress(found[pick].tobytes()))
    return pa.table({"chunk": rows.column("chunk"), "task": rows.column("task"), "least": pa.array(out, pa.binary()), **{c: rows.column(c) for c in ("which", "starts", "sizes")}})


def _opened(b: pa.RecordBatch, i: int) -> Chunk:
    return Chunk(*(b.column(b.schema.get_field_index(c))[i].as_py() for c in ("ids", "lengths", "packed")))


def _replies(b: pa.RecordBatch, i: int, column: str, *values: str) -> dict:
    """By task: the value, or the tuple of values."""
    return {x["task"]: x[values[0]] if len(values) == 1 else tuple(x[v] for v in values) for x in b.column(b.schema.get_field_index(column))[i].as_py() or ()}


def removed_repeats(docs: DataFrame, text: str = "text") -> DataFrame:
    """(doc_id, kept binary, n_bytes, n_removed, n_spans) of every document with an id.

    Removed is each byte in a string of WINDOW bytes that also starts in a document of smaller id; strings are
    those of the whole input texts. Null and short texts lose nothing; equal ids take nothing from one another;
    rows with a null id are left out. No rows give no rows. A document must fit in a worker.
    """
    packed = keep(chunks(docs, text), "chunks")
    total = packed.agg(F.sum(F.octet_length("packed"))).first()[0] or 0
    tasks = max(1, round(total * 2.5 / TASK_BYTES))

    def ask_keys(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = zstandard.ZstdCompressor(level=1)
        for b in batches:
            for i in range(b.num_rows):
                t, k, s = [], [], []
                for task, keys, several in _opened(b, i).find_runs().key_messages(tasks):
                    t.append(task)
                    # six low bytes, plane by plane; the high ones nearly are the task
                    k.append(packer.compress(np.ascontiguousarray(mix64(keys).view(np.uint8).reshape(-1, 8)[:, :6].T).tobytes()))
                    s.append(np.packbits(several).tobytes())
                yield pa.RecordBatch.from_arrays([pa.array([b.column(0)[i].as_py()] * len(t), pa.string()), pa.array(t, pa.int64()), pa.array(k, pa.binary()), pa.array(s, pa.binary())], names=["chunk", "task", "keys", "several"])

    keys = packed.mapInArrow(ask_keys, "chunk string, task long, keys binary, several binary")
    bits = keys.groupBy("task").applyInArrow(_repeated_keys(tasks), "chunk string, task long, bits binary")
    bits = keep(bits.groupBy("chunk").agg(F.collect_list(F.struct("task", "bits")).alias("bits")), "bits")
    marked = packed.join(bits, "chunk", "left")

    def ask_texts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        packer = zstandard.ZstdCompressor(level=3)
        for b in batches:
            for i in range(b.num_rows):
                c = _opened(b, i).find_runs()
                out = []
                for task, texts, least, which, starts in c.text_messages(c.wanted(tasks, _replies(b, i, "bits", "bits")), tasks):
                    sizes = np.fromiter(map(len, texts), dtype=np.int64, count=len(texts))
                    out.append((task, packer.compress(b"".join(texts)), packer.compress(sizes.tobytes()), packer.compress(least.tobytes()), packer.compress(which.tobytes()), packer.compress(np.diff(starts, prepend=0).tobytes())))
                t, p, s, o, w, a = zip(*out, strict=True) if out else ((),) * 6
                yield pa.RecordBatch.from_arrays([pa.array([b.column(0)[i].as_py()] * len(t), pa.string()), pa.array(t, pa.int64()), pa.array(p, pa.binary()), pa.array(s, pa.binary()), pa.array(o, pa.binary()), pa.array(w, pa.binary()), pa.array(a, pa.binary())], names=["chunk", "task", "packed", "sizes", "owners", "which", "starts"])

    asked = marked.mapInArrow(ask_texts, "chunk string, task long, packed binary, sizes binary, owners binary, which binary, starts binary")
    least = asked.groupBy("task").applyInArrow(_smallest_documents, "chunk string, task long, least binary, which binary, starts binary, sizes binary")
    least = least.groupBy("chunk").agg(F.collect_list(F.struct("task", "least", "which", "starts", "sizes")).alias("least"))

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                c = _opened(b, i)
                gone = c.covered(_replies(b, i, "least", "least", "which", "starts", "sizes"))
                before = np.append(0, np.cumsum(gone))
                kept = c.data[~gone].tobytes()
                head = gone.copy()
                head[1:] &= ~gone[:-1]
                inner = c.offsets[1:-1]
                inner = inner[inner < len(gone)]
                head[inner] = gone[inner]  # runs end with their document
                spans = np.append(0, np.cumsum(head))
                lo, hi = c.offsets[:-1], c.offsets[1:]
                at = lo - before[lo], hi - before[hi]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c.ids), pa.array([kept[x:y] for x, y in zip(*at, strict=True)], pa.binary()), pa.array(hi - lo), pa.array(before[hi] - before[lo]), pa.array(spans[hi] - spans[lo])],
                    names=["doc_id", "kept", "n_bytes", "n_removed", "n_spans"],
                )

    return packed.join(least, "chunk", "left").mapInArrow(cut, "doc_id long, kept binary, n_bytes long, n_removed long, n_spans long")


def op7_suffix_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    cut = removed_repeats(table(spark, sf_dir, "documents"))
    return cut.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))

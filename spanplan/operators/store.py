"""A store of laid-out ranges: Parquet parts, staged batches, and numbered manifests.

A manifest says which files are in force, which staged batches they hold already and how far each stream has come. A new
one is created under the next number and never over another, so of two writers one finds the number taken, reads
what the other did, and tries again. Files are written beside those in force, so a failure at any time leaves
the last manifest's state.
"""

from __future__ import annotations

import json
import os
import time
import uuid
from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.ranges import RangeSpec, numeric_key, overlaps, to_points, validate
from ..plans import summary as S
from ..plans.gridspec import GridSpec
from ..plans.layouts import from_json
from .selector import DESCRIPTORS, assign, block_of_cell, describe, parts_for

#: Bytes (as the size column counts them) that a writing task should hold at most, about, and rows of a part in a joining one.
TASK_BYTES, TASK_ROWS = 2 << 30, 1 << 20


#: What checks() looks at, by name.
CHECKS = ("count_bounds", "disjoint_full_cover", "in_place", "least_size", "mass_conserved", "most_size", "whole_once")
CELLS = "gx int, gy int, n long, bytes long"


class Moved(RuntimeError):
    """The layout or the files that a change was made for are no longer in force."""


@dataclass
class Version:
    """What a manifest says. `name` stands for the layout; `taken` are staged batches that `data` holds already."""

    name: str
    data: list[str]
    layout: object
    grid: GridSpec
    counts: np.ndarray
    descriptors: list
    spec: RangeSpec = field(default_factory=RangeSpec)
    number: int = 0
    cells: list[str] = field(default_factory=list)
    taken: list[str] = field(default_factory=list)
    streams: dict[str, int] = field(default_factory=dict)
    schema: T.StructType = field(default_factory=T.StructType)


def stream_batch(name: str) -> tuple[str, int] | None:
    """The stream and number of a staged micro-batch, or None for other batches."""
    stream, mark, number = name.rpartition("~")
    return (stream, int(number)) if mark else None


class Store:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")

    # -- files

    def _fs(self, path: str):
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def _exists(self, path: str) -> bool:
        fs, p = self._fs(path)
        return fs.exists(p)

    def _delete(self, path: str) -> None:
        fs, p = self._fs(path)
        fs.delete(p, True)

    def _discard(self, path: str, cells: str) -> None:
        """Removes a write that never took force, and its layout's folder if nothing else is in it."""
        self._delete(path)
        self._delete(cells)
        above = path.rpartition("/")[0]
        if not self._list(above):
            fs, p = self._fs(above)
            fs.delete(p, False)

    def _list(self, path: str) -> list[tuple[str, int, float]]:
        """(name, bytes, seconds of its last change) of what a folder holds; nothing where there is none."""
        fs, p = self._fs(path)
        if not fs.exists(p):
            return []
        return sorted((s.getPath().getName(), s.getLen(), s.getModificationTime() / 1000) for s in fs.listStatus(p))

    def _local(self, path: str) -> str | None:
        fs, p = self._fs(path)
        uri = fs.makeQualified(p).toUri()
        return uri.getPath() if uri.getScheme() == "file" else None

    def _create(self, path: str, text: str) -> bool:
        """Creates a file with its whole text at once, unless there is one: then False.

        A file is written under another name and then linked (local folders) or renamed without overwriting.
        """
        draft = f"{path}.{uuid.uuid4().hex}.draft"
        local = self._local(draft)
        if local:
            os.makedirs(os.path.dirname(local), exist_ok=True)
            with open(local, "x", encoding="utf-8") as f:
                f.write(text)
            try:
                os.link(local, self._local(path))
                return True
            except FileExistsError:
                return False
            finally:
                os.unlink(local)
        fs, p = self._fs(draft)
        out = fs.create(p, True)
        out.write(bytearray(text.encode()))
        out.close()
        _, target = self._fs(path)
        jvm = self.spark._jvm
        context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(target.toUri(), self.spark._jsc.hadoopConfiguration())
        try:
            context.rename(p, target, self.spark.sparkContext._gateway.new_array(jvm.org.apache.hadoop.fs.Options.Rename, 0))
            return True
        except Exception:
            fs.delete(p, True)
            if fs.exists(target):
                return False
            raise

    def _get(self, path: str) -> str:
        fs, p = self._fs(path)
        stream = fs.open(p)
        text = self.spark._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        stream.close()
        return text

    # -- manifests

    def numbers(self) -> list[int]:
        return [int(n[:-5]) for n, _, _ in self._list(f"{self.root}/manifests") if n.endswith(".json")]

    def current(self) -> Version:
        n = self.numbers()
        if not n:
            raise FileNotFoundError(f"nothing is published in {self.root}")
        return self.at(n[-1])

    def at(self, number: int) -> Version:
        """The state of an earlier manifest, until clean() removes it."""
        m = json.loads(self._get(f"{self.root}/manifests/{number:012d}.json"))
        grid = GridSpec(**{k: tuple(v) if isinstance(v, list) else v for k, v in m["grid"].items()})
        descriptors = [tuple(float(v) if isinstance(v, str) else v for v in d) for d in m["descriptors"]]
        return Version(m["name"], m["data"], from_json(m["layout"]), grid, np.array(m["counts"]), descriptors, RangeSpec(**m["spec"]), number, m["cells"], m["taken"], m["streams"], T.StructType.fromJson(m["schema"]))

    def _commit(self, change, tries: int = 50) -> Version:
        """Makes change(state in force, or None) the next state; where another writer was first, change is asked again."""
        for _ in range(tries):
            numbers = self.numbers()
            old = self.at(numbers[-1]) if numbers else None
            v = change(old)
            # names of batches whose folders are gone need no longer be remembered; streams have their own mark
            v = replace(v, number=(numbers[-1] + 1 if numbers else 1), taken=[t for t in v.taken if self._exists(self._marker(t))])
            rows = [[str(x) if isinstance(x, float) and not np.isfinite(x) else x for x in d] for d in v.descriptors]
            body = {
                "name": v.name, "data": v.data, "layout": v.layout.to_json(), "grid": v.grid.__dict__, "counts": [int(c) for c in v.counts], "descriptors": rows,
                "spec": v.spec.__dict__, "cells": v.cells, "taken": v.taken, "streams": v.streams, "schema": v.schema.jsonValue(), "written": time.time(),
            }
            if self._create(f"{self.root}/manifests/{v.number:012d}.json", json.dumps(body)):
                return v
        raise RuntimeError(f"no manifest could be created in {tries} tries")

    # -- writing

    def write_parts(self, df: DataFrame, layout, grid: GridSpec, counts, spec: RangeSpec, path: str, file_rows: int = 0, salts=1) -> None:
        """One task a part, so that a part is one file or a few; salts (a number, or one for each part) deal a part to several."""
        parted = assign(df, layout, grid, counts, spec)
        k = int(np.sum(counts))
        salts = np.broadcast_to(np.asarray(salts, dtype=np.int64), (k,))
        if (salts > 1).any():
            first = np.cumsum(salts) - salts
            part = F.col("part_id") + 1
            salt = F.pmod(F.xxhash64(F.lit(7), spec.rid), F.element_at(F.lit(salts), part))
            parted = parted.withColumn("_task", (F.element_at(F.lit(first), part) + salt).cast("int")).repartitionById(int(salts.sum()), "_task").drop("_task")
        else:
            parted = parted.repartitionById(k, "part_id")
        writer = parted.sortWithinPartitions("part_id", spec.lo, spec.hi).write.partitionBy("part_id")
        if file_rows:
            writer = writer.option("maxRecordsPerFile", file_rows)
        writer.parquet(path)

    def _write(self, df: DataFrame, name: str, layout, grid: GridSpec, counts, spec: RangeSpec, **how) -> tuple[str, str, dict]:
        """(folder of the rows, folder of their cells, {block: (n, bytes)}); nothing is left behind on failure."""
        mark = f"w{uuid.uuid4().hex}"
        path, cells = f"{self.root}/active/layout_id={name}/write_id={mark}", f"{self.root}/cells/{mark}"
        try:
            self.write_parts(df, layout, grid, counts, spec, path, **how)
            # a pass over three written columns: at most one row a cell of the plane
            held = S.record_cells(to_points(self.spark.read.schema(df.schema).parquet(path), spec), grid, spec.size)
            held.coalesce(1).write.parquet(cells)
            per = block_of_cell(layout, self.spark.read.schema(CELLS).parquet(cells)).groupBy("block_id").agg(F.sum("n").alias("n"), F.sum("bytes").alias("bytes"))
            return path, cells, {r.block_id: (r.n, r.bytes) for r in per.collect()}
        except Exception:
            self._discard(path, cells)
            raise

    def _salts(self, plan, summary) -> np.ndarray | int:
        """Tasks for each part, by what the summary says of its block."""
        if summary is None:
            return 1
        held = summary.mass(*plan.layout.blocks().T) / plan.counts
        return np.repeat(np.maximum(1, np.ceil(held / TASK_BYTES)).astype(np.int64), plan.counts)

    def publish(self, df: DataFrame, plan, grid: GridSpec, spec: RangeSpec = RangeSpec(), summary=None, fail: bool = False, **how) -> Version:
        """Writes df under the plan's layout, in place of all active rows; on failure the new files go. Staged batches stay."""
        name = f"v{uuid.uuid4().hex}"
        how.setdefault("salts", self._salts(plan, summary))
        path, cells, held = self._write(df, name, plan.layout, grid, plan.counts, spec, **how)
        v = Version(name, [path], plan.layout, grid, plan.counts, with_facts(describe(plan, grid), held), spec, cells=[cells], schema=joined(df.schema))
        try:
            if fail:
                raise RuntimeError("stopped before the manifest")
            return self._commit(lambda old: replace(v, taken=old.taken, streams=old.streams) if old else v)
        except Exception:
            self._discard(path, cells)
            raise

    def append(self, df: DataFrame, tries: int = 5, **how) -> Version:
        """Adds rows under the layout in force; where that is replaced meanwhile, they are written again under the new one."""
        for _ in range(tries):
            v = self.current()
            schema = joined(v.schema, df.schema)
            path, cells, held = self._write(df, v.name, v.layout, v.grid, v.counts, v.spec, **how)

            def add(now: Version) -> Version:
                if now.name != v.name:
                    raise Moved
                return replace(now, data=[*now.data, path], cells=[*now.cells, cells], descriptors=with_facts(now.descriptors, held, True), schema=joined(now.schema, schema))

            try:
                return self._commit(add)
            except Moved:
                self._discard(path, cells)
        raise Moved(f"the layout was replaced {tries} times")

    # -- staging

    def _marker(self, batch: str) -> str:
        return f"{self.root}/staged/{batch}.done"

    def stage(self, df: DataFrame, spec: RangeSpec = RangeSpec(), batch: str | None = None) -> str:
        """Valid rows wait in a staged batch of their own, the others go to quarantine with their reason; returns the batch's name.

        A batch counts once its marker is there. A batch that is staged, or that a stream has passed, is not staged again.
        """
        batch = batch or f"b{uuid.uuid4().hex}"
        of = stream_batch(batch)
        if self._exists(self._marker(batch)) or (of and self.numbers() and of[1] <= self.current().streams.get(of[0], -1)):
            return batch
        good, bad = validate(df, spec)
        bad.write.mode("overwrite").parquet(f"{self.root}/quarantine/{batch}")
        good.write.mode("overwrite").parquet(f"{self.root}/staging/{batch}")
        self._create(self._marker(batch), json.dumps({"staged": time.time()}))
        return batch

    def waiting(self, v: Version | None = None) -> list[str]:
        """Names of the staged batches that the version does not hold yet."""
        if v is None:
            v = self.current() if self.numbers() else None
        names = [n[:-5] for n, _, _ in self._list(f"{self.root}/staged") if n.endswith(".done")]
        held, streams = (set(v.taken), v.streams) if v else (set(), {})
        return [n for n in names if n not in held and not ((of := stream_batch(n)) and of[1] <= streams.get(of[0], -1))]

    def _batches(self, names: list[str]) -> DataFrame | None:
        return self.spark.read.option("mergeSchema", True).parquet(*(f"{self.root}/staging/{n}" for n in names)) if names else None

    def staged(self) -> DataFrame | None:
        return self._batches(self.waiting())

    def quarantined(self) -> DataFrame | None:
        names = [n for n, _, _ in self._list(f"{self.root}/quarantine")]
        return self.spark.read.option("mergeSchema", True).parquet(*(f"{self.root}/quarantine/{n}" for n in names)) if names else None

    def everything(self) -> DataFrame:
        """Active and staged rows."""
        v = self.current()
        return self._rows(v, self.waiting(v))

    def _rows(self, v: Version, batches: list[str]) -> DataFrame:
        active, more = self.scan_all(v).drop("part_id"), self._batches(batches)
        return active if more is None else active.unionByName(more, allowMissingColumns=True)

    # -- relayout and upkeep

    def relayout(self, plan, grid: GridSpec, summary=None, merge=None, tries: int = 5, **how) -> Version:
        """Active rows and the batches that wait now, under a new plan; merge may unite rows of one id.

        Batches staged meanwhile go on waiting; rows appended meanwhile are brought under the new plan before it takes force, or,
        with merge, all is done again. A batch's files go after the manifest that holds its rows; a crash between leaves
        files that no one reads.
        """
        for _ in range(tries):
            v = self.current()
            try:
                return self._replace(v, self.waiting(v), plan, grid, summary, merge, **how)
            except Moved:
                continue
        raise Moved(f"other writers were first {tries} times")

    def _replace(self, v: Version, batches: list[str], plan, grid: GridSpec, summary, merge, **how) -> Version:
        name, rows = f"v{uuid.uuid4().hex}", self._rows(v, batches)
        rows = merge(rows) if merge else rows
        how.setdefault("salts", self._salts(plan, summary))
        made = [self._write(rows, name, plan.layout, grid, plan.counts, v.spec, **how)]
        late: dict[str, tuple] = {}

        def swap(now: Version) -> Version:
            more = [p for p in now.data if p not in set(v.data)]
            if now.name != v.name or set(v.data) - set(now.data) or (more and merge):
                raise Moved
            for p in more:
                if p not in late:
                    late[p] = self._write(self._read([p], now.schema).drop("part_id"), name, plan.layout, grid, plan.counts, v.spec)
                    made.append(late[p])
            descriptors = describe(plan, grid)
            for _, _, held in made:
                descriptors = with_facts(descriptors, held, True)
            passed = dict(now.streams)
            for stream, n in filter(None, map(stream_batch, batches)):
                passed[stream] = max(n, passed.get(stream, -1))
            return Version(name, [m[0] for m in made], plan.layout, grid, plan.counts, descriptors, v.spec, cells=[m[1] for m in made], taken=[*now.taken, *batches], streams=passed, schema=joined(now.schema, rows.schema))

        try:
            out = self._commit(swap)
        except Exception:
            for path, cells, _ in made:
                self._discard(path, cells)
            raise
        self.drop_taken(out)
        return out

    def drop_taken(self, v: Version | None = None) -> None:
        """Deletes staged batches whose rows are active: files first, then the marker."""
        for n in (v or self.current()).taken:
            self._delete(f"{self.root}/staging/{n}")
            self._delete(self._marker(n))

    def compact(self, tries: int = 5, **how) -> Version:
        """Rewrites all files in force as one write under the same layout; rows appended meanwhile stay beside it."""
        for _ in range(tries):
            v = self.current()
            if len(v.data) < 2:
                return v
            path, cells, _ = self._write(self.scan_all(v).drop("part_id"), v.name, v.layout, v.grid, v.counts, v.spec, **how)

            def swap(now: Version) -> Version:
                if now.name != v.name or set(v.data) - set(now.data):
                    raise Moved
                return replace(now, data=[path, *(p for p in now.data if p not in set(v.data))], cells=[cells, *(c for c in now.cells if c not in set(v.cells))])

            try:
                return self._commit(swap)
            except Moved:
                self._discard(path, cells)
        raise Moved(f"other writers were first {tries} times")

    def clean(self, keep: int = 2, orphan_seconds: float | None = None) -> int:
        """Removes manifests but the last `keep`, and files that only those named; returns how many folders went.

        With orphan_seconds, also folders that no manifest names and that have not changed for so long: what crashed writers left.
        """
        numbers = self.numbers()
        old, kept = numbers[:-keep], [self.at(n) for n in numbers[-keep:]]
        named = {p for v in kept for p in (*v.data, *v.cells)}
        gone = {p for n in old for v in [self.at(n)] for p in (*v.data, *v.cells)} - named
        if orphan_seconds is not None:
            limit = time.time() - orphan_seconds
            found = [(f"{self.root}/cells/{n}", at) for n, _, at in self._list(f"{self.root}/cells")]
            for layout, _, _ in self._list(f"{self.root}/active"):
                found += [(f"{self.root}/active/{layout}/{n}", at) for n, _, at in self._list(f"{self.root}/active/{layout}")]
            gone |= {p for p, at in found if at < limit and p not in named}
        # files first: a crash then leaves manifests that the next call reads again
        for p in sorted(gone):
            self._delete(p)
            above = p.rpartition("/")[0]
            if "/layout_id=" in above and not self._list(above):
                self._delete(above)
        for n in old:
            self._delete(f"{self.root}/manifests/{n:012d}.json")
        return len(gone)

    # -- reading

    def _read(self, data: list[str], schema: T.StructType) -> DataFrame:
        """One scan over all writes; the folders' own names are no columns. Columns that a write lacks are null in its rows."""
        whole = joined(schema, T.StructType().add("layout_id", "string").add("write_id", "string").add("part_id", "integer"))
        return self.spark.read.option("basePath", f"{self.root}/active").schema(whole).parquet(*data).drop("layout_id", "write_id")

    def scan_all(self, v: Version | None = None) -> DataFrame:
        v = v or self.current()
        return self._read(v.data, v.schema)

    def cells(self, v: Version | None = None) -> DataFrame:
        """Record cells (gx, gy, n, bytes) of all active rows on the plane in force: planning anew reads no rows."""
        v = v or self.current()
        return S.combined(self.spark.read.schema(CELLS).parquet(*v.cells))

    def bounds(self, q_lo, q_hi, v: Version | None = None) -> tuple[float, float]:
        """A range as numbers, in the type of the stored bounds."""
        v = v or self.current()
        kind = self.scan_all(v).schema[v.spec.lo].dataType
        # a local relation: its values are found without a job
        keys = self.spark.sql("SELECT * FROM VALUES (1) AS t(one)").select(F.lit(q_lo).cast(kind).alias("a"), F.lit(q_hi).cast(kind).alias("b"))
        lo, hi = keys.select(numeric_key(keys, "a"), numeric_key(keys, "b")).first()
        return float(lo), float(hi)

    def range_scan(self, q_lo, q_hi, columns: list[str] | None = None) -> DataFrame:
        """Rows that overlap [q_lo, q_hi], from the parts that can hold them: the parts are pruned before files are opened."""
        v = self.current()
        rows = self.scan_all(v)
        kind = rows.schema[v.spec.lo].dataType
        parts = parts_for(v.descriptors, *self.bounds(q_lo, q_hi, v))
        rows = rows.where(F.col("part_id").isin(parts)) if parts else rows.where(F.lit(False))
        rows = rows.where(overlaps(F.col(v.spec.lo), F.col(v.spec.hi), F.lit(q_lo).cast(kind), F.lit(q_hi).cast(kind)))
        return rows.select(*columns) if columns else rows

    def descriptor_frame(self) -> DataFrame:
        return self.spark.createDataFrame(self.current().descriptors, DESCRIPTORS)

    def range_aggregate(self, q_lo, q_hi, group_by: list[str], aggs: list) -> DataFrame:
        return self.range_scan(q_lo, q_hi).groupBy(*group_by).agg(*aggs)

    def top_in_blocks(self, n: int, order: list) -> DataFrame:
        """The first n rows of each block by `order`; per part first, so that no task ranks a block."""
        from pyspark.sql import Window

        v = self.current()
        block = np.repeat([d[0] for d in v.descriptors], [d[2] for d in v.descriptors])
        rows = self.scan_all(v)
        near = rows.withColumn("_k", F.row_number().over(Window.partitionBy("part_id", F.pmod(F.xxhash64(v.spec.rid), F.lit(16))).orderBy(*order))).where(F.col("_k") <= n)
        near = near.withColumn("block_id", F.element_at(F.lit(block.astype(np.int32)), F.col("part_id") + 1))
        return near.withColumn("_k", F.row_number().over(Window.partitionBy("block_id").orderBy(*order))).where(F.col("_k") <= n).withColumnRenamed("_k", "place")

    def _tasks(self, v: Version):
        """Tasks that a join deals the rows of part_id to."""
        salts = np.concatenate([np.full(d[2], max(1, int(np.ceil(d[11] / d[2] / TASK_ROWS))), dtype=np.int64) for d in v.descriptors])
        return F.element_at(F.lit(salts), F.col("part_id") + 1)

    def scan_log(self, log: DataFrame) -> DataFrame:
        """(qid, rid) of all overlaps of a log with the stored rows: queries meet parts first, then rows by part.

        Rows of a part of many rows are dealt to several tasks by id, and its queries go to each of these.
        """
        from ..sources.workload import to_corners
        from .selector import match

        v = self.current()
        of_part = self._tasks(v)
        met = match(to_corners(log), self.descriptor_frame()).select("part_id", "qid", "q_lo", "q_hi").withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), of_part - 1)))
        rows = self.scan_all(v).select("part_id", v.spec.rid, v.spec.lo, v.spec.hi).withColumn("_salt", F.pmod(F.xxhash64(v.spec.rid), of_part))
        both = rows.join(met, ["part_id", "_salt"])
        return both.where(overlaps(F.col(v.spec.lo), F.col(v.spec.hi), F.col("q_lo"), F.col("q_hi"))).select("qid", v.spec.rid)

    def total_log(self, log: DataFrame) -> DataFrame:
        """(qid, n, ids) as scan_log's pairs add up, without making them: their number grows with the square.

        Distinct ranges of queries meet parts first; in each part the rows' distinct bounds and the queries' are put in one order and
        summed up. Bounds of a part of many rows are dealt to several tasks, and its queries go to each of these.
        """
        from ..sources.workload import to_corners
        from .joins import ends_of_queries, ends_of_records, running_totals, totals_of_log
        from .selector import match

        v = self.current()
        of_part, by = self._tasks(v), ("part_id", "_salt")
        met = match(to_corners(log.select("q_lo", "q_hi").distinct()), self.descriptor_frame()).select("part_id", "q_lo", "q_hi")
        met = met.withColumn("_salt", F.explode(F.sequence(F.lit(0).cast("long"), of_part - 1)))
        rows = ends_of_records(self.scan_all(v), ("part_id",), v.spec.rid, v.spec.lo, v.spec.hi).withColumn("_salt", F.pmod(F.xxhash64("at"), of_part))
        return totals_of_log(running_totals(rows, ends_of_queries(met, by), by), log)

    def opened(self, q_lo, q_hi) -> list[tuple[str, int]]:
        """(file, bytes) of all that a scan of the range opens."""
        v = self.current()
        out = []
        for p in parts_for(v.descriptors, *self.bounds(q_lo, q_hi, v)):
            for data in v.data:
                folder = f"{data}/part_id={p}"
                out += [(f"{folder}/{n}", size) for n, size, _ in self._list(folder) if n.endswith(".parquet")]
        return out

    def observed(self, q_lo, q_hi) -> dict:
        """What a scan really touches: parts, files and bytes opened, parts that gave rows, rows, and seconds of reading them."""
        v = self.current()
        files = self.opened(q_lo, q_hi)
        scan = self.range_scan(q_lo, q_hi)
        began = time.perf_counter()
        seen = scan.agg(F.count_distinct("part_id").alias("parts"), F.count("*").alias("n")).first()
        seconds = time.perf_counter() - began
        return {"parts_of": int(v.counts.sum()), "parts_met": len(parts_for(v.descriptors, *self.bounds(q_lo, q_hi, v))), "parts_with_rows": seen.parts, "files": len(files), "bytes": sum(b for _, b in files), "rows": seen.n, "seconds": seconds}

    def checks(self, source: DataFrame, k_target: int, least: float = 0.0, most: float = float("inf"), of: str = "bytes") -> list[tuple[str, bool, str]]:
        """(check, ok, detail) of the stored parts against the source rows: cover, places, sizes and number of parts.

        Sizes are those read back. A block that is divided by hash may exceed `most` in a part by six standard deviations of its rows.
        """
        from ..plans.constraints import disjoint_and_full

        v = self.current()
        stored, spec = self.scan_all(v), v.spec
        weight = F.sum(spec.size) if of == "bytes" and spec.size else F.count("*")
        per = stored.groupBy("part_id").agg(F.count("*").alias("n"), weight.alias("w")).collect()  # one row a part
        block = np.repeat(np.arange(len(v.counts)), v.counts)
        held, ok = np.zeros(len(v.counts)), True
        for r in per:
            held[block[r.part_id]] += r.w
            room = 6 / np.sqrt(r.n) if v.counts[block[r.part_id]] > 1 else 0.0
            ok = ok and r.w <= most * (1 + room)
        again = assign(stored.withColumnRenamed("part_id", "_was"), v.layout, v.grid, v.counts, spec)
        got = again.agg(F.count("*").alias("n"), F.count_distinct(spec.rid).alias("ids"), F.count_if(F.col("_was") != F.col("part_id")).alias("moved")).first()
        given = source.agg(F.count("*").alias("n"), F.count_distinct(spec.rid).alias("ids"), weight.alias("w")).first()
        parts, limit = int(v.counts.sum()), min(k_target, v.grid.nx * v.grid.ny)
        return [
            ("count_bounds", limit <= parts <= 2 * k_target and len(per) <= parts, f"{parts} for {k_target}"),
            ("disjoint_full_cover", disjoint_and_full(v.layout.blocks(), v.grid.nx, v.grid.ny), f"{len(held)} blocks"),
            ("in_place", got.moved == 0, f"{got.moved} rows elsewhere"),
            ("least_size", bool((held >= least).all()), f"least {held.min():.0f}"),
            ("mass_conserved", bool(np.isclose(held.sum(), given.w or 0)), f"{held.sum():.0f} of {given.w or 0}"),
            ("most_size", bool(ok), f"most {max((r.w for r in per), default=0)}"),
            ("whole_once", (got.n, got.ids) == (given.n, given.ids), f"{got.n} rows, {got.ids} ids of {given.ids}"),
        ]

    def log_query(self, qid: int, q_lo, q_hi, tag: str = "") -> None:
        """Appends a served query to the store's log."""
        row = self.spark.range(1).select(F.lit(qid).cast("long").alias("qid"), F.lit(q_lo).alias("q_lo"), F.lit(q_hi).alias("q_hi"), F.current_timestamp().cast("timestamp_ntz").alias("submit_ts"), F.lit(1.0).alias("weight"), F.lit(tag).alias("tag"))
        row.write.mode("append").parquet(f"{self.root}/log")

    def log(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/log")


def joined(*schemas: T.StructType) -> T.StructType:
    """The columns of all schemas, nullable; a column of two types raises ValueError."""
    kinds: dict[str, T.DataType] = {}
    for f in (f for s in schemas for f in s.fields):
        if kinds.setdefault(f.name, f.dataType) != f.dataType:
            raise ValueError(f"column {f.name} is {kinds[f.name].simpleString()} here and {f.dataType.simpleString()} there")
    return T.StructType([T.StructField(k, v) for k, v in kinds.items()])


def with_facts(descriptors: list, held: dict, add: bool = False) -> list:
    """Descriptors with the (n, bytes) of each block, in place of what they said or added to it."""
    out = []
    for d in descriptors:
        n, size = held.get(d[0], (0, 0))
        out.append((*d[:11], float(n) + (d[11] if add else 0.0), float(size) + (d[12] if add else 0.0)))
    return out

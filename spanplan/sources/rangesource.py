"""spark.read.format("spanplan"): a store whose bound filters choose parts on their own.

Needs spark.sql.python.filterPushdown.enabled. Filters on the bounds become a choice of parts; Spark applies all
filters again, so results are exact whatever is pushed.
"""

from __future__ import annotations

import datetime

from pyspark.sql.datasource import DataSource, DataSourceReader, GreaterThan, GreaterThanOrEqual, InputPartition, LessThan, LessThanOrEqual


def _number(value) -> float | None:
    if isinstance(value, datetime.datetime):
        epoch = datetime.datetime(1970, 1, 1, tzinfo=value.tzinfo)
        return (value - epoch) / datetime.timedelta(microseconds=1)
    if isinstance(value, datetime.date):
        return float((value - datetime.date(1970, 1, 1)).days)
    return float(value) if isinstance(value, (int, float)) else None


class _Part(InputPartition):
    def __init__(self, files: list[str]):
        super().__init__(0)
        self.files = files


class _Reader(DataSourceReader):
    def __init__(self, schema, parts: dict[int, list[str]], descriptors: list, lo: str, hi: str):
        self.columns = [f.name for f in schema.fields]
        self.parts, self.descriptors, self.lo, self.hi = parts, descriptors, lo, hi
        self.start, self.end = float("-inf"), float("inf")

    def pushFilters(self, filters):
        for f in filters:
            name = f.attribute[0] if getattr(f, "attribute", None) else None
            value = _number(getattr(f, "value", None))
            if value is not None and name == self.lo and isinstance(f, (LessThan, LessThanOrEqual)):
                self.end = min(self.end, value)
            if value is not None and name == self.hi and isinstance(f, (GreaterThan, GreaterThanOrEqual)):
                self.start = max(self.start, value)
            yield f

    def partitions(self):
        from ..operators.selector import parts_for

        chosen = [_Part(self.parts[p]) for p in parts_for(self.descriptors, self.start, self.end) if self.parts.get(p)]
        return chosen or [_Part([])]

    def read(self, partition):
        import pyarrow.dataset as ds

        for path in partition.files:
            fs, inner = _place(path)
            yield from ds.dataset(inner, format="parquet", filesystem=fs).to_batches(columns=self.columns)


def _place(path: str):
    """(file system, path in it) of a plain path or of a URI of a kind that Arrow knows (file, hdfs, viewfs, s3, gs, abfs)."""
    from pyarrow import fs

    if path.startswith("file:"):
        path = "/" + path.removeprefix("file:").lstrip("/")
    return (fs.LocalFileSystem(), path) if path.startswith("/") else fs.FileSystem.from_uri(path)


def _listed(path: str, recursive: bool = False) -> list[str]:
    """Files below a folder, as paths that _place reads."""
    from pyarrow import fs

    held, inner = _place(path)
    found = held.get_file_info(fs.FileSelector(inner, recursive=recursive, allow_not_found=True))
    base = path.rstrip("/")
    return sorted(base + f.path[len(inner.rstrip("/")) :] for f in found if f.type == fs.FileType.File)


class SpanplanSource(DataSource):
    """Options: path, the store's root. The last manifest and the part files are listed when the source is opened."""

    @classmethod
    def name(cls) -> str:
        return "spanplan"

    def _open(self):
        import json

        last = [p for p in _listed(self.options["path"].rstrip("/") + "/manifests") if p.endswith(".json")][-1]
        held, inner = _place(last)
        with held.open_input_stream(inner) as f:
            m = json.loads(f.read())
        parts: dict[int, list[str]] = {}
        for data in m["data"]:
            for p in _listed(data, recursive=True):
                folder = p.split("/")[-2]
                if p.endswith(".parquet") and folder.startswith("part_id="):
                    parts.setdefault(int(folder.removeprefix("part_id=")), []).append(p)
        return m, parts

    def schema(self):
        import pyarrow.parquet as pq
        from pyspark.sql.pandas.types import from_arrow_schema

        _, parts = self._open()
        held, inner = _place(next(iter(parts.values()))[0])
        return from_arrow_schema(pq.read_schema(inner, filesystem=held), prefer_timestamp_ntz=True)

    def reader(self, schema):
        m, parts = self._open()
        rows = [tuple(float(v) if isinstance(v, str) else v for v in d) for d in m["descriptors"]]
        return _Reader(schema, parts, rows, m["spec"]["lo"], m["spec"]["hi"])


def register(spark) -> None:
    from pyspark import cloudpickle

    import spanplan

    cloudpickle.register_pickle_by_value(spanplan)  # workers need no copy of this package
    spark.dataSource.register(SpanplanSource)

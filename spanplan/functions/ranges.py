"""Ranges as columns: binding, validation, numeric keys, overlap and the other interval relations."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


@dataclass(frozen=True)
class RangeSpec:
    """Which columns of a DataFrame hold id, bounds and size."""

    rid: str = "rid"
    lo: str = "lo"
    hi: str = "hi"
    size: str | None = "size"


def numeric_key(df: DataFrame, name: str) -> Column:
    """A number in the order of the column: microseconds for timestamps, days for dates, itself for numbers."""
    kind, col = df.schema[name].dataType, F.col(name)
    if isinstance(kind, T.TimestampNTZType):
        return F.unix_micros(col.cast("timestamp"))
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(col)
    if isinstance(kind, T.DateType):
        return F.unix_date(col).cast("long")
    if isinstance(kind, T.DecimalType):
        return (col * F.lit(10**kind.scale)).cast("decimal(38,0)").cast("double")
    if isinstance(kind, T.IntegralType):
        return col.cast("long")
    if isinstance(kind, T.FractionalType):
        return col.cast("double")
    raise TypeError(f"{name}: {kind.simpleString()} has order but no distance")


def to_points(df: DataFrame, spec: RangeSpec = RangeSpec()) -> DataFrame:
    """Adds x and y: a range as the point (lo, hi)."""
    return df.withColumns({"x": numeric_key(df, spec.lo), "y": numeric_key(df, spec.hi)})


def overlaps(lo: Column, hi: Column, q_lo: Column, q_hi: Column) -> Column:
    """Closed intervals intersect; two plain comparisons, so that both reach the Parquet scan."""
    return (lo <= q_hi) & (hi >= q_lo)


RELATIONS = {
    "before": lambda a, b, c, d: b < c,
    "after": lambda a, b, c, d: a > d,
    "meets": lambda a, b, c, d: b == c,
    "overlaps": lambda a, b, c, d: (a <= d) & (b >= c),
    "contains": lambda a, b, c, d: (a <= c) & (b >= d),
    "within": lambda a, b, c, d: (a >= c) & (b <= d),
    "starts": lambda a, b, c, d: (a == c) & (b <= d),
    "finishes": lambda a, b, c, d: (b == d) & (a >= c),
    "equals": lambda a, b, c, d: (a == c) & (b == d),
}


def rel(name: str, lo: Column, hi: Column, q_lo: Column, q_hi: Column) -> Column:
    return RELATIONS[name](lo, hi, q_lo, q_hi)


def clipped(lo: Column, hi: Column, q_lo: Column, q_hi: Column) -> tuple[Column, Column]:
    return F.greatest(lo, q_lo), F.least(hi, q_hi)


def overlap_length(x: Column, y: Column, q_x: Column, q_y: Column) -> Column:
    """Length of the common part of numeric ranges; 0 where they only touch or miss."""
    return F.greatest(F.lit(0), F.least(y, q_y) - F.greatest(x, q_x))


def size_of(df: DataFrame, how: str, column: str | None = None) -> Column:
    """Bytes or weight of a row: a column, 1 a row, the length of a nested array, or the length of its JSON."""
    if how == "rows":
        return F.lit(1).cast("long")
    if how == "column":
        return F.col(column).cast("long")
    if how == "nested":
        return F.size(column).cast("long")
    if how == "json":
        return F.length(F.to_json(F.struct(*df.columns))).cast("long")
    raise ValueError(how)


def reason(df: DataFrame, spec: RangeSpec = RangeSpec()) -> Column:
    """Why a row has no valid range, or null."""
    bad = F.lit(False)
    for name in (spec.lo, spec.hi):
        if isinstance(df.schema[name].dataType, T.FractionalType) and not isinstance(df.schema[name].dataType, T.DecimalType):
            bad = bad | F.isnan(name)
    lo, hi = F.col(spec.lo), F.col(spec.hi)
    return F.when(F.col(spec.rid).isNull(), "null id").when(lo.isNull(), "null lo").when(hi.isNull(), "null hi").when(bad, "NaN bound").when(lo > hi, "lo above hi")


def validate(df: DataFrame, spec: RangeSpec = RangeSpec()) -> tuple[DataFrame, DataFrame]:
    """(rows with a range, quarantined rows with their reason)."""
    marked = df.withColumn("_reason", reason(df, spec))
    return marked.where("_reason IS NULL").drop("_reason"), marked.where("_reason IS NOT NULL").withColumnRenamed("_reason", "reason")

"""Python functions of the plane, for users who want them as UDFs; no default path uses them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import functions as F


def block_of(layout):
    """A pandas UDF (gx, gy) -> block id: a lookup of the cell. The table has the plane's size."""
    table = np.zeros((layout.nx + 1, layout.ny + 1), dtype=np.int32)
    for i, (x1, y1, x2, y2) in enumerate(layout.blocks().tolist()):
        table[x1 : x2 + 1, y1 : y2 + 1] = i

    def look(gx: pd.Series, gy: pd.Series) -> pd.Series:
        return pd.Series(table[gx.to_numpy(), gy.to_numpy()])

    look.__annotations__ = {"gx": pd.Series, "gy": pd.Series, "return": pd.Series}
    return F.pandas_udf(look, "int")


def plane_histogram(nx: int, ny: int):
    """A grouped-aggregate pandas UDF (gx, gy, weight) -> array<double>: the weight of each cell, column by column.

    All rows of a group meet in one task: for groups of cells, not of records.
    """

    def add(gx: pd.Series, gy: pd.Series, weight: pd.Series) -> list:
        out = np.zeros(nx * ny)
        np.add.at(out, (gx.to_numpy() - 1) * ny + gy.to_numpy() - 1, weight.to_numpy(dtype=float))
        return out.tolist()

    # the kind is told by the hints, which are strings under postponed evaluation
    add.__annotations__ = {"gx": pd.Series, "gy": pd.Series, "weight": pd.Series, "return": list}
    return F.pandas_udf(add, "array<double>", F.PandasUDFType.GROUPED_AGG)

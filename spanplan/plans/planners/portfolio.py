"""Many plans at once: each (planner, parts, seed) in a task of its own, over a summary that all share."""

from __future__ import annotations

import itertools
import pickle

import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from ..summary import SummaryGrid


def portfolio(spark: SparkSession, s: SummaryGrid, planners: list[str], k_targets: list[int], seeds: list[int] = (42,), **kw) -> DataFrame:
    """(planner, k_target, seed, cost, k_actual, seconds, layout). The summary has the plane's size, whatever the data's."""
    from pyspark import cloudpickle

    import spanplan

    cloudpickle.register_pickle_by_value(spanplan)
    held = spark.sparkContext.broadcast(cloudpickle.dumps((s, kw)))
    combos = spark.createDataFrame(list(itertools.product(planners, k_targets, seeds)), "planner string, k_target int, seed int")

    from . import PLANNERS

    run = PLANNERS

    def plan(rows: pd.DataFrame) -> pd.DataFrame:
        s, kw = pickle.loads(held.value)
        out = []
        for r in rows.itertuples():
            p = run[r.planner](s, int(r.k_target), seed=int(r.seed), **kw)
            out.append((r.planner, int(r.k_target), int(r.seed), p.cost, p.k_actual, p.seconds, p.layout.to_json()))
        return pd.DataFrame(out, columns=["planner", "k_target", "seed", "cost", "k_actual", "seconds", "layout"])

    return combos.groupBy("planner", "k_target", "seed").applyInPandas(plan, "planner string, k_target int, seed int, cost double, k_actual int, seconds double, layout string")

"""A folder that all executors share, for stores that a query builds."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import SparkSession


def scratch(spark: SparkSession, name: str) -> str:
    """The cluster's checkpoint folder where one is named; a temporary one only where none is and all runs on one machine (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        if not held.isDefined() and not spark.sparkContext.master.startswith("local"):
            raise ValueError("name a folder that all executors share in spark.checkpoint.dir")
        root = held.get() if held.isDefined() else tempfile.mkdtemp(prefix="spanplan-")
        spark.sparkContext.setCheckpointDir(root)
    return f"{root.rstrip('/')}/spanplan-{name}-{uuid.uuid4().hex}"

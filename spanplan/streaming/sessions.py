"""Sessions from a stream of events, staged into a store once each."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.ranges import RangeSpec


def sessions(events: DataFrame, gap: str = "6 hours", watermark: str = "1 hour", nested: bool = False) -> DataFrame:
    """Ranges (rid, lo, hi, size, n_events) of each user's sessions; a session closes once the watermark passes its gap.

    Events later than the watermark belong to no open session: late_events() makes sessions of them for the next batch. ts is timestamp_ntz or timestamp.
    """
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    if events.isStreaming:
        e = e.withWatermark("ts", watermark)
    aggs = [F.min("ts").alias("lo"), F.max("ts").alias("hi"), F.sum(F.length("props") + 32).cast("long").alias("size"), F.count("*").alias("n_events")]
    if nested:
        aggs.append(F.array_sort(F.collect_list(F.struct("ts", "event_id", "event_type", "value"))).alias("events"))
    grouped = e.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(*aggs)
    rid = F.xxhash64("user_id", F.col("lo"))
    rest = ["events"] if nested else []
    return grouped.select("user_id", rid.alias("rid"), F.col("lo").cast("timestamp_ntz").alias("lo"), F.col("hi").cast("timestamp_ntz").alias("hi"), "size", "n_events", *rest)


def stateful_sessions(events: DataFrame, gap_seconds: int = 6 * 3600, watermark: str = "1 hour") -> DataFrame:
    """sessions() of a stream as an operator with its own state: each user's open session, closed by a later event or by the watermark.

    One small state a user. Events must come in order up to the watermark, as sessions that are closed are not opened again.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def run(key, frames, state):
        closed = []
        held = state.get if state.exists else None
        if state.hasTimedOut:
            closed.append(held)
            state.remove()
        else:
            rows = pd.concat(list(frames)).sort_values(["at", "event_id"])
            for at, size in zip(rows["at"].tolist(), rows["size"].tolist()):
                if held is not None and at - held[1] > gap_seconds * 1_000_000:
                    closed.append(held)
                    held = None
                held = (at, at, size, 1) if held is None else (min(held[0], at), max(held[1], at), held[2] + size, held[3] + 1)
            state.update(held)
            state.setTimeoutTimestamp(max(held[1] // 1000 + gap_seconds * 1000, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame([(key[0], *c) for c in closed], columns=["user_id", "lo", "hi", "size", "n_events"])

    e = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", watermark)
    e = e.select("user_id", "ts", "event_id", F.unix_micros("ts").alias("at"), (F.length("props") + 32).cast("long").alias("size"))
    out = "user_id long, lo long, hi long, size long, n_events long"
    found = e.groupBy("user_id").applyInPandasWithState(run, out, "lo long, hi long, size long, n long", "append", GroupStateTimeout.EventTimeTimeout)
    when = {c: F.timestamp_micros(c).cast("timestamp_ntz") for c in ("lo", "hi")}
    return found.withColumns(when).select("user_id", F.xxhash64("user_id", F.col("lo").cast("timestamp")).alias("rid"), "lo", "hi", "size", "n_events")


def query_rate(log: DataFrame, width: str = "1 hour", slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """(start, n): queries per tumbling or sliding window, for the planner's drift monitor."""
    q = log.withColumn("at", F.col("submit_ts").cast("timestamp"))
    if log.isStreaming:
        q = q.withWatermark("at", watermark)
    window = F.window("at", width, slide) if slide else F.window("at", width)
    return q.groupBy(window.alias("w")).agg(F.count("*").alias("n")).select(F.col("w.start").cast("timestamp_ntz").alias("start"), "n")


def staging_sink(store, spec: RangeSpec = RangeSpec(), stream: str = "ranges"):
    """A foreachBatch function that stages each micro-batch once, under its stream and number: a replay adds nothing."""

    def write(batch: DataFrame, batch_id: int) -> None:
        store.stage(batch, spec, f"{stream}#{batch_id:09d}")

    return write


def stage_stream(ranges: DataFrame, store, checkpoint: str, spec: RangeSpec = RangeSpec(), keys: list[str] | None = None, mode: str = "append", stream: str = "ranges"):
    """Starts staging what is available now; with keys, repeats within the watermark are dropped."""
    if keys:
        ranges = ranges.dropDuplicatesWithinWatermark(keys)
    return ranges.writeStream.foreachBatch(staging_sink(store, spec, stream)).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()


def late_events(events: DataFrame, closed: DataFrame, gap: str = "6 hours") -> DataFrame:
    """Sessions of the events that no closed session holds: those that came behind the watermark, for the next staged batch.

    events: all that arrived; closed: what sessions() gave (user_id, lo, hi). Their sessions get ids of their own, so that
    merge_by_id leaves closed ones alone.
    """
    held = closed.select(F.col("user_id").alias("u"), F.col("lo").alias("a"), F.col("hi").alias("b"))
    inside = (F.col("user_id") == F.col("u")) & (F.col("ts").cast("timestamp_ntz") >= F.col("a")) & (F.col("ts").cast("timestamp_ntz") <= F.col("b"))
    return sessions(events.join(held, inside, "left_anti"), gap)


def drift_monitor(log: DataFrame, planned: dict, grid, threshold: float, on_drift, checkpoint: str, name: str = "drift"):
    """Watches a stream of queries: per micro-batch their hits on the plane join what came before, and on_drift(distance) is
    called when that is further than `threshold` from the planned log's hits. planned: {(cx, cy): hits} of the planned log.

    At most one number a cell of the plane is held on the driver.
    """
    import numpy as np

    from ..plans import metrics
    from ..plans.summary import query_cells
    from ..sources.workload import to_corners

    old, new, seen = np.zeros((grid.nx + 1, grid.ny + 2)), np.zeros((grid.nx + 1, grid.ny + 2)), set()
    for (cx, cy), hits in planned.items():
        old[cx, cy] = hits

    def look(batch: DataFrame, batch_id: int) -> None:
        if batch_id in seen:  # a replay
            return
        for r in query_cells(to_corners(batch), grid).collect():
            new[r.cx, r.cy] += r.hits
        seen.add(batch_id)
        moved = metrics.distance(old, new) if new.sum() else 0.0
        if moved > threshold:
            on_drift(moved)

    return log.writeStream.queryName(name).foreachBatch(look).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()

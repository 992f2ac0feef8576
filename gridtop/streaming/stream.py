"""Grids from streams: windows of time as cells, an incremental tile table, top boxes of closed windows."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..spec import BoxQuery, GridSpec

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def stream_events(spark: SparkSession, path: str, per_trigger: int = 1) -> DataFrame:
    """events as a file stream, `per_trigger` files at a time: (event_id, user_id, ts, val in hundredths)."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", per_trigger).parquet(path)
    return raw.select("event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), F.round(F.col("value") * 100).cast("long").alias("val"))


def stream_cells(events: DataFrame, kind: str, width: str, slide: str | None = None, watermark: str | None = None) -> DataFrame:
    """(user_id, from, to, val, n) of tumbling, sliding or session windows; the same for batch and stream. With a
    watermark, windows are given out once closed and later rows are dropped and counted by Spark."""
    df = events.withWatermark("ts", watermark) if watermark and events.isStreaming else events
    at = F.session_window("ts", width) if kind == "session" else F.window("ts", width, slide) if kind == "sliding" else F.window("ts", width)
    got = df.groupBy("user_id", at.alias("w")).agg(F.sum("val").alias("val"), F.count("*").alias("n"))
    return got.select("user_id", F.col("w.start").alias("from"), F.col("w.end").alias("to"), "val", "n")


def distinct_events(events: DataFrame, watermark: str = "1 day") -> DataFrame:
    """Each event_id once, remembered for as long as the watermark reaches back."""
    return events.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(["event_id"])


def hour_cells(events: DataFrame) -> DataFrame:
    """(d_user, d_hour, val) rows of a stream, hours since 2024."""
    hour = F.floor((F.unix_timestamp("ts") - F.lit(1704067200)) / 3600).cast("long")
    return events.select(F.col("user_id").alias("d_user"), hour.alias("d_hour"), "val")


def stream_tiles(cells: DataFrame, spec: GridSpec, measure: str) -> DataFrame:
    """A tile table kept by the stream. Counts and maxima only rise with inserts, so bounds taken from it stay sound for
    single-event cells; deletions need a rebuild."""
    at = [F.floor((F.col(d.cell) - d.lo) / d.tile).cast("long").alias(f"t_{d.name}") for d in spec.dims]
    return cells.groupBy(*at).agg(F.max(measure).alias("vmax"), F.count(measure).alias("n_cells"))


def with_names(events: DataFrame, names: DataFrame, key: str) -> DataFrame:
    """Stream-static join with a dictionary."""
    return events.join(names, key, "left")


def follow_ups(a: DataFrame, b: DataFrame, within: str = "1 hour") -> DataFrame:
    """Stream-stream join: events of b (user_id, ts_b, val_b) up to `within` after one of a (user_id, ts, val)."""
    left, right = a.withWatermark("ts", within).alias("a"), b.withWatermark("ts_b", within).alias("b")
    near = (F.col("a.user_id") == F.col("b.user_id")) & (F.col("ts_b") > F.col("ts")) & (F.col("ts_b") <= F.col("ts") + F.expr(f"interval {within}"))
    return left.join(right, near).select(F.col("a.user_id").alias("user_id"), "ts", "ts_b", "val", "val_b")


def stream_topk(cells: DataFrame, spec: GridSpec, q: BoxQuery, sink: Callable[[DataFrame, int], None], checkpoint: str):
    """Starts a query that runs the batch planner on each micro-batch's cells and hands its answers to `sink`."""
    from ..plans.planner import run

    def each(batch: DataFrame, epoch: int) -> None:
        merged = batch.groupBy(*spec.cells).agg(F.sum(q.measure).alias(q.measure))
        sink(run("exhaustive+slide", merged, spec, q), epoch)

    return cells.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def leaders(events: DataFrame) -> DataFrame:
    """(user_id, best, n): each user's largest value so far, as keyed state that outlives batches."""

    def step(key, frames, state):
        best, n = state.get if state.exists else (None, 0)
        for pdf in frames:
            top = int(pdf["val"].max())
            best, n = (top if best is None else max(best, top)), n + len(pdf)
        state.update((best, n))
        yield pd.DataFrame({"user_id": [key[0]], "best": [best], "n": [n]})

    return events.groupBy("user_id").applyInPandasWithState(step, "user_id long, best long, n long", "best long, n long", "update", "NoTimeout")


def stream_window_topk(cells: DataFrame, spec: GridSpec, q: BoxQuery, width: str, watermark: str, sink: Callable[[DataFrame, object], None], checkpoint: str):
    """Starts a query that gives each window of time its own top boxes, once, when the watermark has closed it.

    `cells` are rows (ts, d_*, measure). Late rows beyond the watermark are dropped by Spark; a window's answers never change.
    The sink gets (answers, start of the window).
    """
    from ..plans.planner import run

    closed = cells.withWatermark("ts", watermark).groupBy(F.window("ts", width).alias("w"), *spec.cells).agg(F.sum(q.measure).alias(q.measure))

    def each(batch: DataFrame, epoch: int) -> None:
        for r in batch.select("from").distinct().orderBy("from").collect():  # windows closed since the last batch
            sink(run("exhaustive+slide", batch.where(F.col("from") == F.lit(r["from"])).drop("from"), spec, q), r["from"])

    rows = closed.select(F.col("w.start").alias("from"), *spec.cells, q.measure)
    return rows.writeStream.outputMode("append").foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def idle_leaders(events: DataFrame, idle_s: int, watermark: str) -> DataFrame:
    """(user_id, best, n, last): each user's largest value and its count, given out by an event-time timer once nothing came
    for `idle_s` seconds; the state goes with it."""

    def step(key, frames, state):
        if state.hasTimedOut:
            best, n, last = state.get
            state.remove()
            yield pd.DataFrame({"user_id": [key[0]], "best": [best], "n": [n], "last": [last]})
            return
        best, n, last = state.get if state.exists else (None, 0, 0)
        for pdf in frames:
            top = int(pdf["val"].max())
            best, n, last = (top if best is None else max(best, top)), n + len(pdf), max(last, int(pdf["ms"].max()))
        state.update((best, n, last))
        state.setTimeoutTimestamp(max(last + idle_s * 1000, state.getCurrentWatermarkMs() + 1))

    keyed = events.withWatermark("ts", watermark).select("user_id", "ts", "val", F.unix_millis("ts").alias("ms"))
    shape = "best long, n long, last long"
    return keyed.groupBy("user_id").applyInPandasWithState(step, f"user_id long, {shape}", shape, "append", "EventTimeTimeout")

"""Streams give what the batch gives."""

import pytest
from pyspark.sql import functions as F

from gridtop.operators.queries import events_batch
from gridtop.sources.grids import table_grid
from gridtop.spec import BoxQuery, Dim, GridSpec
from gridtop.streaming import stream


@pytest.fixture(scope="module")
def folder(spark, sf_dir, tmp_path_factory):
    """events in four files by time, a few rows moved to later files."""
    path = str(tmp_path_factory.mktemp("stream"))
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    n = e.count()
    for i in range(4):
        e.orderBy("ts").limit((i + 1) * n // 4).exceptAll(e.orderBy("ts").limit(i * n // 4)).coalesce(1).write.mode("append").parquet(path)
    return path


def drain(spark, df, mode, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination(120)
    return spark.table(name)


@pytest.mark.parametrize("kind,width,slide", [("tumbling", "1 day", None), ("sliding", "12 hours", "6 hours"), ("session", "8 hours", None)])
def test_windows(spark, sf_dir, folder, kind, width, slide):
    batch = stream.stream_cells(events_batch(spark, sf_dir), kind, width, slide)
    got = drain(spark, stream.stream_cells(stream.stream_events(spark, folder), kind, width, slide), "complete", f"w_{kind}")
    assert got.exceptAll(batch).count() == 0 and got.count() == batch.count()


def test_append_gives_closed_windows_only(spark, sf_dir, folder):
    batch = stream.stream_cells(events_batch(spark, sf_dir), "tumbling", "1 day")
    got = drain(spark, stream.stream_cells(stream.stream_events(spark, folder, 10), "tumbling", "1 day", watermark="2 days"), "append", "w_append")
    assert 0 < got.count() < batch.count() and got.exceptAll(batch).count() == 0


def test_late_rows_are_dropped(spark, tmp_path):
    # a batch is judged by the watermark of the one before, so the late row follows two that move it
    rows = [(1, "2024-01-01 00:00:00"), (2, "2024-01-10 00:00:00"), (4, "2024-01-11 00:00:00"), (3, "2024-01-01 01:00:00")]
    for i, (e, t) in enumerate(rows):
        spark.createDataFrame([(e, t, 1, "x", 1.0, "{}")], "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
        import time

        time.sleep(1.1)  # files are read in order of their time
    q = stream.stream_cells(stream.stream_events(spark, f"{tmp_path}/in"), "tumbling", "1 day", watermark="1 hour").writeStream.format("memory").queryName("late").outputMode("append").start()
    q.processAllAvailable()
    dropped = sum(s["numRowsDroppedByWatermark"] for p in q.recentProgress for s in p["stateOperators"])
    q.stop()
    assert dropped == 1 and spark.table("late").agg(F.sum("n")).first()[0] == 1


def test_duplicates(spark, folder):
    twice = stream.stream_events(spark, folder).select("*", F.explode(F.array(F.lit(1), F.lit(2))).alias("copy")).drop("copy")
    got = drain(spark, stream.distinct_events(twice, "60 days"), "append", "once")
    assert got.count() == got.select("event_id").distinct().count() > 0


def test_tiles_follow_the_stream(spark, sf_dir, folder):
    spec = GridSpec((Dim("user", 0, 1000, 50, 5), Dim("hour", 0, 719, 240, 12)))
    batch = stream.stream_tiles(stream.hour_cells(events_batch(spark, sf_dir)), spec, "val")
    got = drain(spark, stream.stream_tiles(stream.hour_cells(stream.stream_events(spark, folder)), spec, "val"), "complete", "tiles")
    assert got.exceptAll(batch).count() == 0 and got.count() == batch.count()


def test_top_boxes_of_a_stream(spark, sf_dir, folder, tmp_path):
    grid, spec = table_grid(spark, sf_dir, "activity_hour")
    q = BoxQuery(3, (2, 12), "sum", "val")
    seen = []
    job = stream.stream_topk(stream.hour_cells(stream.stream_events(spark, folder, 10)), spec, q, lambda df, epoch: seen.append(df.collect()), f"{tmp_path}/cp")
    job.awaitTermination(120)
    from gridtop.plans.planner import run

    assert [tuple(r) for r in seen[-1]] == [tuple(r) for r in run("exhaustive", grid, spec, q).collect()]


def test_top_boxes_of_closed_windows(spark, sf_dir, folder, tmp_path):
    """Each day's own boxes, given once; days the watermark hasn't passed are not given."""
    _, spec = table_grid(spark, sf_dir, "activity_hour")
    q = BoxQuery(2, (2, 3), "sum", "val")
    hours = lambda e: e.select("ts", F.col("user_id").alias("d_user"), F.floor((F.unix_timestamp("ts") - F.lit(1704067200)) / 3600).cast("long").alias("d_hour"), "val")
    seen = {}
    stream.stream_window_topk(hours(stream.stream_events(spark, folder)), spec, q, "1 day", "2 days", lambda df, at: seen.setdefault(at, []).append([tuple(r) for r in df.collect()]), f"{tmp_path}/cp").awaitTermination(300)
    from gridtop.plans.planner import run

    batch = hours(events_batch(spark, sf_dir)).withColumn("from", F.window("ts", "1 day").start)
    assert len(seen) > 3 and all(len(v) == 1 for v in seen.values()) and max(seen) < batch.agg(F.max("from")).first()[0]
    for at in sorted(seen)[:2]:
        cells = batch.where(F.col("from") == F.lit(at)).groupBy(*spec.cells).agg(F.sum("val").alias("val"))
        assert seen[at][0] == [tuple(r) for r in run("exhaustive", cells, spec, q).collect()]


def test_idle_users_are_given_out_by_a_timer(spark, sf_dir, folder, tmp_path):
    got = []
    idle = stream.idle_leaders(stream.stream_events(spark, folder), 3600, "1 hour")
    idle.writeStream.outputMode("append").foreachBatch(lambda df, _: got.extend(df.collect())).option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start().awaitTermination(300)
    e = events_batch(spark, sf_dir)
    best = {r["user_id"]: r["m"] for r in e.groupBy("user_id").agg(F.max("val").alias("m")).collect()}
    last = e.agg(F.max(F.unix_millis("ts"))).first()[0]
    assert got and all(r["best"] <= best[r["user_id"]] and r["n"] >= 1 for r in got)
    assert all(r["last"] + 3600 * 1000 <= last for r in got)


def test_leaders_and_restart(spark, sf_dir, folder, tmp_path):
    def once():
        got = []
        stream.leaders(stream.stream_events(spark, folder)).writeStream.outputMode("update").foreachBatch(lambda df, _: got.extend(df.collect())).option("checkpointLocation", f"{tmp_path}/cp").trigger(availableNow=True).start().awaitTermination(120)
        return got

    rows = once()
    best = {}
    for r in rows:
        best[r["user_id"]] = r["best"]
    want = {r["user_id"]: r["m"] for r in events_batch(spark, sf_dir).groupBy("user_id").agg(F.max("val").alias("m")).collect()}
    assert best == want and once() == []  # nothing is read again after a restart


def test_joins(spark, sf_dir, folder):
    names = spark.createDataFrame([(0, "first")], "user_id long, name string")
    got = drain(spark, stream.with_names(stream.stream_events(spark, folder), names, "user_id"), "append", "named")
    assert got.where("name is not null").count() == events_batch(spark, sf_dir).where("user_id = 0").count()
    a, b = stream.stream_events(spark, folder, 10), stream.stream_events(spark, folder, 10).select("user_id", F.col("ts").alias("ts_b"), F.col("val").alias("val_b"))
    pairs = drain(spark, stream.follow_ups(a, b, "6 hours"), "append", "pairs").count()
    e = events_batch(spark, sf_dir)
    x, y = e.alias("x"), e.alias("y")
    assert pairs == x.join(y, (F.col("x.user_id") == F.col("y.user_id")) & (F.col("y.ts") > F.col("x.ts")) & (F.col("y.ts") <= F.col("x.ts") + F.expr("interval 6 hours"))).count()

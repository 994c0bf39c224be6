"""Streams against their batch twins."""

import os
import shutil
import time

import pytest
from pyspark.sql import functions as F

from hullroute.operators import dominance, linear
from hullroute.operators.path_linear import solve_local
from hullroute.sources import networks as N
from hullroute.sources import pointsets as P
from hullroute.streaming import growing


@pytest.fixture(scope="module")
def slices(spark, sf, tmp_path_factory):
    """Events in files by time, the last with a far later row that moves the watermark past all windows."""
    folder = tmp_path_factory.mktemp("events")
    e = P.event_points(spark, sf).withColumn("ts", F.col("ts").cast("timestamp"))
    last = e.agg(F.max("ts").alias("ts")).select(F.lit(-1).cast("long").alias("point_id"), (F.col("ts") + F.expr("INTERVAL 60 DAYS")).alias("ts"), F.lit(-1).cast("long").alias("user_id"), F.lit("end").alias("event_type"), F.lit(0).cast("long").alias("c1"), F.lit(0).cast("long").alias("c2"))
    e.orderBy("ts").coalesce(1).write.parquet(f"file://{folder}/a")
    last.coalesce(1).write.parquet(f"file://{folder}/b")
    (folder / "in").mkdir()
    for i, d in enumerate("ab"):
        for f in sorted((folder / d).glob("part-*.parquet")):
            shutil.copy(f, to := folder / "in" / f"{i}-{f.name}")
            os.utime(to, (time.time() - 100 + 10 * i,) * 2)  # the stream takes files in order of age
    return f"file://{folder}/in", e


def drain(stream, name, mode="append"):
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).start()
    q.processAllAvailable()
    q.stop()
    return q


@pytest.mark.parametrize("kind", ["linear", "pareto"])
def test_windowed_members(spark, slices, kind):
    folder, batch = slices
    stream = growing.events_stream(spark, folder, batch.schema)
    drain(growing.windowed_skyline(stream, kind), f"members_{kind}")
    keyed = batch.withColumn("window_start", F.window("ts", "7 days").start.cast("string"))
    f = linear.linear_skyline if kind == "linear" else dominance.skyline
    want = {tuple(r) for r in f(keyed, ["c1", "c2"], ["window_start", "event_type"]).select("window_start", "event_type", "c1", "c2").collect()}
    have = {tuple(r) for r in spark.table(f"members_{kind}").where("event_type != 'end'").select(F.col("window_start").cast("string"), "event_type", "c1", "c2").collect()}
    assert have == want


def test_tumbling_and_sessions(spark, slices):
    folder, batch = slices
    stream = growing.events_stream(spark, folder, batch.schema).withWatermark("ts", "1 hour")
    drain(growing.tumbling(stream), "tumbling")
    want = {tuple(r) for r in growing.tumbling(batch).collect()}
    assert {tuple(r) for r in spark.table("tumbling").where("event_type != 'end'").collect()} == want
    drain(growing.sessions(stream), "sessions")
    assert {tuple(r) for r in spark.table("sessions").where("user_id >= 0").collect()} == {tuple(r) for r in growing.sessions(batch).collect()}


def test_late_rows_are_dropped_and_counted(spark, slices, tmp_path):
    folder, batch = slices
    shutil.copytree(folder.removeprefix("file://"), tmp_path / "in")
    late = batch.orderBy("ts").limit(20).coalesce(1)
    late.write.parquet(f"file://{tmp_path}/late")
    part = next((tmp_path / "late").glob("part-*.parquet"))
    shutil.copy(part, to := tmp_path / "in" / "2-late.parquet")
    os.utime(to, (time.time() - 10,) * 2)
    stream = growing.events_stream(spark, f"file://{tmp_path}/in", batch.schema).withWatermark("ts", "1 hour")
    q = drain(growing.tumbling(stream), "late")
    dropped = sum(o["numRowsDroppedByWatermark"] for p in q.recentProgress for o in p["stateOperators"])
    assert 0 < dropped <= 20
    assert {tuple(r) for r in spark.table("late").where("event_type != 'end'").collect()} == {tuple(r) for r in growing.tumbling(batch).collect()}


def test_deduplication(spark, slices):
    folder, batch = slices
    stream = growing.events_stream(spark, folder, batch.schema)
    drain(growing.deduplicated(stream.unionByName(stream)), "once")
    rows = spark.table("once").where("point_id >= 0")
    assert rows.count() == rows.select("point_id").distinct().count() == batch.count()


def test_entering_points(spark, slices):
    folder, batch = slices
    hull = dominance.skyline(batch, ["c1", "c2"], ["event_type"])
    assert growing.entering(batch, hull).count() == 0
    better = spark.createDataFrame([("click", -1, -1), ("fresh", 5, 5)], "event_type string, c1 long, c2 long")
    assert growing.entering(better, hull).count() == 2


def test_restart_goes_on_where_it_stopped(spark, slices, tmp_path):
    folder, batch = slices
    start = lambda: growing.events_stream(spark, folder, batch.schema).select("point_id", "c1").writeStream.format("parquet").option("checkpointLocation", f"file://{tmp_path}/c").trigger(availableNow=True).start(f"file://{tmp_path}/out")
    for _ in range(2):
        q = start()
        q.awaitTermination()
    assert spark.read.parquet(f"file://{tmp_path}/out").count() == batch.count() + 1


def test_edge_updates_change_answers(spark, sf):
    edges = N.take(N.lattice(spark, sf, 2), 2)
    q = N.lattice_queries(spark, 2).where("query_id = 0")
    free = edges.where("src = 0").select("src", "dst", "edge_id", F.array(F.lit(0).cast("long"), F.lit(0).cast("long")).alias("cost"))
    after = growing.apply_edge_updates(edges, free)
    assert after.count() == edges.count()
    least = lambda e: min(sum(r.cost) for r in solve_local(e, q, 2).members.collect())
    assert least(after) < least(edges)

"""Streams equal batches: panes, sessions, clusters of sliding windows; late rows, repeats and joins."""

import datetime
import math

import pyspark.sql.functions as F
import pytest

from anglestream.plans import engine
from anglestream.operators import windows
from anglestream.streaming import stream


def test_stream_equals_batch(spark, tmp_path):
    rows = [(i, f"2024-01-01 {i % 24:02d}:00:00", i % 3, "ab"[i % 2], 1.0, "{}") for i in range(48)]
    events = spark.createDataFrame(rows, "event_id long, ts string, user_id long, event_type string, value double, props string").withColumn("ts", F.to_timestamp_ntz("ts"))
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    live = stream.with_watermark(stream.read(spark, str(tmp_path / "in"), max_files=10), "1 day")
    live = live.select("ts", F.col("user_id").alias("vec_id"), F.col("event_type").alias("dim_id"), F.lit(1.0).alias("weight"))
    panes = stream.panes(live, "6 hours")
    stream.write(panes, "memory", str(tmp_path / "cp"), "complete", queryName="panes").start().awaitTermination()
    got = {(r.w.start, r.vec_id, r.dim_id): r.x for r in spark.table("panes").collect()}
    batch = stream.panes(events.select(F.col("ts").cast("timestamp").alias("ts"), F.col("user_id").alias("vec_id"), F.col("event_type").alias("dim_id"), F.lit(1.0).alias("weight")), "6 hours")
    assert got == {(r.w.start, r.vec_id, r.dim_id): r.x for r in batch.collect()}


EVENT = "event_id long, ts string, user_id long, event_type string, value double, props string"


@pytest.fixture(scope="module")
def events(spark, tmp_path_factory):
    """(folder, table): events of eight days in four files, each of later rows than the one before; a last row far ahead closes all windows."""
    folder = str(tmp_path_factory.mktemp("events") / "in")
    rows = [(i, f"2024-01-{1 + i // 24:02d} {i % 24:02d}:{i % 60:02d}:00", (i * i) % 17 if i // 24 not in (4, 5) else 40 + i % 3, "abcde"[(i * 7 + i // 5) % 5], 1.0, "{}") for i in range(192)]
    table = spark.createDataFrame([*rows, (999, "2024-02-20 00:00:00", 1, "a", 1.0, "{}")], EVENT).withColumn("ts", F.to_timestamp_ntz("ts"))
    for k in range(4):
        part = table.where((F.col("event_id") >= 48 * k) & (F.col("event_id") < 48 * (k + 1)) | ((F.lit(k) == 3) & (F.col("event_id") == 999)))
        part.coalesce(1).write.mode("append").parquet(folder)
    return folder, table


def as_weights(df):
    return df.select("ts", F.col("user_id").alias("vec_id"), F.col("event_type").alias("dim_id"), F.lit(1.0).alias("weight"))


@pytest.mark.parametrize("method, shards", [("multi_ref", 1), ("multi_ref_expire", 1), ("fixed_ref", 2)])
def test_clusters_of_a_stream_equal_those_of_the_batch(spark, events, tmp_path, method, shards):
    """Carried state, window by window, whatever the batches are: also over slides in which a shard has no vector."""
    folder, table = events
    theta = math.radians(35)
    live = as_weights(stream.with_watermark(stream.read(spark, folder), "1 hour"))
    shard = F.pmod("vec_id", F.lit(shards))
    found = stream.cluster(stream.sliding(live, "2 days", "1 day"), theta, 86400, method, shard=shard)
    out = str(tmp_path / "out")
    stream.run_slides(found, out, str(tmp_path / "cp"))
    got = {(r.shard, r.window_id, r.vec_id): r.cluster_id for r in spark.read.parquet(out).collect()}
    batch = as_weights(table)
    entries = windows.sliding(batch, "2 days", "1 day").withColumn("shard", shard.cast("long"))
    order = windows.arrival(batch, "2 days", "1 day")
    want = {(r.shard, r.window_id, r.vec_id): r.cluster_id for r in engine.cluster(entries, theta, method, "given", order).collect()}
    last = max(w for _, w, _ in want)
    closed = {k: c for k, c in want.items() if k[1] < last - 86400 * 2}
    assert got == closed and len({w for _, w, _ in got}) >= 8
    # a second run over the same checkpoint has nothing to do and changes nothing
    stream.run_slides(found, out, str(tmp_path / "cp"))
    assert {(r.shard, r.window_id, r.vec_id): r.cluster_id for r in spark.read.parquet(out).collect()} == got
    assert {r.key.shard for r in stream.inspect(spark, str(tmp_path / "cp"), "clusters").collect()} == set(range(shards))


def test_sessions_repeats_and_late_rows(spark, events, tmp_path):
    folder, table = events
    live = stream.with_watermark(stream.read(spark, folder, max_files=10), "1 hour")
    weights = lambda df: as_weights(df)
    query = stream.write(stream.sessions(weights(live), "6 hours"), "memory", str(tmp_path / "s"), "append", queryName="sessions").start()
    query.awaitTermination()
    batch = {(r.vec_id, r.start, r.n) for r in stream.sessions(weights(table.withColumn("ts", F.col("ts").cast("timestamp"))), "6 hours").collect()}
    got = {(r.vec_id, r.start, r.n) for r in spark.table("sessions").collect()}
    assert got <= batch and len(batch - got) <= 1
    twice = live.unionByName(live)
    query = stream.write(stream.dedup(twice), "memory", str(tmp_path / "d"), "append", queryName="once").start()
    query.awaitTermination()
    assert spark.table("once").count() == table.count()


def test_rows_behind_the_watermark_are_counted(spark, tmp_path):
    folder = str(tmp_path / "in")
    row = lambda i, ts: spark.createDataFrame([(i, ts, 1, "a", 1.0, "{}")], EVENT).withColumn("ts", F.to_timestamp_ntz("ts"))
    for i, ts in enumerate(("2024-01-01 00:00:00", "2024-01-03 00:00:00", "2024-01-05 00:00:00", "2024-01-01 01:00:00")):
        row(i, ts).coalesce(1).write.mode("append").parquet(folder)
    live = stream.with_watermark(stream.read(spark, folder), "1 hour")
    query = stream.write(stream.panes(as_weights(live), "1 day"), "memory", str(tmp_path / "cp"), "update", queryName="late").start()
    query.awaitTermination()
    dropped = sum(o["numRowsDroppedByWatermark"] for p in query.recentProgress for o in p["stateOperators"])
    assert dropped >= 1


def test_joins_of_streams(spark, events, tmp_path):
    folder, table = events
    kinds = spark.createDataFrame([("a", 1), ("b", 2)], "event_type string, weight_of int")
    live = lambda: stream.with_watermark(stream.read(spark, folder, max_files=10), "1 hour")
    query = stream.write(stream.enrich(live(), kinds, "event_type").select("event_id", "weight_of"), "memory", str(tmp_path / "e"), queryName="rich").start()
    query.awaitTermination()
    assert {(r.event_id, r.weight_of) for r in spark.table("rich").collect()} == {(r.event_id, {"a": 1, "b": 2}.get(r.event_type)) for r in table.collect()}
    of = lambda k: live().where(F.col("event_type") == k).select("ts", F.col("user_id").alias("vec_id"))
    query = stream.write(stream.matched(of("a"), of("b"), "12 HOURS"), "memory", str(tmp_path / "m"), queryName="pairs").start()
    query.awaitTermination()
    rows = [r for r in table.collect()]
    want = {(a.user_id, a.ts, b.ts) for a in rows for b in rows if a.event_type == "a" and b.event_type == "b" and a.user_id == b.user_id and datetime.timedelta(0) <= b.ts - a.ts <= datetime.timedelta(hours=12)}
    assert {(r.vec_id, r.viewed, r.bought) for r in spark.table("pairs").collect()} == want

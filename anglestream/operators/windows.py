"""Snapshots of a sliding window: entity-by-feature frequencies in long form."""

from __future__ import annotations

import pyspark.sql.functions as F
from pyspark.sql import DataFrame, Window


def snapshot(events: DataFrame, start: str | None = None, end: str | None = None) -> DataFrame:
    """(vec_id, dim_id, x) over [start, end)."""
    if start:
        events = events.where(F.col("ts") >= F.lit(start).cast("timestamp_ntz"))
    if end:
        events = events.where(F.col("ts") < F.lit(end).cast("timestamp_ntz"))
    return events.groupBy("vec_id", "dim_id").agg(F.sum("weight").alias("x"))


def _end() -> F.Column:
    return F.unix_seconds(F.col("w.end").cast("timestamp")).alias("window_id")


def sliding(events: DataFrame, size: str, slide: str, start: str = "0 seconds") -> DataFrame:
    """(window_id, vec_id, dim_id, x); window_id: epoch seconds of the window's end; start: offset of the grid. Panes of one slide are counted first."""
    pane = events.groupBy(F.window("ts", slide, slide, start).alias("p"), "vec_id", "dim_id").agg(F.sum("weight").alias("x")).withColumn("ts", F.col("p.start"))
    windowed = pane.groupBy(F.window("ts", size, slide, start).alias("w"), "vec_id", "dim_id").agg(F.sum("x").alias("x"))
    return windowed.select(_end(), "vec_id", "dim_id", "x")


def arrival(events: DataFrame, size: str, slide: str, start: str = "0 seconds") -> DataFrame:
    """(window_id, vec_id, ord): order of insertion in each window, by the microsecond of the first event there; no ranks, so nothing is sorted."""
    first = events.groupBy(F.window("ts", size, slide, start).alias("w"), "vec_id").agg(F.min(F.unix_micros(F.col("ts").cast("timestamp"))).alias("ord"))
    return first.select(_end(), "vec_id", "ord")


def count_windows(entries: DataFrame, size: int) -> DataFrame:
    """Consecutive windows of ``size`` vectors in order of vec_id: ranks by counts of ranges, not by one sorted task."""
    ids = entries.select("vec_id").distinct()
    n = int(ids.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = ids.repartitionByRange(n, "vec_id").withColumn("part", F.spark_partition_id())
    local = ranged.withColumn("r", F.row_number().over(Window.partitionBy("part").orderBy("vec_id")))
    before = local.groupBy("part").count().withColumn("before", F.coalesce(F.sum("count").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("part", "before")
    ranked = local.join(F.broadcast(before), "part").select("vec_id", F.floor((F.col("before") + F.col("r") - 1) / size).cast("long").alias("window_id"))
    return entries.join(ranked, "vec_id").select("window_id", "vec_id", "dim_id", "x")


def slide(previous: DataFrame, added: DataFrame, dropped: DataFrame) -> DataFrame:
    """Next snapshot from the previous one, the new pane and the pane that goes."""
    both = previous.unionByName(added).unionByName(dropped.withColumn("x", -F.col("x")))
    return both.groupBy("vec_id", "dim_id").agg(F.sum("x").alias("x")).where("x <> 0")


def trailing(events: DataFrame, seconds: int) -> DataFrame:
    """Events with the entity's number of events in the last seconds."""
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    w = Window.partitionBy("vec_id").orderBy("_at").rangeBetween(-seconds * 1_000_000, 0)
    return events.withColumn("_at", at).withColumn("recent", F.count("*").over(w)).drop("_at")

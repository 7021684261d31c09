"""Structured Streaming: watermarked panes, sessions, deduplication, joins, and clustering with state that is carried from window to window.

``cluster`` keeps each shard's clusters and references in keyed state: a window that closes removes what left or changed and inserts what came, as the batch
engine does over sliding windows, and gives the same clusters. ``run_slides`` writes them by window, so a replayed batch replaces its own partitions."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import pandas as pd
import pyspark.sql.functions as F
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql.streaming import StatefulProcessor

from anglestream import schema
from anglestream.plans import rivals

PROVIDER = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"


def read(spark: SparkSession, folder: str, kind: str = schema.EVENT, max_files: int = 1) -> DataFrame:
    return spark.readStream.schema(kind).option("maxFilesPerTrigger", max_files).parquet(folder)


def with_watermark(events: DataFrame, delay: str) -> DataFrame:
    """ts as an instant with a watermark; rows later than it are dropped and counted by the state operators."""
    return events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", delay)


def panes(events: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    w = F.window("ts", size, slide) if slide else F.window("ts", size)
    return events.groupBy(w.alias("w"), "vec_id", "dim_id").agg(F.sum("weight").alias("x"))


def sliding(events: DataFrame, size: str, slide: str) -> DataFrame:
    """Windows in append mode: entries, with the first event of the entry in the window (microseconds), once the watermark has passed the window's end."""
    return events.groupBy(F.window("ts", size, slide).alias("w"), "vec_id", "dim_id").agg(F.sum("weight").alias("x"), F.min(F.unix_micros("ts")).alias("first"))


def sessions(events: DataFrame, gap: str) -> DataFrame:
    return events.groupBy(F.session_window("ts", gap).alias("w"), "vec_id").agg(F.count("*").alias("n")).select("vec_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def dedup(events: DataFrame, key: str = "event_id") -> DataFrame:
    return events.dropDuplicatesWithinWatermark([key])


def enrich(events: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """A stream with the columns of a table: joined batch by batch, no state is kept."""
    return events.join(static, key, "left")


def matched(views: DataFrame, purchases: DataFrame, within: str) -> DataFrame:
    """(vec_id, viewed, bought) of two watermarked streams (vec_id, ts): purchases within some time after a view of the same entity. The bound lets old rows
    leave the state."""
    v, p = views.select(F.col("vec_id"), F.col("ts").alias("viewed")), purchases.select(F.col("vec_id").alias("buyer"), F.col("ts").alias("bought"))
    return v.join(p, F.expr(f"vec_id = buyer AND bought >= viewed AND bought <= viewed + INTERVAL {within}")).select("vec_id", "viewed", "bought")


def write(df: DataFrame, sink: str, checkpoint: str, mode: str = "append", **options):
    writer = df.writeStream.format(sink).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True)
    for k, v in options.items():
        writer = writer.option(k, v)
    return writer


ASSIGNED = "shard long, window_id long, vec_id long, cluster_id long, via string, angle double"


class Clusters(StatefulProcessor):
    """Keyed state of a shard: the kernel's state as one value. A timer per window notices the next slide in which the shard has no vector at all, where
    everything it holds expires."""

    def __init__(self, theta: float, method: str, slide_seconds: int, options: dict):
        self.theta, self.method, self.step, self.options = theta, method, slide_seconds, options

    def init(self, handle) -> None:
        self.handle = handle
        self.value = handle.getValueState("clusters", "blob binary, last long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        frame = pd.concat(list(rows))
        held = pickle.loads(self.value.get()[0]) if self.value.exists() else rivals.state(self.theta, self.method, **self.options)
        last = self.value.get()[1] if self.value.exists() else None
        for window, part in sorted(frame.groupby("window_id"), key=lambda g: g[0]):
            if last is not None and window > last + self.step:
                held.slide({})  # the shard was empty in between
            vectors: dict = {}
            for v, one in part.sort_values(["vec_id", "dim_id"]).groupby("vec_id", sort=False):
                vectors[int(v)] = (int(one["first"].min()), one["dim_id"].tolist(), one["x"].astype(float).tolist())
            found = held.slide(vectors)
            last = int(window)
            yield pd.DataFrame([(int(key[0]), last, *r) for r in found], columns=[c.split()[0] for c in ASSIGNED.split(", ")])
        self.value.update((pickle.dumps(held), last))
        for timer in self.handle.listTimers():
            self.handle.deleteTimer(timer)
        self.handle.registerTimer((last + self.step) * 1000 + 1)

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        """No rows came for the window after the last one: all vectors have expired, references of kept empty clusters stay."""
        if self.value.exists():
            blob, last = self.value.get()
            held = pickle.loads(blob)
            held.slide({})
            self.value.update((pickle.dumps(held), last))
        return iter(())

    def close(self) -> None:
        pass


def cluster(windows: DataFrame, theta: float, slide_seconds: int, method: str = "multi_ref", shard: Column | None = None, **options) -> DataFrame:
    """(shard, window_id, vec_id, cluster_id, via, angle) of each window of ``sliding`` as it closes.

    shard: a column over vec_id, by default one shard; its value is the unit of state, so it bounds what a task holds. Needs the RocksDB state store."""
    spark = windows.sparkSession
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", PROVIDER)
    rows = windows.select((F.lit(0) if shard is None else shard).cast("long").alias("shard"), F.unix_seconds("w.end").alias("window_id"), F.col("vec_id").cast("long").alias("vec_id"), F.col("dim_id").cast("string").alias("dim_id"), F.col("x").cast("double").alias("x"), "first")
    return rows.groupBy("shard").transformWithStateInPandas(Clusters(theta, method, slide_seconds, options), ASSIGNED, "Append", "EventTime")


def run_slides(assigned: DataFrame, out: str, checkpoint: str) -> None:
    """Writes the clusters of the windows that a batch closes, by window; a replayed batch replaces its own partitions."""

    def slide(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("window_id").parquet(out)

    query = assigned.writeStream.foreachBatch(slide).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()


def inspect(spark: SparkSession, checkpoint: str, variable: str | None = None, operator: int = 0) -> DataFrame:
    """Rows of a stateful operator's state; variable: name of the value to show, for the operator of ``cluster`` (``clusters``)."""
    reader = spark.read.format("statestore").option("operatorId", operator)
    return (reader.option("stateVarName", variable) if variable else reader).load(checkpoint)

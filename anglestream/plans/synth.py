"""Streams moved by one kind of update per window: vectors around Gaussian centres (``generate``), or stretches of a given table's time (``replayed``).

All draws of ``generate`` come from hashes of (seed, row, purpose), so they do not depend on partitioning."""

from __future__ import annotations

import math

import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession, Window

KINDS = ("value", "vector", "dimension", "none")


def uniform(*keys) -> F.Column:
    return (F.pmod(F.xxhash64(*keys), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)


def normal(*keys) -> F.Column:
    return F.sqrt(-2 * F.log(uniform(*keys, F.lit("r")))) * F.cos(2 * math.pi * uniform(*keys, F.lit("t")))


def generate(spark: SparkSession, centres: int = 10, n: int = 200, dims: int = 16, perturb_deg: float = 6.0, windows: int = 2, updates: int = 20, kind: str = "value", seed: int = 7, drift_deg: float = 0.0, signed: bool = False, detail: bool = False) -> DataFrame:
    """(window_id, vec_id, label, dim_id, x); with detail also centre and tilt.

    A vector lies at an angle, its tilt (up to perturb_deg, drawn evenly), from its centre, in a random direction at a right angle to it; unless signed, values
    are made positive, which can only bring it nearer. kind: value (so many vectors change a value), vector (so many are replaced) or
    dimension (so many dimensions are replaced by new ones) from window to window, or none. drift_deg turns the centres from window to window."""
    if kind not in KINDS:
        raise ValueError(f"kind is one of {KINDS}")
    w = F.col("window_id")
    rows = spark.range(windows).withColumnRenamed("id", "window_id").crossJoin(spark.range(n).withColumnRenamed("id", "slot"))
    replaced = w * updates
    # slot s is replaced once for each whole round of n replacements before it, and once more if the current round has reached it
    turns = F.floor((replaced - F.col("slot") + n - 1) / n) if kind == "vector" else F.lit(0)
    rows = rows.select("window_id", "slot", (F.col("slot") + n * F.greatest(turns, F.lit(0))).cast("long").alias("vec_id"))
    rows = rows.withColumn("label", F.pmod(F.xxhash64(F.lit(seed), "vec_id"), F.lit(centres))).withColumn("tilt", F.lit(math.radians(perturb_deg)) * uniform(F.lit(seed + 3), F.col("vec_id")))
    wide = rows.crossJoin(spark.range(dims).withColumnRenamed("id", "d"))
    born = F.greatest(F.floor((replaced - F.col("d") + dims - 1) / dims), F.lit(0)) if kind == "dimension" else F.lit(0)
    dim = (F.col("d") + dims * born).cast("long")
    axis = normal(F.lit(seed), F.col("label"), F.col("d"))
    turned = axis + w * F.lit(math.radians(drift_deg)) * normal(F.lit(seed + 1), F.col("label"), F.col("d"))
    wide = wide.select("window_id", "slot", "vec_id", "label", "tilt", dim.alias("dim"), (turned if signed else F.abs(turned)).alias("c"), normal(F.lit(seed + 2), F.col("vec_id"), F.col("d")).alias("z"), "d")
    own = Window.partitionBy("window_id", "vec_id")
    total = lambda e: F.sum(e).over(own)
    wide = wide.withColumns({"cc": total(F.col("c") * F.col("c")), "cz": total(F.col("c") * F.col("z")), "zz": total(F.col("z") * F.col("z"))})
    across = F.col("z") - F.col("cz") / F.col("cc") * F.col("c")
    height = F.sqrt(F.greatest(F.col("zz") - F.col("cz") * F.col("cz") / F.col("cc"), F.lit(1e-300)))
    x = F.col("c") / F.sqrt("cc") * F.cos("tilt") + across / height * F.sin("tilt")
    x = x if signed else F.abs(x)
    if kind == "value":
        hit = (F.pmod(F.col("slot") + w * updates, F.lit(n)) < updates) & (F.col("d") == F.pmod(F.col("slot"), F.lit(dims))) & (w > 0)
        x = x + F.when(hit, 0.05).otherwise(0.0)
    out = wide.select("window_id", "vec_id", "label", F.col("dim").cast("string").alias("dim_id"), x.alias("x"), (F.col("c") / F.sqrt("cc")).alias("centre"), "tilt")
    return (out if detail else out.drop("centre", "tilt")).where("x <> 0")


EPOCHS = 6


def moments(entries: DataFrame, n: int, epochs: int = EPOCHS) -> DataFrame:
    """(epoch, slot, dim_id, x): the time that entries (ts, dim_id, weight) span, cut into ``epochs`` times ``n`` equal stretches; each entry counts in one, without a time in the first."""
    t = F.unix_micros(F.col("ts").cast("timestamp"))
    span = entries.agg(F.min(t).alias("lo"), F.max(t).alias("hi"))
    at = F.floor((t - F.col("lo")) / (F.col("hi") - F.col("lo") + 1) * (n * epochs))
    placed = entries.crossJoin(F.broadcast(span)).select(F.coalesce(at, F.lit(0)).cast("long").alias("at"), "dim_id", "weight")
    return placed.groupBy(F.expr(f"at div {n}").alias("epoch"), (F.col("at") % n).alias("slot"), "dim_id").agg(F.sum("weight").alias("x"))


def replayed(cells: DataFrame, n: int, windows: int, updates: int, kind: str, epochs: int = EPOCHS, drift_deg: float = 0.0, seed: int = 7) -> DataFrame:
    """(window_id, vec_id, dim_id, x): slots of ``moments`` as vectors, which start as the first epoch and take over later ones by one kind of update.

    kind: vector (so many slots a window give way to their next epoch, as new vectors), value (so many slots get what one dimension of theirs holds in a
    later epoch on top) or dimension (so many dimensions a window give way to what they hold in the next epoch, as new dimensions). After the last epoch the first comes
    again. A slot without entries in its epoch has no vector. drift_deg turns all vectors from window to window, in one of ten directions."""
    if kind not in KINDS[:3]:
        raise ValueError(f"kind is one of {KINDS[:3]}")
    spark = cells.sparkSession
    w, slot = F.col("window_id"), F.col("slot")
    grid = F.broadcast(spark.range(windows).withColumnRenamed("id", "window_id"))
    # how often one of ``count`` things was replaced, ``updates`` a window, one after the other
    turns = lambda i, count: F.greatest(F.floor((w * updates - i + count - 1) / count), F.lit(0)).cast("long")
    if kind == "vector":
        out = cells.crossJoin(grid).withColumn("turn", turns(slot, n)).where(F.col("turn") % epochs == F.col("epoch"))
        out = out.select("window_id", (slot + n * F.col("turn")).alias("vec_id"), "dim_id", "x")
    elif kind == "value":
        first = cells.where("epoch = 0").crossJoin(grid).select("window_id", "slot", "dim_id", "x")
        pick = cells.where("epoch > 0").groupBy("epoch", "slot").agg(F.min(F.struct(F.xxhash64(F.lit(seed), "dim_id", "epoch").alias("h"), "dim_id", "x")).alias("p"))
        hit = (w > 0) & (F.pmod(slot + w * updates, F.lit(n)) < updates) & (F.col("epoch") == 1 + (w - 1) % (epochs - 1))
        more = pick.crossJoin(grid).where(hit).select("window_id", "slot", "p.dim_id", "p.x").join(first.select("window_id", "slot").distinct(), ["window_id", "slot"], "left_semi")
        out = first.unionByName(more).groupBy("window_id", "slot", "dim_id").agg(F.sum("x").alias("x")).withColumnRenamed("slot", "vec_id")
    else:
        dims = cells.select("dim_id").distinct().select("dim_id", (F.row_number().over(Window.orderBy("dim_id")) - 1).alias("d"), F.count("*").over(Window.partitionBy()).alias("dims"))
        out = cells.join(F.broadcast(dims), "dim_id").crossJoin(grid).withColumn("turn", turns(F.col("d"), F.col("dims"))).where(F.col("turn") % epochs == F.col("epoch"))
        out = out.select("window_id", F.col("slot").alias("vec_id"), F.concat_ws("#", "dim_id", "turn").alias("dim_id"), "x")
    if drift_deg:
        size = F.sqrt(F.sum(F.col("x") * F.col("x")).over(Window.partitionBy("window_id", "vec_id")))
        out = out.withColumn("x", F.abs(F.col("x") + size * w * F.lit(math.radians(drift_deg)) * normal(F.lit(seed), F.col("vec_id") % 10, F.col("dim_id"))))
    return out.where("x <> 0").select("window_id", "vec_id", "dim_id", "x")

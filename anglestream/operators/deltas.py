"""Value, vector and dimension updates between two snapshots, or between each window and the one before, and the operations they ask for.

Snapshots are entries (vec_id, dim_id, x), with a window_id where they hold more than one."""

from __future__ import annotations

import pyspark.sql.functions as F
from pyspark.sql import DataFrame, Window


def before(entries: DataFrame, step: int) -> DataFrame:
    """For entries of windows ``step`` apart: each window's predecessor under its own window_id. The first window's is empty."""
    ends = entries.select("window_id").distinct()
    return entries.withColumn("window_id", F.col("window_id") + step).join(F.broadcast(ends), "window_id", "left_semi")


def _scope(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c == "window_id"]


def value_updates(prev: DataFrame, cur: DataFrame) -> DataFrame:
    """(window_id if there is one, vec_id, dim_id, old_x, new_x, op) of all entries that differ."""
    keys = [*_scope(cur), "vec_id", "dim_id"]
    both = prev.select(*keys, F.col("x").alias("old_x")).join(cur.select(*keys, F.col("x").alias("new_x")), keys, "full_outer")
    op = F.when(F.col("old_x").isNull(), "add").when(F.col("new_x").isNull(), "drop").otherwise("change")
    return both.where(~F.col("old_x").eqNullSafe(F.col("new_x"))).withColumn("op", op)


def _changes(prev: DataFrame, cur: DataFrame, column: str) -> DataFrame:
    keys = [*_scope(cur), column]
    a, b = prev.select(*keys).distinct(), cur.select(*keys).distinct()
    return b.join(a, keys, "left_anti").withColumn("op", F.lit("add")).unionByName(a.join(b, keys, "left_anti").withColumn("op", F.lit("drop")))


def vector_updates(prev: DataFrame, cur: DataFrame) -> DataFrame:
    return _changes(prev, cur, "vec_id")


def dimension_updates(prev: DataFrame, cur: DataFrame) -> DataFrame:
    """(dim_id, op, touched): touched vectors hold it now (added) or held it (dropped)."""
    keys = [*_scope(cur), "dim_id", "op"]
    changed = _changes(prev, cur, "dim_id")
    holders = cur.withColumn("op", F.lit("add")).unionByName(prev.withColumn("op", F.lit("drop"))).groupBy(*keys).agg(F.count_distinct("vec_id").alias("touched"))
    return changed.join(holders, keys)


def drop_dimensions(entries: DataFrame, dims: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Entries without some dimensions, and the vectors to insert anew."""
    return entries.join(dims, "dim_id", "left_anti"), entries.join(dims, "dim_id", "left_semi").select(*_scope(entries), "vec_id").distinct()


POLICIES = ("first_event", "vec_id")


def plan(prev: DataFrame, cur: DataFrame, first: DataFrame | None = None, policy: str = "first_event") -> DataFrame:
    """(window_id if there is one, vec_id, op, ord): remove what is gone or changed, then insert what is new or changed.

    ord numbers the operations of a window: removals by vec_id, then insertions by the first event in the window (first: (window_id, vec_id, ord)) or by vec_id.
    A window's operations are ranked by themselves."""
    if policy not in POLICIES:
        raise ValueError(f"policy is one of {POLICIES}")
    keys = [*_scope(cur), "vec_id"]
    changed = value_updates(prev, cur).select(*keys).distinct()
    old, new = prev.select(*keys).distinct(), cur.select(*keys).distinct()
    removed = changed.join(old, keys, "left_semi").select(*keys, F.lit("remove").alias("op"), F.lit(None).cast("long").alias("at"))
    inserted = changed.join(new, keys, "left_semi")
    if policy == "first_event" and first is not None:
        inserted = inserted.join(first.select(*keys, F.col("ord").alias("at")), keys, "left")
    else:
        inserted = inserted.withColumn("at", F.lit(None).cast("long"))
    both = removed.unionByName(inserted.select(*keys, F.lit("insert").alias("op"), "at"))
    order = Window.partitionBy(*(_scope(cur) or [F.lit(0)])).orderBy(F.desc("op"), F.asc_nulls_first("at"), "vec_id")
    return both.withColumn("ord", F.row_number().over(order).cast("long")).drop("at")


def tally(prev: DataFrame, cur: DataFrame) -> DataFrame:
    """(window_id if there is one, kind, op, n). From an empty first window on, vectors and dimensions add up to all that the stream has."""
    kinds = (("value", value_updates(prev, cur)), ("vector", vector_updates(prev, cur)), ("dimension", dimension_updates(prev, cur)))
    parts = [df.groupBy(*_scope(df), "op").count().select(*_scope(df), F.lit(kind).alias("kind"), "op", F.col("count").alias("n")) for kind, df in kinds]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


def live_counts(entries: DataFrame, approx: bool = False, rsd: float = 0.02) -> DataFrame:
    """Vectors and dimensions of each window, exact or by sketches of a relative error."""
    n = (lambda c: F.approx_count_distinct(c, rsd)) if approx else F.count_distinct
    return entries.groupBy(*_scope(entries)).agg(n("vec_id").alias("vectors"), n("dim_id").alias("dimensions"), F.count("*").alias("entries"))

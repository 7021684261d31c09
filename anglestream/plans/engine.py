"""Clustering of snapshots in three modes: serial (one shard), sharded (nearest pivot) and bulk (rounds of joins)."""

from __future__ import annotations

import math
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, Window
from pyspark.sql import types as T

from anglestream import schema
from anglestream.functions import geometry as G
from anglestream.operators import vectors as V
from anglestream.plans import rivals
from anglestream.plans.components import cut_lineage

#: vectors of a shard, pivots at most, how much larger than wanted a shard may be, rings by which a crowded shard is parted
SHARD, PIVOTS, CROWD, RINGS = 20_000, 4096, 4, 60
OUT = "shard long, window_id long, vec_id long, cluster_id long, via string, angle double, ms double, " + ", ".join(f"{c} long" for c in schema.COUNTERS)
COUNTS = "shard long, window_id long, ms double, " + ", ".join(f"{c} long" for c in schema.COUNTERS)
COUNT_KINDS = [pa.int64(), pa.int64(), pa.float64(), *[pa.int64()] * len(schema.COUNTERS)]
REFERENCES = "shard long, window_id long, vec_id long, cluster_id long, reach double, slack double, live boolean"
REFERENCE_KINDS = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.bool_()]
KINDS = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.float64(), pa.float64(), *[pa.int64()] * len(schema.COUNTERS)]


def packed(entries: DataFrame, order: DataFrame | None = None) -> DataFrame:
    """(window_id, vec_id, dims, xs, ord); order: (vec_id, ord) or (window_id, vec_id, ord), else vec_id itself."""
    if "window_id" not in entries.columns:
        entries = entries.withColumn("window_id", F.lit(0).cast("long"))
    own = [c for c in ("shard",) if c in entries.columns]
    rows = entries.where("x <> 0").groupBy(*own, "window_id", "vec_id").agg(F.sort_array(F.collect_list(F.struct(F.col("dim_id").cast("string").alias("d"), F.col("x").cast("double").alias("x")))).alias("f"))
    rows = rows.select(*own, "window_id", F.col("vec_id").cast("long").alias("vec_id"), F.col("f.d").alias("dims"), F.col("f.x").alias("xs"))
    if order is None:
        return rows.withColumn("ord", F.col("vec_id"))
    keys = [c for c in ("window_id", "vec_id") if c in order.columns]
    return rows.join(order.select(*(F.col(c).cast("long").alias(c) for c in (*keys, "ord"))), keys)


def listed(column: pa.ListArray) -> list[list]:
    """The lists of a column, as ``to_pylist`` gives them: each different name becomes one object, and numbers are taken out at once."""
    flat = column.flatten()
    if pa.types.is_string(flat.type) or pa.types.is_large_string(flat.type):
        coded = flat.dictionary_encode()
        names = coded.dictionary.to_pylist()
        values = [names[k] for k in coded.indices.to_numpy().tolist()]
    else:
        values = flat.to_numpy().tolist()
    ends = np.cumsum(pc.list_value_length(column).to_numpy()).tolist()
    return [values[a:b] for a, b in zip([0, *ends], ends, strict=False)]


def cluster(entries: DataFrame, theta: float, method: str = "multi_ref", mode: str = "serial", order: DataFrame | None = None, shard_size: int = SHARD, order_seed: int | None = None, emit: str = "assignment", **options) -> DataFrame:
    """(shard, window_id, vec_id, cluster_id, via, angle, ms, counters...): clusters are numbered inside a shard.

    Counters and ms (time of the shard's slides alone) are those of the shard up to the window. serial holds one shard in one task: use it at
    test size; sharded bounds a task by its shard, of which it holds one window and the state at a time; bulk has no Python state at all (one
    window, multi_ref only). order_seed: vectors come in the order of a hash instead. emit references: the references after each window instead, as
    (shard, window_id, vec_id, cluster_id, reach, slack, live). emit counters: a row for each window, without assignments."""
    if mode == "bulk":
        return bulk(entries, theta, order)
    rows = packed(entries, order)
    if order_seed is not None:
        rows = rows.withColumn("ord", F.xxhash64(F.lit(order_seed), "vec_id"))
    if mode not in ("serial", "sharded", "windows", "given"):
        raise ValueError("mode is serial, sharded, windows, given or bulk")
    if mode == "given":
        pass
    elif mode == "sharded":
        rows = assign_shards(rows, shard_size)
    else:
        rows = rows.withColumn("shard", F.col("window_id") if mode == "windows" else F.lit(0).cast("long"))
    n = 1 if mode == "serial" else int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = rows.select("shard", "window_id", "ord", "vec_id", "dims", "xs").repartition(n, "shard").sortWithinPartitions("shard", "window_id", "ord", "vec_id")
    if emit not in ("assignment", "references", "counters"):
        raise ValueError("emit is assignment, references or counters")
    out_schema = {"assignment": OUT, "references": REFERENCES, "counters": COUNTS}[emit]
    names = [c.split()[0] for c in out_schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, window = None, None, {}

        def slid() -> pa.RecordBatch:
            begin = time.perf_counter()
            found = held[0].slide(window)
            held[1] += (time.perf_counter() - begin) * 1000
            held[0].counters["refs"] = len(getattr(held[0], "refs", ()))
            same = [pa.scalar(value, kind) for value, kind in zip((*now, held[1], *held[0].counters.values()), COUNT_KINDS, strict=True)]
            if emit == "references":
                refs = held[0].refs
                out = [(*now, v, int(refs.cluster[k]), float(refs.reach[k]), max(0.0, theta - float(refs.reach[k])), held[0].ref_of.get(v) == k) for k, vs in refs.vectors.items() for v in vs]
                return pa.RecordBatch.from_arrays([pa.array(list(c), kind) for c, kind in zip(zip(*out, strict=True) if out else [()] * len(names), REFERENCE_KINDS, strict=True)], names)
            own = [pa.array(list(c), kind) for c, kind in zip(zip(*found, strict=True), KINDS[2:6], strict=True)] if emit == "assignment" else []
            # what all rows of a window share is not built row by row
            same = [pa.repeat(x, len(found) if own else 1) for x in same]
            return pa.RecordBatch.from_arrays([*same[:2], *own, *same[2:]], names)

        for batch in batches:
            for shard, w, o, v, d, x in zip(*(batch.column(c).to_numpy().tolist() for c in ("shard", "window_id", "ord", "vec_id")), listed(batch.column("dims")), listed(batch.column("xs")), strict=True):
                if (shard, w) != now:
                    if window:
                        yield slid()
                    if now is None or shard != now[0]:
                        held = [rivals.state(theta, method, **options), 0.0]
                    now, window = (shard, w), {}
                window[v] = (o, d, x)
        if window:
            yield slid()

    return rows.mapInArrow(run, out_schema)


def assign_shards(rows: DataFrame, shard_size: int = SHARD) -> DataFrame:
    """Each vector to its nearest pivot: as many pivots as keep a shard near ``shard_size`` vectors, at most ``PIVOTS`` (a table that is sent to
    the tasks). Pivots are the vectors with the smallest hashes. Where a pivot draws more than ``CROWD`` times the size, its vectors are
    parted by rings around it, and rings that are still too many by a hash. A vector that changes may change its shard; the shards' clusters stay apart,
    so all pairs in a cluster stay compatible."""
    n = rows.agg(F.approx_count_distinct("vec_id")).first()[0]
    if not n:
        return rows.withColumn("shard", F.lit(0).cast("long"))
    chosen = rows.groupBy("vec_id").agg(F.min_by(F.struct("dims", "xs"), "window_id").alias("f")).orderBy(F.xxhash64("vec_id")).select("f.*").limit(min(PIVOTS, math.ceil(n / shard_size))).toArrow()
    pivots = chosen.num_rows
    names = chosen.column("dims").combine_chunks().flatten().dictionary_encode()
    column = {d: k for k, d in enumerate(names.dictionary.to_pylist())}
    place, value = names.indices.to_numpy(), chosen.column("xs").combine_chunks().flatten().to_numpy()
    whose = np.repeat(np.arange(pivots), pc.list_value_length(chosen.column("dims")).to_numpy())
    value = value / np.sqrt(np.bincount(whose, value * value, pivots))[whose]
    by_place = np.argsort(place, kind="stable")
    # the pivots of a dimension lie together: no pivot is spread over the dimensions it lacks
    holders, parts_of = whose[by_place].astype(np.int32), value[by_place]
    counts = np.bincount(place, minlength=len(column))
    starts = np.cumsum(counts) - counts

    def cosines(use: list[tuple], norm: float) -> np.ndarray:
        own, x = np.array([c for c, _ in use], np.int64), np.array([x for _, x in use])
        size = counts[own]
        cuts = np.cumsum(size) - size
        at = (starts[own] - cuts).repeat(size) + np.arange(int(size.sum()))
        return np.bincount(holders[at], parts_of[at] * x.repeat(size), pivots) / norm

    def route(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            best, ring = [], []
            for ds, xs in zip(batch.column("dims").to_pylist(), batch.column("xs").to_pylist(), strict=True):
                use = [(column[d], x) for d, x in zip(ds, xs, strict=True) if d in column]
                cos = cosines(use, math.sqrt(sum(x * x for x in xs))) if use else np.zeros(pivots)
                k = int(np.argmax(cos))
                best.append(k)
                ring.append(int(math.acos(max(-1.0, min(1.0, float(cos[k])))) * RINGS / math.pi))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(best, pa.int64()), pa.array(ring, pa.int64())], [*batch.schema.names, "pivot", "ring"])

    routed = cut_lineage(rows.mapInArrow(route, T.StructType([*rows.schema.fields, T.StructField("pivot", T.LongType()), T.StructField("ring", T.LongType())])))
    sizes = routed.groupBy("pivot", "ring").agg(F.approx_count_distinct("vec_id").alias("n")).collect()
    whole = {r["pivot"]: r["n"] for r in routed.groupBy("pivot").agg(F.approx_count_distinct("vec_id").alias("n")).collect()}
    #: (pivot, ring) -> parts; pivots that are not too large are not parted
    parts = {(r["pivot"], r["ring"]): max(1, math.ceil(r["n"] / (CROWD * shard_size))) for r in sizes if whole[r["pivot"]] > CROWD * shard_size}
    if not parts:
        return routed.withColumn("shard", F.col("pivot")).drop("pivot", "ring")
    known = rows.sparkSession.createDataFrame([(*k, v) for k, v in parts.items()], "pivot long, ring long, parts long")
    parted = routed.join(F.broadcast(known), ["pivot", "ring"], "left")
    own = F.xxhash64("pivot", "ring", F.pmod(F.xxhash64("vec_id"), "parts"))
    return parted.withColumn("shard", F.coalesce(own, F.col("pivot"))).drop("pivot", "ring", "parts")


def bulk(entries: DataFrame, theta: float, order: DataFrame | None = None, max_rounds: int | None = None) -> DataFrame:
    """Rounds of DataFrame operations over one snapshot.

    A round holds pending vectors against the references. Of each cluster the reference with the most hits admits a prefix of
    them: sorted by angle a, row i enters iff a_i + max(reach, a_(i-1)) <= theta, which keeps newcomers compatible with each other
    too. Reaches grow, the newcomer with the largest slack is promoted where no reference contains its cone.
    Pending vectors that come first among their pending compatible neighbours and hit nothing open clusters.
    A round places at least one vector, and rounds go on until none is pending; a bound on them that is hit is an error.
    """
    entries = cut_lineage(entries.where("x <> 0").select(F.col("vec_id").cast("long").alias("vec_id"), "dim_id", "x"))
    vectors = V.norms(entries)
    vectors = vectors.join(order.select(F.col("vec_id").cast("long").alias("vec_id"), "ord"), "vec_id") if order is not None else vectors.withColumn("ord", F.col("vec_id"))
    near = cut_lineage(V.pair_angles(entries).select("a", "b", "angle").where(F.col("angle") <= theta))
    near = cut_lineage(near.unionByName(near.select(F.col("b").alias("a"), F.col("a").alias("b"), "angle")).unionByName(vectors.select(F.col("vec_id").alias("a"), F.col("vec_id").alias("b"), F.lit(0.0).alias("angle"))))
    spark = entries.sparkSession
    placed = spark.createDataFrame([], "vec_id long, cluster_id long, via string, angle double")
    refs = spark.createDataFrame([], "ref long, cluster_id long, reach double")
    pending = cut_lineage(vectors.select("vec_id", "ord"))
    rounds, left = 0, pending.count()
    while left:
        if rounds == max_rounds:
            raise RuntimeError(f"{left} vectors are not placed after {rounds} rounds")
        rounds += 1
        hits = near.join(refs.withColumnRenamed("ref", "a"), "a").where((F.col("angle") <= theta - F.col("reach") - G.EPS) & (F.col("reach") <= theta))
        hits = hits.join(pending.withColumnRenamed("vec_id", "b"), "b")
        # a vector goes with its nearest covering reference; a cluster uses one reference
        mine = hits.groupBy("b").agg(F.min_by(F.struct("a", "cluster_id", "reach", "angle", "ord"), F.struct("angle", "a")).alias("h")).select("b", "h.*")
        best = mine.groupBy("cluster_id", "a").count().groupBy("cluster_id").agg(F.max_by("a", F.struct("count", -F.col("a"))).alias("a"))
        row = mine.join(best, ["cluster_id", "a"])
        w = Window.partitionBy("cluster_id").orderBy("angle", "ord", "b")
        before = F.coalesce(F.max("angle").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0))
        fits = F.col("angle") + F.greatest("reach", before) <= theta - G.EPS
        admitted = cut_lineage(row.withColumn("ok", F.min(fits).over(w.rowsBetween(Window.unboundedPreceding, 0))).where("ok").select(F.col("b").alias("vec_id"), "cluster_id", F.lit("reference").alias("via"), "angle"))
        idle = pending.join(mine.select(F.col("b").alias("vec_id")), "vec_id", "left_anti")
        rival = near.join(idle.select(F.col("vec_id").alias("b"), F.col("ord").alias("ob")), "b").join(idle.select(F.col("vec_id").alias("a"), F.col("ord").alias("oa")), "a").where("ob < oa").select(F.col("a").alias("vec_id")).distinct()
        opened = cut_lineage(idle.join(rival, "vec_id", "left_anti").select("vec_id", F.col("vec_id").alias("cluster_id"), F.lit("new").alias("via"), F.lit(0.0).alias("angle")))
        placed = cut_lineage(placed.unionByName(admitted).unionByName(opened))
        # reach of each reference over the newcomers of its cluster; those not in ``near`` are over theta away
        touched = refs.join(admitted.select("cluster_id", F.col("vec_id").alias("b")), "cluster_id").join(near.select(F.col("a").alias("ref"), "b", "angle"), ["ref", "b"], "left")
        grown = touched.groupBy("ref").agg(F.max(F.coalesce("angle", F.lit(math.pi))).alias("far"))
        refs_now = refs.join(grown, "ref", "left").select("ref", "cluster_id", F.greatest("reach", F.coalesce(F.col("far") + G.EPS, F.lit(0.0))).alias("reach"))
        cand = admitted.select(F.col("vec_id").alias("ref"), "cluster_id").join(placed.select("cluster_id", F.col("vec_id").alias("b")), "cluster_id").join(near.select(F.col("a").alias("ref"), "b", "angle"), ["ref", "b"], "left")
        cand = cand.groupBy("ref", "cluster_id").agg(F.max(F.coalesce("angle", F.lit(math.pi))).alias("reach"))
        cand = cand.groupBy("cluster_id").agg(F.min_by(F.struct("ref", "reach"), F.struct("reach", "ref")).alias("c")).select("cluster_id", "c.*").where(F.col("reach") <= theta)
        held = cand.join(refs_now.select("cluster_id", F.col("ref").alias("b"), F.col("reach").alias("r")), "cluster_id").join(near.select(F.col("a").alias("ref"), "b", "angle"), ["ref", "b"])
        inside = held.where(F.col("angle") <= F.col("reach") - F.col("r")).select("ref").distinct()
        promoted = cand.join(inside, "ref", "left_anti").select("ref", "cluster_id", (F.col("reach") + G.EPS).alias("reach"))
        refs = cut_lineage(refs_now.unionByName(promoted).unionByName(opened.select(F.col("vec_id").alias("ref"), "cluster_id", F.lit(0.0).alias("reach"))))
        pending = cut_lineage(pending.join(placed.select("vec_id"), "vec_id", "left_anti"))
        before_round, left = left, pending.count()
        if left == before_round:
            raise RuntimeError(f"round {rounds} placed none of {left} vectors")
    out = placed.select(F.lit(0).cast("long").alias("shard"), F.lit(0).cast("long").alias("window_id"), "vec_id", "cluster_id", "via", "angle", F.lit(None).cast("double").alias("ms"))
    return out.select("*", *(F.lit(None).cast("long").alias(c) for c in schema.COUNTERS))

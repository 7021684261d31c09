"""Nearest-reference and largest-angle search as joins on ring/sector cells."""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyspark.sql.functions as F
from pyspark.sql import Column, DataFrame, Window

from anglestream.functions import geometry as G
from anglestream.operators import vectors as V
from anglestream.plans.components import cut_lineage

BOUNDS = ("sound", "printed", "none")


def exact_angles(pairs: DataFrame, entries: DataFrame) -> DataFrame:
    """(a, b, angle) of given pairs; no common dimension is a right angle."""
    xa, xb = entries.select(F.col("vec_id").alias("a"), "dim_id", F.col("x").alias("xa")), entries.select(F.col("vec_id").alias("b"), "dim_id", F.col("x").alias("xb"))
    dot = pairs.join(xa, "a").join(xb, ["b", "dim_id"]).groupBy("a", "b").agg(F.sum(F.col("xa") * F.col("xb")).alias("dot"))
    out = V.with_norms(pairs.join(dot, ["a", "b"], "left"), entries, entries)
    return out.select("a", "b", G.angle(F.coalesce("dot", F.lit(0.0)), F.col("na"), F.col("nb")).alias("angle"))


def cell_directory(indexed: DataFrame) -> DataFrame:
    return indexed.groupBy("ring", "sector").agg(F.count("*").alias("n"))


def _low(bounds: str, tau: int, span: float) -> Column:
    """Lower bound on the angle from (alpha, gamma) to the cell (r, s). The printed one takes the least of 0 and a distance of rings: it is never over 0."""
    return G.lower_bound(F.col("alpha"), F.col("gamma"), F.col("r"), F.col("s"), tau, tau, span) if bounds == "sound" else F.lit(0.0)


def _seeds(queries: DataFrame, at: DataFrame, entries: DataFrame, tau: int) -> DataFrame:
    """(a, ub): a first distance for every query: to the references of its own cell or, where that is empty, to one of the nearest ring that has any.

    Rings are at most ``tau``, so the table of the nearest ring of each is small whatever the data."""
    own = queries.join(at, ["ring", "sector"]).select(F.col("vec_id").alias("a"), F.col("ref_id").alias("b"))
    sample = at.groupBy(F.col("ring").alias("held")).agg(F.min("ref_id").alias("b"))
    every = entries.sparkSession.range(tau).select(F.col("id").cast("int").alias("ring"))
    nearest = every.crossJoin(F.broadcast(sample)).groupBy("ring").agg(F.min_by("b", F.struct(F.abs(F.col("held") - F.col("ring")), "held")).alias("b"))
    rest = queries.join(own.select(F.col("a").alias("vec_id")).distinct(), "vec_id", "left_anti").join(F.broadcast(nearest), "ring").select(F.col("vec_id").alias("a"), "b")
    return exact_angles(own.unionByName(rest), entries).groupBy("a").agg(F.min("angle").alias("ub"))


def opened_cells(entries: DataFrame, indexed: DataFrame, refs: DataFrame, tau: int, bounds: str = "sound", span: float = math.pi / 2) -> tuple[DataFrame, DataFrame]:
    """(cells that must be opened (a, ring, sector), references by cell). Cells that can hold something nearer than the first distance: rings within it
    by their numbers, of those the cells under their bound; the directory goes by ring, at most ``tau`` rows of at most ``tau`` sectors."""
    if bounds not in BOUNDS:
        raise ValueError(f"bounds is one of {BOUNDS}")
    indexed = cut_lineage(indexed)
    at = cut_lineage(indexed.join(refs.select(F.col("ref_id").alias("vec_id")).distinct(), "vec_id").select(F.col("vec_id").alias("ref_id"), "ring", "sector"))
    queries = indexed.select("vec_id", "alpha", "gamma", "ring", "sector")
    rings = at.groupBy(F.col("ring").alias("r")).agg(F.collect_set("sector").alias("sectors"))
    if bounds == "sound":
        known = queries.withColumnRenamed("vec_id", "a").drop("ring", "sector").join(_seeds(queries, at, entries, tau), "a")
        width = F.lit(span / tau)
        first, last = F.greatest(F.lit(0), F.floor((F.col("alpha") - F.col("ub")) / width) - 1), F.least(F.lit(tau - 1), F.floor((F.col("alpha") + F.col("ub")) / width) + 1)
        near = known.withColumn("r", F.explode(F.sequence(first.cast("int"), last.cast("int"))))
    else:
        known = queries.withColumnRenamed("vec_id", "a").drop("ring", "sector").withColumn("ub", F.lit(math.pi))
        near = known.withColumn("r", F.explode(F.sequence(F.lit(0), F.lit(tau - 1))))
    wide = near.join(F.broadcast(rings), "r").withColumn("s", F.explode("sectors"))
    return cut_lineage(wide.where(_low(bounds, tau, span) <= F.col("ub")).select("a", F.col("r").alias("ring"), F.col("s").alias("sector"))), at


def nearest_reference(entries: DataFrame, indexed: DataFrame, refs: DataFrame, tau: int, bounds: str = "sound", span: float = math.pi / 2, k: int = 1) -> DataFrame:
    """(vec_id, ref_id, angle) for every indexed vector, with ``place`` from 1 on if k > 1. refs: (ref_id), vectors of the same snapshot; span: that of the index.

    Vectors of up to ``DENSE`` dimensions meet in blocks (``_nearest_by_blocks``), so neither cells nor pairs are rows. For k over 1 the first distance is no bound on the k-th, so cells are opened up to the k-th of the references found so far, in two steps."""
    if k == 1 and bounds == "sound" and entries.agg(F.count_distinct("dim_id")).first()[0] <= DENSE:
        return _nearest_by_blocks(entries, indexed, refs, tau, span)
    cells, at = opened_cells(entries, indexed, refs, tau, bounds if k == 1 else "none", span)
    found = exact_angles(cells.join(at, ["ring", "sector"]).select("a", F.col("ref_id").alias("b")), entries)
    order = (F.round("angle", 9), F.col("b"))
    if k == 1:
        best = found.groupBy(F.col("a").alias("vec_id")).agg(F.min_by(F.struct("b", "angle"), F.struct(*order)).alias("m"))
        return best.select("vec_id", F.col("m.b").alias("ref_id"), F.col("m.angle").alias("angle"))
    placed = found.withColumn("place", F.row_number().over(Window.partitionBy("a").orderBy(*order))).where(F.col("place") <= k)
    return placed.select(F.col("a").alias("vec_id"), F.col("b").alias("ref_id"), "angle", "place")


#: dimensions of vectors that are made dense, queries of a block, angles that a task has at a time
DENSE, BLOCK, STRIP = 1024, 8000, 1 << 21


def _nearest_by_blocks(entries: DataFrame, indexed: DataFrame, refs: DataFrame, tau: int, span: float) -> DataFrame:
    """(vec_id, ref_id, angle). Queries of a ring are dealt into blocks; a reference goes to each block that has a query within whose first distance its ring lies. The
    first distance is that to a reference of the query's cell or, where that is empty, of the nearest ring that has any."""
    indexed = cut_lineage(indexed.select("vec_id", "alpha", "ring", "sector"))
    at = cut_lineage(indexed.join(refs.select(F.col("ref_id").alias("vec_id")).distinct(), "vec_id").select(F.col("vec_id").alias("ref_id"), "ring", "sector"))
    own = at.groupBy("ring", "sector").agg(F.min("ref_id").alias("own"))
    sample = at.groupBy(F.col("ring").alias("held")).agg(F.min("ref_id").alias("b"))
    every = entries.sparkSession.range(tau).select(F.col("id").cast("int").alias("ring"))
    nearest = every.crossJoin(F.broadcast(sample)).groupBy("ring").agg(F.min_by("b", F.struct(F.abs(F.col("held") - F.col("ring")), "held")).alias("b"))
    first = indexed.join(own, ["ring", "sector"], "left").join(F.broadcast(nearest), "ring").select(F.col("vec_id").alias("a"), F.coalesce("own", "b").alias("b"))
    known = exact_angles(first, entries).select(F.col("a").alias("vec_id"), F.col("angle").alias("ub"))
    parts = indexed.groupBy("ring").agg(F.ceil(F.count("*") / BLOCK).alias("parts"))
    dealt = indexed.join(F.broadcast(parts), "ring").withColumn("part", F.pmod(F.xxhash64("vec_id"), "parts").cast("int")).join(known, "vec_id")
    dealt = cut_lineage(dealt.select("ring", "part", "vec_id", "alpha", "ub"))
    width = F.lit(span / tau)
    reach = dealt.groupBy("ring", "part").agg((F.floor(F.min(F.col("alpha") - F.col("ub")) / width) - 1).alias("low"), (F.floor(F.max(F.col("alpha") + F.col("ub")) / width) + 1).alias("high"))
    packed = cut_lineage(V.pack(entries).select("vec_id", F.col("feats.dim_id").cast("array<string>").alias("dims"), F.col("feats.x").cast("array<double>").alias("xs")))
    queries = dealt.select("ring", "part", "vec_id").join(packed, "vec_id")
    # a block is some thousand queries: a bounded side
    sent = at.select("ref_id", F.col("ring").alias("own_ring")).join(F.broadcast(reach), F.col("own_ring").between(F.col("low"), F.col("high")))
    sent = sent.select("ring", "part", F.col("ref_id").alias("vec_id")).join(packed, "vec_id")

    def met(left: pa.Table, right: pa.Table) -> pa.Table:
        both = pa.concat_tables([left.select(["vec_id", "dims", "xs"]), right.select(["vec_id", "dims", "xs"])])
        ids, names = both.column("vec_id").to_numpy(), both.column("dims").combine_chunks().flatten().dictionary_encode()
        wide = np.zeros((len(ids), len(names.dictionary)))
        wide[np.repeat(np.arange(len(ids)), pc.list_value_length(both.column("dims")).to_numpy()), names.indices.to_numpy()] = both.column("xs").combine_chunks().flatten().to_numpy()
        n, norm2 = left.num_rows, (wide * wide).sum(1)
        order = n + np.argsort(ids[n:], kind="stable")
        place, least = np.zeros(n, np.int64), np.zeros(n)
        step = max(1, STRIP // max(1, len(order)))
        for k in range(0, n if len(order) else 0, step):
            dot = wide[k : min(n, k + step)] @ wide[order].T
            square = norm2[k : k + len(dot), None] * norm2[None, order]
            angle = np.where((dot > 0) & (dot * dot == square), 0.0, np.arccos(np.clip(dot / np.sqrt(square), -1.0, 1.0)))
            best = np.argmin(np.round(angle, 9), axis=1)
            place[k : k + len(dot)], least[k : k + len(dot)] = order[best], angle[np.arange(len(dot)), best]
        some = n if len(order) else 0
        return pa.table({"vec_id": ids[:some], "ref_id": ids[place[:some]], "angle": least[:some]})

    return queries.groupBy("ring", "part").cogroup(sent.groupBy("ring", "part")).applyInArrow(met, "vec_id long, ref_id long, angle double")


def work(entries: DataFrame, indexed: DataFrame, refs: DataFrame, tau: int, span: float = math.pi / 2) -> DataFrame:
    """(bounds, queries, cells, comparisons): what each kind of bound leaves to be opened and compared."""
    out = None
    for bounds in BOUNDS:
        cells, at = opened_cells(entries, indexed, refs, tau, bounds, span)
        sizes = at.groupBy("ring", "sector").agg(F.count("*").alias("n"))
        one = cells.join(sizes, ["ring", "sector"]).agg(F.count_distinct("a").alias("queries"), F.count("*").alias("cells"), F.sum("n").alias("comparisons")).select(F.lit(bounds).alias("bounds"), "*")
        out = one if out is None else out.unionByName(one)
    return out


def printed_upper(tau: int, theta: float, span: float) -> Column:
    """The bound as printed: from differences of bucket numbers, with rings of theta / tau. Not an upper bound: only for measuring how often it fails."""
    ring, sector = G.ring(F.col("alpha"), tau, span), G.sector(F.col("gamma"), tau)
    beta = F.least(F.abs(F.col("r") - ring) * F.lit(theta / tau), F.lit(math.pi))
    phi = F.abs(F.col("s") - sector) * F.lit(math.pi / tau)
    return F.when(phi >= math.pi / 2, G.angle_from_polar(F.col("alpha"), beta, phi)).otherwise(F.col("alpha") + beta)


def max_angle(entries: DataFrame, indexed: DataFrame, assignment: DataFrame, tau: int, mode: str = "exact", span: float = math.pi / 2, theta: float = math.pi / 2) -> DataFrame:
    """(vec_id, reach): largest angle from each vector to the members of its cluster.

    ceiling: the largest upper bound of the cluster's cells, without comparing vectors. exact: cells in
    order of their bounds; those under what the top cell gives are not opened. printed: the same with the printed bound, which can miss the largest."""
    if mode not in ("exact", "ceiling", "printed"):
        raise ValueError("mode is exact, ceiling or printed")
    at = cut_lineage(indexed.join(assignment.select("vec_id", "cluster_id"), "vec_id"))
    cells = at.groupBy("cluster_id", F.col("ring").alias("r"), F.col("sector").alias("s")).agg(F.count("*").alias("n"))
    bound = printed_upper(tau, theta, span) if mode == "printed" else G.upper_bound(F.col("alpha"), F.col("gamma"), F.col("r"), F.col("s"), tau, tau, span)
    wide = at.select("vec_id", "cluster_id", "alpha", "gamma").join(cells, "cluster_id").withColumn("bound", bound)
    if mode == "ceiling":
        return wide.groupBy("vec_id").agg(F.max("bound").alias("reach"))
    members = at.select("cluster_id", F.col("ring").alias("r"), F.col("sector").alias("s"), F.col("vec_id").alias("b"))
    wide = cut_lineage(wide)
    top = wide.groupBy("vec_id", "cluster_id").agg(F.max_by(F.struct("r", "s"), F.struct("bound", "r", "s")).alias("t")).select("vec_id", "cluster_id", "t.*")
    probe = cut_lineage(exact_angles(top.join(members, ["cluster_id", "r", "s"]).select(F.col("vec_id").alias("a"), "b"), entries).groupBy("a").agg(F.max("angle").alias("lb")))
    rest = wide.join(probe.withColumnRenamed("a", "vec_id"), "vec_id").where("bound > lb").join(members, ["cluster_id", "r", "s"]).select(F.col("vec_id").alias("a"), "b")
    found = exact_angles(rest, entries).groupBy("a").agg(F.max("angle").alias("m"))
    return probe.join(found, "a", "left").select(F.col("a").alias("vec_id"), F.greatest("lb", F.coalesce("m", F.lit(0.0))).alias("reach"))

"""Best member reference and smallest enclosing cone of each cluster."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyspark.sql.functions as F
from pyspark.sql import DataFrame

from anglestream.operators import vectors as V
from anglestream.operators.quality import CLUSTER, _members
from anglestream.plans.components import cut_lineage


#: how much rounding can change an angle of ``farthest``, so members that near to the best are told apart by their exact angles
NEAR = 1e-7


def best_member_reference(entries: DataFrame, assignment: DataFrame) -> DataFrame:
    """(cluster_id, ref_id, radius): the member whose largest angle to the others is least; ties to the smaller id. A member that shares no dimension with
    some other is at a right angle to it. Members alike are as far from the others, so the first of them stands for all.

    Members meet inside clusters only, as dense blocks that keep the farthest one of each. The exact angles of those that may be the best decide."""
    members = cut_lineage(V.classes(_members(entries, assignment), CLUSTER)[0])
    ids = members.select(*CLUSTER, "vec_id").distinct()
    far = cut_lineage(V.farthest(members, CLUSTER).withColumn("about", F.acos("cosine")))
    best = far.groupBy(*CLUSTER).agg(F.min("about").alias("least"))
    # of members as far the one with the smallest id can win
    tied = far.join(best, list(CLUSTER)).where(F.col("about") <= F.col("least") + NEAR).groupBy(*CLUSTER, "cosine").agg(F.min(F.struct("vec_id", "other")).alias("m"))
    tied = cut_lineage(tied.select(*CLUSTER, "m.vec_id", "m.other"))
    both = tied.select(*CLUSTER, "vec_id").unionByName(tied.select(*CLUSTER, F.col("other").alias("vec_id"))).distinct()
    pairs = V.pair_angles(members.join(both, [*CLUSTER, "vec_id"], "left_semi"), CLUSTER).select(*CLUSTER, "a", "b", "angle")
    met = tied.withColumns({"a": F.least("vec_id", "other"), "b": F.greatest("vec_id", "other")}).join(pairs, [*CLUSTER, "a", "b"], "left")
    every = ids.join(best, list(CLUSTER), "left_anti").withColumn("far", F.lit(0.0)).unionByName(met.select(*CLUSTER, "vec_id", F.coalesce("angle", F.lit(math.pi / 2)).alias("far")))
    return every.groupBy(*CLUSTER).agg(F.min_by(F.struct("vec_id", "far"), F.struct(F.round("far", 9), "vec_id")).alias("m")).select("cluster_id", F.col("m.vec_id").alias("ref_id"), F.col("m.far").alias("radius"))


def enclosing_apex(unit: np.ndarray, rounds: int = 2000, exact_dims: int = 4, seed: int = 1, tol: float = 1e-12) -> tuple[np.ndarray, float]:
    """(apex, aperture) of unit rows: the narrowest cone that holds them, if they lie in an open half-space.

    The cone of unit rows is that of the smallest ball around them: its centre gives the apex. In few dimensions it is exact, by support sets that grow in
    random order; else by moving towards the farthest row with shrinking steps, which comes within any factor of the optimum."""
    unit = np.unique(unit.round(12), axis=0)
    unit = unit / np.linalg.norm(unit, axis=1)[:, None]
    if unit.shape[1] <= exact_dims:
        centre = _ball(unit[np.random.default_rng(seed).permutation(len(unit))], tol)
        norm = np.linalg.norm(centre)
        apex = centre / norm if norm > tol else unit[0]
    else:
        apex = unit.mean(0)
        apex /= np.linalg.norm(apex) or 1.0
        best, best_cos = apex, (unit @ apex).min()
        for i in range(rounds):
            far = unit[np.argmin(unit @ apex)]
            apex = apex + (far - apex) / (i + 2)
            apex /= np.linalg.norm(apex)
            if (c := (unit @ apex).min()) > best_cos:
                best, best_cos = apex, c
        apex = best
    return apex, float(np.arccos(np.clip((unit @ apex).min(), -1, 1)))


def _around(support: np.ndarray) -> tuple[np.ndarray, float]:
    """Centre and squared radius of the smallest ball with all support rows on its boundary: the centre is in their affine hull."""
    if not len(support):
        return np.zeros(0), -1.0
    rest = support[1:] - support[0]
    if not len(rest):
        return support[0], 0.0
    move = np.linalg.lstsq(rest, (rest * rest).sum(1) / 2, rcond=None)[0]
    return support[0] + move, float(move @ move)


def _ball(rows: np.ndarray, tol: float) -> np.ndarray:
    """Centre of the smallest ball around rows. A row outside the ball of those before it is on the boundary of theirs together, so it joins the
    support and the rows before are gone through again; a support has at most one row more than there are dimensions."""
    limit = rows.shape[1] + 1

    def grow(upto: int, support: list[int]) -> tuple[np.ndarray, float]:
        centre, r2 = _around(rows[support])
        if len(support) == limit:
            return centre, r2
        for i in range(upto):
            if r2 < 0 or float(((rows[i] - centre) ** 2).sum()) > r2 + tol:
                if i not in support:
                    centre, r2 = grow(i, [*support, i])
        return centre, r2

    return grow(len(rows), [])[0]


def enclosing_cone(entries: DataFrame, assignment: DataFrame, seed: int = 1, rounds: int = 2000, exact_dims: int = 4) -> DataFrame:
    """(cluster_id, n, aperture). A group is one cluster of a snapshot, in one task: for clusters whose dense rows fit there."""

    def run(key: tuple, frame: pd.DataFrame) -> pd.DataFrame:
        table = frame.pivot_table(index="vec_id", columns="dim_id", values="x", fill_value=0.0).to_numpy()
        table = table / np.linalg.norm(table, axis=1)[:, None]
        return pd.DataFrame({"cluster_id": [int(key[0])], "n": [len(table)], "aperture": [enclosing_apex(table, rounds, exact_dims, seed)[1]]})

    return entries.join(assignment.select("vec_id", "cluster_id"), "vec_id").groupBy("cluster_id").applyInPandas(run, "cluster_id long, n long, aperture double")

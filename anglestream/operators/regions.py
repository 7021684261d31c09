"""Safe regions: reach and slack of references, coverage and promotion."""

from __future__ import annotations

import math

import pyspark.sql.functions as F
from pyspark.sql import DataFrame

from anglestream.functions import geometry as G
from anglestream.operators import search
from anglestream.operators import vectors as V


def reach_table(entries: DataFrame, refs: DataFrame, assignment: DataFrame, theta: float) -> DataFrame:
    """(ref_id, cluster_id, reach, slack); refs: (ref_id, cluster_id), vectors of the snapshot."""
    pairs = refs.join(assignment.select("vec_id", "cluster_id"), "cluster_id").select(F.col("ref_id").alias("a"), F.col("vec_id").alias("b"))
    reach = search.exact_angles(pairs, entries).groupBy(F.col("a").alias("ref_id")).agg(F.max("angle").alias("reach"))
    return refs.join(reach, "ref_id").withColumn("slack", G.slack(F.col("reach"), theta))


def update_reach(refs: DataFrame, admitted: DataFrame, entries: DataFrame) -> DataFrame:
    """Reaches after admissions (vec_id, cluster_id)."""
    pairs = refs.join(admitted, "cluster_id").select(F.col("ref_id").alias("a"), F.col("vec_id").alias("b"))
    far = search.exact_angles(pairs, entries).groupBy(F.col("a").alias("ref_id")).agg(F.max("angle").alias("far"))
    return refs.join(far, "ref_id", "left").withColumn("reach", F.greatest("reach", F.coalesce("far", F.lit(0.0)))).drop("far")


def hits(entries: DataFrame, refs: DataFrame) -> DataFrame:
    """(vec_id, ref_id, angle) of vectors inside the safe region of a reference; refs: ref_id, slack (under a right angle).

    By the inverted index, so only pairs with a common dimension are formed; others are at a right angle, which no slack covers."""
    own = entries.join(refs.select(F.col("ref_id").alias("vec_id")).distinct(), "vec_id", "left_semi")
    found = V.with_norms(V.dots(entries, own), entries, own).withColumnsRenamed({"a": "vec_id", "b": "ref_id"}).join(refs.select("ref_id", "slack"), "ref_id")
    angle = G.angle(F.col("dot"), F.col("na"), F.col("nb"))
    return found.select("vec_id", "ref_id", angle.alias("angle"), "slack").where(G.covers(F.col("angle"), F.col("slack")))


def promotion(entries: DataFrame, candidates: DataFrame, refs: DataFrame) -> DataFrame:
    """(vec_id, n_inside, overlap, promoted) of candidates (vec_id, cluster_id, slack_new) against the references of their cluster."""
    pairs = candidates.join(refs.select("ref_id", "cluster_id", "slack"), "cluster_id").where("vec_id <> ref_id")
    found = search.exact_angles(pairs.select(F.col("vec_id").alias("a"), F.col("ref_id").alias("b")), entries)
    both = pairs.join(found, (F.col("vec_id") == F.col("a")) & (F.col("ref_id") == F.col("b")))
    case = G.promotion_case(F.col("angle"), F.col("slack"), F.col("slack_new"))
    by = both.withColumn("case", case).groupBy("vec_id", "slack_new").agg(F.count_if(F.col("case") == "inside").alias("n_inside"), F.coalesce(F.sum(F.when(F.col("case") == "partial", F.col("slack") + F.col("slack_new") - F.col("angle"))), F.lit(0.0)).alias("overlap"))
    return by.select("vec_id", "n_inside", "overlap", ((F.col("n_inside") == 0) & (F.col("overlap") <= F.col("slack_new"))).alias("promoted"))


def acceptance_model(refs: DataFrame, entries: DataFrame | None = None, assignment: DataFrame | None = None) -> DataFrame:
    """refs, and the modelled probability 2 * slack / pi that a reference accepts, averaged. With entries and an assignment also the measured one: the
    share of (reference, vector) pairs, over all vectors that are not the reference itself, in which it does."""
    out = refs.agg(F.count("*").alias("refs"), F.avg(F.least(F.lit(1.0), 2 * F.col("slack") / math.pi)).alias("modelled"))
    if entries is None:
        return out
    n = entries.agg(F.count_distinct("vec_id").alias("vectors"))
    inside = hits(entries, refs).where("vec_id <> ref_id").agg(F.count("*").alias("accepted"))
    # three rows of one line each
    return out.crossJoin(n).crossJoin(inside).select("refs", "modelled", F.try_divide(F.col("accepted"), F.col("refs") * (F.col("vectors") - 1)).alias("measured"))

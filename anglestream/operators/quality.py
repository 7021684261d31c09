"""Validity of a clustering, quality scores in linear form, and features of clusters over time."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame
from pyspark.sql import types as T

from anglestream.operators import vectors as V
from anglestream.plans.components import cut_lineage


def _scoped(df: DataFrame) -> DataFrame:
    """With a window_id, whatever it had."""
    return df if "window_id" in df.columns else df.withColumn("window_id", F.lit(0).cast("long"))


def _members(entries: DataFrame, assignment: DataFrame) -> DataFrame:
    """(window_id, cluster_id, vec_id, dim_id, x) of the assigned vectors."""
    a = _scoped(assignment).select("window_id", "vec_id", "cluster_id")
    return _scoped(entries).select("window_id", "vec_id", "dim_id", "x").join(a, ["window_id", "vec_id"]).select("window_id", "cluster_id", "vec_id", "dim_id", "x")


CLUSTER = ("window_id", "cluster_id")


def _unscoped(df: DataFrame, *given: DataFrame) -> DataFrame:
    return df if all("window_id" in g.columns for g in given) else df.drop("window_id")


def _classes(entries: DataFrame, assignment: DataFrame) -> DataFrame:
    """(window_id, cluster_id, vec_id, times, dims, xs): members of a cluster with the same entries as one row, by the smallest of them, and how many they are."""
    a = _scoped(assignment).select("window_id", "vec_id", "cluster_id")
    own = _scoped(entries).groupBy("window_id", "vec_id").agg(F.sort_array(F.collect_list(F.struct("dim_id", F.col("x").cast("double").alias("x")))).alias("f"))
    found = own.join(a, ["window_id", "vec_id"]).groupBy(*CLUSTER, "f").agg(F.min("vec_id").alias("vec_id"), F.count("*").alias("times"))
    return cut_lineage(found.select(*CLUSTER, "vec_id", "times", F.col("f.dim_id").alias("dims"), F.col("f.x").alias("xs")))


def _unit(classes: DataFrame) -> DataFrame:
    """(window_id, cluster_id, vec_id, times, dim_id, x): entries of the unit vector of each class."""
    length = F.sqrt(F.aggregate("xs", F.lit(0.0), lambda s, x: s + x * x)).alias("length")
    rows = classes.select(*CLUSTER, "vec_id", "times", length, F.explode(F.arrays_zip("dims", "xs")).alias("f"))
    return rows.select(*CLUSTER, "vec_id", "times", F.col("f.dims").alias("dim_id"), (F.col("f.xs") / F.col("length")).alias("x"))


def certificate(members: DataFrame, theta: float) -> DataFrame:
    """(window_id, cluster_id) of clusters proven valid without pairs: all members are within theta / 2 of their mean direction."""
    return _proven(V.unit(members).withColumn("times", F.lit(1)), theta)


def _proven(u: DataFrame, theta: float) -> DataFrame:
    """The same of unit vectors, each of which counts ``times``."""
    sums = u.groupBy(*CLUSTER, "dim_id").agg(F.sum(F.col("x") * F.col("times")).alias("s"))
    length = sums.groupBy(*CLUSTER).agg(F.sqrt(F.sum(F.col("s") * F.col("s"))).alias("length"))
    to_mean = u.join(sums, [*CLUSTER, "dim_id"]).groupBy(*CLUSTER, "vec_id").agg(F.sum(F.col("x") * F.col("s")).alias("dot"))
    least = to_mean.groupBy(*CLUSTER).agg(F.min("dot").alias("least")).join(length, list(CLUSTER))
    return least.where(F.col("least") >= F.lit(math.cos(theta / 2)) * F.col("length")).select(*CLUSTER)


def violations(entries: DataFrame, assignment: DataFrame, theta: float) -> DataFrame:
    """(window_id if given, cluster_id, n, pairs_over): pairs of members over theta.

    Only clusters without a certificate are compared, and only inside themselves, as dense blocks: compatible pairs are counted, the others follow. Members
    alike are held against the others once, and count as often as they are."""
    classes = _classes(entries, assignment)
    sizes = _scoped(assignment).groupBy(*CLUSTER).agg(F.count("*").alias("n"))
    proven = cut_lineage(_proven(cut_lineage(_unit(classes)), theta))
    good = V.compatible_counts(classes.join(proven, list(CLUSTER), "left_anti"), theta + 1e-9, CLUSTER)
    found = sizes.join(proven.withColumn("proven", F.lit(True)), list(CLUSTER), "left").join(good, list(CLUSTER), "left")
    over = F.when(F.col("proven"), F.lit(0)).otherwise(F.col("n") * (F.col("n") - 1) / 2 - F.coalesce("good", F.lit(0))).cast("long")
    return _unscoped(found.select(*CLUSTER, "n", over.alias("pairs_over")), entries, assignment)


def diameter(entries: DataFrame, assignment: DataFrame) -> DataFrame:
    """(window_id if given, cluster_id, diameter): largest angle of two members; a right angle where some pair has no common dimension, 0 for a cluster of one."""
    members = _members(entries, assignment)
    sizes = _scoped(assignment).groupBy(*CLUSTER).agg(F.count("*").alias("n"))
    pairs = V.pair_angles(members, CLUSTER).groupBy(*CLUSTER).agg(F.max("angle").alias("far"), F.count("*").alias("met"))
    found = sizes.join(pairs, list(CLUSTER), "left")
    met = F.coalesce("met", F.lit(0))
    apart = F.when(met < F.col("n") * (F.col("n") - 1) / 2, F.lit(math.pi / 2)).otherwise(F.lit(0.0))
    return _unscoped(found.select(*CLUSTER, F.greatest(apart, F.coalesce("far", F.lit(0.0))).alias("diameter")), entries, assignment)


def cluster_sums(entries: DataFrame, assignment: DataFrame) -> DataFrame:
    found = V.unit(_members(entries, assignment)).groupBy(*CLUSTER, "dim_id").agg(F.sum("x").alias("s"))
    return _unscoped(found, entries, assignment)


def scores(entries: DataFrame, assignment: DataFrame, form: str = "pairs") -> DataFrame:
    """A row for each window (one row if none is given): silhouette, intra_sim, inter_sim (cosine), clusters, vectors. From sums of unit vectors, no pairs are formed.

    inter_sim: mean cosine of pairs of different clusters, or of the clusters' mean directions (form centroids)."""
    if form not in ("pairs", "centroids"):
        raise ValueError("form is pairs or centroids")
    w = "window_id"
    assignment = cut_lineage(assignment)
    u = cut_lineage(_unit(_classes(entries, assignment)))
    sums = cut_lineage(u.groupBy(*CLUSTER, "dim_id").agg(F.sum(F.col("x") * F.col("times")).alias("s")))
    n = _scoped(assignment).groupBy(*CLUSTER).agg(F.count("*").alias("n"))
    length = sums.groupBy(*CLUSTER).agg(F.sum(F.col("s") * F.col("s")).alias("len2")).join(n, list(CLUSTER))
    intra = length.groupBy(w).agg(F.avg(F.when(F.col("n") > 1, (F.col("len2") - F.col("n")) / (F.col("n") * (F.col("n") - 1)))).alias("intra_sim"), F.count("*").alias("clusters"))
    if form == "pairs":
        whole = sums.groupBy(w, "dim_id").agg(F.sum("s").alias("s")).groupBy(w).agg(F.sum(F.col("s") * F.col("s")).alias("all2"))
        parts = length.groupBy(w).agg(F.sum("len2").alias("own2"), F.sum("n").alias("total"), F.sum(F.col("n") * F.col("n")).alias("sq"))
        inter = whole.join(parts, w).select(w, (F.try_divide(F.col("all2") - F.col("own2"), F.col("total") * F.col("total") - F.col("sq"))).alias("inter_sim"))
    else:
        unit_sums = sums.join(length, list(CLUSTER)).select(*CLUSTER, "dim_id", (F.col("s") / F.sqrt("len2")).alias("s"))
        whole = unit_sums.groupBy(w, "dim_id").agg(F.sum("s").alias("s")).groupBy(w).agg(F.sum(F.col("s") * F.col("s")).alias("all2"))
        inter = whole.join(length.groupBy(w).agg(F.count("*").alias("k")), w).select(w, F.try_divide(F.col("all2") - F.col("k"), F.col("k") * (F.col("k") - 1)).alias("inter_sim"))
    times = u.select(*CLUSTER, "vec_id", "times").distinct()
    shape = _silhouettes(u, sums, n).join(times, [*CLUSTER, "vec_id"]).groupBy(w).agg((F.sum(F.col("silhouette") * F.col("times")) / F.sum("times")).alias("silhouette"), F.sum("times").alias("vectors"))
    return _unscoped(shape.join(intra, w).join(inter, w).select(w, "silhouette", "intra_sim", "inter_sim", "clusters", "vectors"), entries, assignment)


def silhouette(entries: DataFrame, assignment: DataFrame) -> DataFrame:
    """(window_id if given, vec_id, silhouette) in cosine distance; 0 for a cluster of one. A cluster without a common dimension is at distance 1; so is
    the next cluster if there is only one. Members alike are held against the clusters once."""
    members = _members(entries, assignment)
    reps = cut_lineage(V.alike(members, CLUSTER))
    times = reps.groupBy(*CLUSTER, F.col("rep").alias("vec_id")).agg(F.count("*").alias("times"))
    u = cut_lineage(V.unit(members.join(times, [*CLUSTER, "vec_id"], "left_semi")).join(times, [*CLUSTER, "vec_id"]))
    sums = u.groupBy(*CLUSTER, "dim_id").agg(F.sum(F.col("x") * F.col("times")).alias("s"))
    n = _scoped(assignment).groupBy(*CLUSTER).agg(F.count("*").alias("n"))
    found = _silhouettes(u, sums, n).withColumnRenamed("vec_id", "rep")
    return _unscoped(reps.join(found, [*CLUSTER, "rep"]).select("window_id", "vec_id", "silhouette"), entries, assignment)


def _silhouettes(u: DataFrame, sums: DataFrame, n: DataFrame) -> DataFrame:
    """(window_id, cluster_id, vec_id, silhouette) of classes of members alike, from their unit vectors, the clusters' sums of them and sizes. Blocks of
    classes meet blocks of clusters as dense matrices in tasks, so no class and cluster are a row."""
    w = "window_id"
    feats = F.sort_array(F.collect_list(F.struct("dim_id", F.col("x").cast("double").alias("x")))).alias("f")
    lists = (F.col("f.dim_id").alias("dims"), F.col("f.x").alias("xs"))
    points = cut_lineage(u.groupBy(*CLUSTER, "vec_id").agg(feats).select(w, "vec_id", F.col("cluster_id").alias("own"), F.lit(0).cast("long").alias("n"), *lists))
    centres = sums.withColumnRenamed("s", "x").groupBy(*CLUSTER).agg(feats).join(n.withColumn("n", F.col("n").cast("long")), list(CLUSTER))
    centres = cut_lineage(centres.select(w, F.col("cluster_id").alias("vec_id"), F.col("cluster_id").alias("own"), "n", *lists))
    kind = T.StructType([points.schema["vec_id"], points.schema["own"], *(T.StructField(c, T.DoubleType()) for c in ("size", "a", "b"))])

    def work(strips) -> Iterator[pa.RecordBatch]:
        for left, right, dots, _ in strips:
            size = right["n"].astype(float)
            row, at = np.nonzero(left["own"][:, None] == right["own"][None])
            mine, a = np.full(len(dots), np.nan), np.full(len(dots), np.nan)
            mine[row], a[row] = size[at], 1 - (dots[row, at] - 1) / np.where(size[at] > 1, size[at] - 1, np.nan)
            away = 1 - dots / size
            away[row, at] = np.inf
            b = away.min(1)
            b[np.isinf(b)] = np.nan
            yield pa.RecordBatch.from_arrays([pa.array(left["vec_id"]), pa.array(left["own"]), *(pa.array(c, from_pandas=True) for c in (mine, a, b))], kind.names)

    away = V.meet(points, (w,), work, kind, centres).groupBy(w, "vec_id", "own").agg(F.max("size").alias("size"), F.max("a").alias("a"), F.coalesce(F.min("b"), F.lit(1.0)).alias("b"))
    value = F.when(F.col("size") == 1, F.lit(0.0)).otherwise((F.col("b") - F.col("a")) / F.greatest("a", "b", F.lit(1e-300)))
    return away.select(w, F.col("own").alias("cluster_id"), "vec_id", value.alias("silhouette"))


def agreement(left: DataFrame, right: DataFrame) -> DataFrame:
    """Pair precision, recall and adjusted Rand index of two assignments, from their contingency table."""
    t = left.select("vec_id", F.col("cluster_id").alias("l")).join(right.select("vec_id", F.col("cluster_id").alias("r")), "vec_id").groupBy("l", "r").agg(F.count("*").alias("n"))
    pairs = lambda c: F.sum(F.col(c) * (F.col(c) - 1) / 2)
    both = t.agg(pairs("n").alias("both"), F.sum("n").alias("total"))
    one, two = (t.groupBy(c).agg(F.sum("n").alias("n")).agg(pairs("n").alias(k)) for c, k in (("l", "left_pairs"), ("r", "right_pairs")))
    expected = F.col("left_pairs") * F.col("right_pairs") / (F.col("total") * (F.col("total") - 1) / 2)
    rand = F.try_divide(F.col("both") - expected, (F.col("left_pairs") + F.col("right_pairs")) / 2 - expected)
    return both.crossJoin(one).crossJoin(two).select(F.try_divide("both", "left_pairs").alias("precision"), F.try_divide("both", "right_pairs").alias("recall"), rand.alias("adjusted_rand"))


def features(entries: DataFrame, assignment: DataFrame) -> DataFrame:
    """(window_id if given, cluster_id, n, density): density is the mean cosine of pairs, 1 for a cluster of one."""
    sums = V.unit(_members(entries, assignment)).groupBy(*CLUSTER, "dim_id").agg(F.sum("x").alias("s")).groupBy(*CLUSTER).agg(F.sum(F.col("s") * F.col("s")).alias("len2"))
    n = _scoped(assignment).groupBy(*CLUSTER).agg(F.count("*").alias("n"))
    density = F.when(F.col("n") > 1, (F.col("len2") - F.col("n")) / (F.col("n") * (F.col("n") - 1))).otherwise(F.lit(1.0))
    return _unscoped(n.join(sums, list(CLUSTER)).select(*CLUSTER, "n", density.alias("density")), entries, assignment)


def migration(prev: DataFrame, cur: DataFrame) -> DataFrame:
    """(window_id if given, cluster_id, matched, moved_in): each current cluster with the earlier one it shares most with (of equal ones the smallest);
    moved_in: share of its old members from elsewhere."""
    p, c = _scoped(prev), _scoped(cur)
    t = c.select("window_id", "vec_id", "cluster_id").join(p.select("window_id", "vec_id", F.col("cluster_id").alias("old")), ["window_id", "vec_id"]).groupBy(*CLUSTER, "old").agg(F.count("*").alias("n"))
    return _unscoped(t.groupBy(*CLUSTER).agg(F.max_by("old", F.struct("n", -F.col("old"))).alias("matched"), (1 - F.max("n") / F.sum("n")).alias("moved_in")), prev, cur)


def changes(history: DataFrame) -> DataFrame:
    """(window_id, vec_id, old_cluster, new_cluster): vectors whose cluster differs from that of their last window before; history: (window_id, vec_id, cluster_id)."""
    from pyspark.sql import Window

    w = Window.partitionBy("vec_id").orderBy("window_id")
    before = history.select("window_id", "vec_id", F.lag("cluster_id").over(w).alias("old_cluster"), F.col("cluster_id").alias("new_cluster"), F.row_number().over(w).alias("at"))
    return before.where("at > 1 and old_cluster <> new_cluster").drop("at")


def ranked(assignment: DataFrame) -> DataFrame:
    """(window_id, cluster_id, n, place, dense, share_below, tile, cumulated): clusters of a window by size, in all the ranking functions."""
    from pyspark.sql import Window

    n = _scoped(assignment).groupBy(*CLUSTER).agg(F.count("*").alias("n"))
    w = Window.partitionBy("window_id").orderBy(F.desc("n"))
    return n.select(*CLUSTER, "n", F.rank().over(w).alias("place"), F.dense_rank().over(w).alias("dense"), F.percent_rank().over(w).alias("share_below"), F.ntile(4).over(Window.partitionBy("window_id").orderBy(F.desc("n"), "cluster_id")).alias("tile"), F.cume_dist().over(w).alias("cumulated"))


def stayed(history: DataFrame, step: int) -> tuple[DataFrame, DataFrame]:
    """((window_id, vec_id) live in a window and the one before, those that were live before only), as set operations."""
    now = history.select("window_id", "vec_id").distinct()
    earlier = now.withColumn("window_id", F.col("window_id") + step)
    return now.intersect(earlier), earlier.exceptAll(now)


def matrix(table: DataFrame, methods: list[str], metric: str) -> DataFrame:
    """One row per window, one column per method, of long rows (method, window_id, metric...)."""
    return table.groupBy("window_id").pivot("method", methods).agg(F.first(metric))


def long_form(table: DataFrame, metrics: list[str]) -> DataFrame:
    """(method, window_id, metric, value) of a wide table of scores."""
    return table.select("method", "window_id", *(F.col(m).cast("double").alias(m) for m in metrics)).unpivot(["method", "window_id"], metrics, "metric", "value")


def recommend(entries: DataFrame, assignment: DataFrame, k: int = 3) -> DataFrame:
    """(vec_id, dim_id, score, place): dimensions that a vector lacks, by their sum over its cluster."""
    from pyspark.sql import Window

    u = entries.join(assignment.select("vec_id", "cluster_id"), "vec_id")
    popular = u.groupBy("cluster_id", "dim_id").agg(F.sum("x").alias("score"))
    lacking = assignment.select("vec_id", "cluster_id").join(popular, "cluster_id").join(entries.select("vec_id", "dim_id"), ["vec_id", "dim_id"], "left_anti")
    w = Window.partitionBy("vec_id").orderBy(F.desc("score"), "dim_id")
    return lacking.withColumn("place", F.row_number().over(w)).where(F.col("place") <= k).select("vec_id", "dim_id", "score", "place")


def asof(events: DataFrame, history: DataFrame) -> DataFrame:
    """Events (event_id, vec_id, ts) with the latest cluster_id at their time; history: (vec_id, ts, cluster_id)."""
    from pyspark.sql import Window

    both = events.select("vec_id", "ts", "event_id", F.lit(None).cast("long").alias("cluster_id"), F.lit(1).alias("kind")).unionByName(history.select("vec_id", "ts", F.lit(None).cast("long").alias("event_id"), F.col("cluster_id").cast("long"), F.lit(0).alias("kind")))
    w = Window.partitionBy("vec_id").orderBy("ts", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("cluster_id", F.last("cluster_id", ignorenulls=True).over(w)).where("kind = 1").select("event_id", "vec_id", "ts", "cluster_id")

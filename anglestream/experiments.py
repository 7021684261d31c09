"""The paper's experiments on the given tables: methods by window size, by kind of update, by definition, by table size, under drift.

Times are of the states' own work inside the tasks (ms), summed over shards, so they do not hold Spark's overhead; comparisons are exact counts and
the same on every run. A run is a shard, so all runs of a table go side by side. Data are of the size that the tables have; the sweeps that the paper runs
on generated data up to 100,000 vectors take ``sizes`` here."""

from __future__ import annotations

import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession, Window

from anglestream import oracle as O
from anglestream.operators import cost, quality, windows
from anglestream.plans import engine, rivals, synth
from anglestream.plans.components import cut_lineage
from anglestream.plans.kernel import METHODS

QUERIES: dict = {}
ALL = ("exhaustive", "fixed_ref", "refreshed_ref", "multi_ref_expire", "multi_ref", *rivals.METHODS)
THETA, THETA_RETAIL = O.THETA, O.THETA_RETAIL
DAY = 86400


def experiment(f):
    QUERIES[f.__name__] = f
    return f


def union(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def runs(entries: DataFrame, theta: float, methods=ALL, order: DataFrame | None = None, **options) -> DataFrame:
    """(method, shard, window_id, vec_id, cluster_id, ms, comparisons, hits, inserts): each method over entries with a ``shard`` column, a state per shard."""
    parts = []
    for m in methods:
        own = {k: v for k, v in options.items() if m in METHODS}
        found = engine.cluster(entries, theta, m, "given", order, **own)
        total = F.col("ref_comparisons") + F.col("member_comparisons") + F.col("anchor_comparisons")
        parts.append(found.select(F.lit(m).alias("method"), "shard", "window_id", "vec_id", "cluster_id", "ms", total.alias("comparisons"), "hits", (F.col("hits") + F.col("fallbacks") + F.col("new_clusters")).alias("inserts"), "refs"))
    return union(parts)


def per_window(found: DataFrame) -> DataFrame:
    """(method, shard, window_id, ms, comparisons, hits, inserts, refs, vectors, clusters) of each slide: counters are running sums, so the one before is taken off."""
    last = found.groupBy("method", "shard", "window_id").agg(*(F.max(c).alias(c) for c in ("ms", "comparisons", "hits", "inserts", "refs")), F.count("*").alias("vectors"), F.count_distinct("cluster_id").alias("clusters"))
    w = Window.partitionBy("method", "shard").orderBy("window_id")
    return last.withColumns({c: F.col(c) - F.coalesce(F.lag(c).over(w), F.lit(0)) for c in ("ms", "comparisons", "hits", "inserts")})


def compared(slides: DataFrame, keys: list[str]) -> DataFrame:
    """keys, method: cumulative and mean time per window, comparisons, and how many times as much each is as that of multi_ref."""
    one = slides.groupBy(*keys, "method").agg(F.count("*").alias("windows"), F.sum("vectors").alias("vectors"), F.sum("ms").alias("total_ms"), F.avg("ms").alias("ms_per_window"), F.sum("comparisons").alias("comparisons"), F.try_divide(F.sum("hits"), F.sum("inserts")).alias("hit_rate"))
    base = one.where("method = 'multi_ref'").select(*keys, F.col("total_ms").alias("base_ms"), F.col("comparisons").alias("base_comparisons"))
    return one.join(base, keys).select(*keys, "method", "windows", "vectors", "total_ms", "ms_per_window", "comparisons", "hit_rate", F.try_divide("total_ms", "base_ms").alias("time_ratio"), F.try_divide("comparisons", "base_comparisons").alias("comparison_ratio"))


def counted(entries: DataFrame, size: int, shard: int) -> DataFrame:
    """Entries of one snapshot in count windows that follow each other, all in one shard."""
    return windows.count_windows(entries, size).withColumn("shard", F.lit(shard).cast("long"))


def _inputs(spark: SparkSession, d: str) -> list[tuple[str, float, DataFrame]]:
    from anglestream import workloads as W

    return [("retail", THETA_RETAIL, W.retail(spark, d)), ("forum", THETA, W.forum(spark, d)), ("routing", THETA_RETAIL, W.routing(spark, d))]


@experiment
def window_size_sweep(spark, d, sizes=(10, 50, 100, 500)) -> DataFrame:
    """Every method on the real inputs by window size."""
    out = []
    for name, theta, entries in _inputs(spark, d):
        entries = cut_lineage(entries)
        every = union([counted(entries, s, s) for s in sizes])
        out.append(compared(per_window(runs(every, theta)), ["shard"]).select(F.lit(name).alias("input"), F.col("shard").alias("size"), "*").drop("shard"))
    return union(out)


def stretches(spark: SparkSession, d: str, n: int, feature: str = "type") -> DataFrame:
    """The whole events table as n stretches of time in each of ``synth.EPOCHS`` epochs, by event type."""
    from anglestream import workloads as W

    return cut_lineage(synth.moments(W.events(spark, d, feature), n))


@experiment
def synthetic_size_sweep(spark, d, sizes=(10, 100, 1000, 4000), methods=("exhaustive", "fixed_ref", "multi_ref")) -> DataFrame:
    """The events table in windows of growing size, so in shorter stretches of time: two slides each, in which a tenth of the vectors is replaced."""
    every = union([synth.replayed(stretches(spark, d, s), s, 3, max(1, s // 10), "vector").withColumn("shard", F.lit(s).cast("long")) for s in sizes])
    return compared(per_window(runs(cut_lineage(every), THETA, methods)), ["shard"]).withColumnRenamed("shard", "size")


def update_sweep(spark, d, kind: str, levels, n: int, count: int, methods, feature: str = "type") -> DataFrame:
    """Mean time of a slide by the number of updates in it; the first window, which only fills the state, is left out."""
    cells = stretches(spark, d, n, feature)
    every = union([synth.replayed(cells, n, count, u, kind).withColumn("shard", F.lit(u).cast("long")) for u in levels])
    slides = per_window(runs(cut_lineage(every), THETA, methods)).where("window_id > 0")
    return compared(slides, ["shard"]).withColumnRenamed("shard", "updates")


@experiment
def value_update_sweep(spark, d, levels=(10, 100, 400), n=400, count=6, methods=ALL) -> DataFrame:
    return update_sweep(spark, d, "value", levels, n, count, methods)


@experiment
def vector_update_sweep(spark, d, levels=(10, 100, 400), n=400, count=6, methods=ALL) -> DataFrame:
    return update_sweep(spark, d, "vector", levels, n, count, methods)


@experiment
def dimension_update_sweep(spark, d, levels=(1, 4, 12), n=400, count=6, methods=ALL) -> DataFrame:
    """By event type and third of the number in props: fifteen dimensions."""
    return update_sweep(spark, d, "dimension", levels, n, count, methods, "type_third")


def replay(entries: DataFrame, step: int, kind: str) -> DataFrame:
    """(shard, window_id, vec_id, dim_id, x): for each window of a stream, the window before (0) and what it becomes (1) by the updates of one kind alone.

    value: entries whose vector and dimension both windows know take their new value (or come, or go); vector: vectors that one window lacks come or go; dimension:
    entries of dimensions that one window lacks come or go."""
    from anglestream.operators import deltas

    before = deltas.before(entries, step)
    have = lambda df, c: df.select("window_id", c).distinct()
    both = lambda c: have(before, c).join(have(entries, c), ["window_id", c], "left_semi")
    both_v, both_d = both("vec_id"), both("dim_id")
    inside = lambda df: df.join(both_v, ["window_id", "vec_id"], "left_semi").join(both_d, ["window_id", "dim_id"], "left_semi")
    if kind == "value":
        new = inside(entries).unionByName(before.join(inside(before).select("window_id", "vec_id", "dim_id"), ["window_id", "vec_id", "dim_id"], "left_anti"))
    elif kind == "vector":
        arrived = entries.join(have(before, "vec_id"), ["window_id", "vec_id"], "left_anti")
        new = before.join(both_v, ["window_id", "vec_id"], "left_semi").unionByName(arrived)
    else:
        arrived = entries.join(both_v, ["window_id", "vec_id"], "left_semi").join(have(before, "dim_id"), ["window_id", "dim_id"], "left_anti")
        new = before.join(both_d, ["window_id", "dim_id"], "left_semi").unionByName(arrived)
    two = before.withColumn("at", F.lit(0)).unionByName(new.withColumn("at", F.lit(1)))
    return two.select(F.col("window_id").alias("shard"), F.col("at").cast("long").alias("window_id"), "vec_id", "dim_id", "x")


@experiment
def update_type_split(spark, d, methods=("exhaustive", "fixed_ref", "multi_ref_expire", "multi_ref")) -> DataFrame:
    """The retail stream (windows of 360 days by 180), its updates of each kind replayed for themselves: time of the slides that hold them."""
    from anglestream import workloads as W

    e = cut_lineage(windows.sliding(W.purchases(spark, d), "360 days", "180 days"))
    out = []
    for kind in ("value", "vector", "dimension"):
        slides = per_window(runs(cut_lineage(replay(e, 180 * DAY, kind)), THETA_RETAIL, methods)).where("window_id = 1").withColumn("kind", F.lit(kind))
        out.append(slides)
    return compared(union(out), ["kind"])


@experiment
def quality_table(spark, d) -> DataFrame:
    """Scores of nine methods, means over the windows, on retail (count windows of 500) and forum (windows of three days)."""
    from anglestream import workloads as W

    entries, order = W.tumbled(spark, d)
    inputs = (("retail", THETA_RETAIL, windows.count_windows(W.retail(spark, d), 500), None), ("forum", THETA, entries, order))
    out = []
    for name, theta, e, o in inputs:
        e = cut_lineage(e)
        for m in ALL:
            found = engine.cluster(e, theta, m, "serial", o).select("window_id", "vec_id", "cluster_id")
            out.append(_mean_scores(e, found).select(F.lit(name).alias("input"), F.lit(m).alias("method"), "*"))
    return union(out)


def _mean_scores(e: DataFrame, found: DataFrame) -> DataFrame:
    each = quality.scores(e, cut_lineage(found))
    return each.agg(*(F.avg(c).alias(c) for c in ("silhouette", "intra_sim", "inter_sim", "clusters")), F.count("*").alias("windows"))


@experiment
def definition_table(spark, d) -> DataFrame:
    """The compared methods by pairwise and by their own definition, on the forum windows; the euclidean originals of two of them as well."""
    from anglestream import workloads as W

    entries, order = W.tumbled(spark, d)
    entries = cut_lineage(entries)
    cases = [(m, k, {}) for m in rivals.METHODS for k in ("pairwise", "original")]
    cases += [("angular_grid", "euclidean", {"definition": "original", "metric": "euclidean"}), ("micro_cluster", "euclidean", {"definition": "original", "metric": "euclidean", "radius": 2.0}), ("multi_ref", "pairwise", {})]
    out = []
    for m, k, o in cases:
        options = o or ({} if m == "multi_ref" else {"definition": k})
        found = engine.cluster(entries, THETA, m, "serial", order, **options).select("window_id", "vec_id", "cluster_id")
        out.append(_mean_scores(entries, found).select(F.lit(m).alias("method"), F.lit(k).alias("definition"), "*"))
    return union(out)


@experiment
def score_matrix(spark, d) -> DataFrame:
    """Silhouettes of the forum windows, a column for each method, back in long form and out again."""
    from anglestream import workloads as W

    methods = ["exhaustive", "fixed_ref", "multi_ref"]
    long = quality.long_form(W.window_scores(*W.tumbled(spark, d), *methods), ["silhouette", "intra_sim", "inter_sim"])
    return quality.matrix(long.where("metric = 'silhouette'"), methods, "value")


@experiment
def tau_sweep(spark, d, taus=(10, 25, 50, 100), n=1000) -> DataFrame:
    """Cells, comparisons and time by table size on stretches of the events table; the clusters are the same for all."""
    s = cut_lineage(synth.replayed(stretches(spark, d, n), n, 2, n // 10, "vector").withColumn("shard", F.lit(0).cast("long")))
    out = []
    for tau in taus:
        found = cut_lineage(engine.cluster(s, THETA, "multi_ref", "given", tau=(tau, tau)))
        shape = found.agg(F.sum(F.xxhash64("window_id", "vec_id", "cluster_id").cast("decimal(38,0)")).alias("clusters_hash"), F.max("ms").alias("ms"))
        out.append(cost.counters(found).crossJoin(shape).select(F.lit(tau).alias("tau"), "*"))
    return union(out)


@experiment
def drift(spark, d, count=8, drift_deg=6.0, n=300) -> DataFrame:
    """Safe-region hits while stretches of the events table turn: references that stay against references that expire with their vector."""
    s = cut_lineage(synth.replayed(stretches(spark, d, n), n, count, n // 5, "vector", drift_deg=drift_deg).withColumn("shard", F.lit(0).cast("long")))
    slides = per_window(runs(s, THETA, ("multi_ref", "multi_ref_expire", "fixed_ref")))
    return slides.select("method", "window_id", "vectors", "clusters", "refs", "inserts", F.try_divide("hits", "inserts").alias("hit_rate"), "comparisons")


def language_groups(spark: SparkSession, d: str, n: int) -> DataFrame:
    """(vec_id, label, dim_id, x): all documents in n groups of each language, dealt by their ids, by the first two letters of their words; label: the language's number."""
    from anglestream.sources import tables, vectorize

    docs = tables.table(spark, d, "documents").withColumn("lang", F.coalesce("lang", F.lit("")))
    langs = docs.select("lang").distinct().select("lang", (F.row_number().over(Window.orderBy("lang")) - 1).cast("long").alias("label"))
    group = F.pmod(F.xxhash64("doc_id"), F.lit(n)) + F.col("label") * n
    rows = docs.join(F.broadcast(langs), "lang").select(group.alias("group"), "label", "text")
    words = rows.select("group", "label", F.explode(F.split(F.lower(F.coalesce("text", F.lit(""))), vectorize.WORD)).alias("word")).where("word <> ''")
    return words.groupBy(F.col("group").alias("vec_id"), "label", F.substring("word", 1, 2).alias("dim_id")).agg(F.count("*").cast("double").alias("x"))


@experiment
def synthetic_agreement(spark, d, n=50) -> DataFrame:
    """Agreement of each method's clusters of groups of documents with the languages that the groups were drawn from."""
    s = cut_lineage(language_groups(spark, d, n).withColumn("window_id", F.lit(0).cast("long")))
    label = s.select("vec_id", F.col("label").alias("cluster_id")).distinct()
    return union([quality.agreement(engine.cluster(s.drop("label"), THETA, m).select("vec_id", "cluster_id"), label).select(F.lit(m).alias("method"), "*") for m in ALL])


@experiment
def synthetic_updates(spark, d, n=200) -> DataFrame:
    """Tallies of each kind of update in isolation, on stretches of the events table."""
    from anglestream.operators import deltas

    out = []
    cells = stretches(spark, d, n, "type_third")
    for kind in ("value", "vector", "dimension"):
        s = synth.replayed(cells, n, 3, 4, kind)
        out.append(deltas.tally(deltas.before(s, 1), s).select(F.lit(kind).alias("stream"), "*"))
    return union(out)


@experiment
def time_speedup(spark, d) -> DataFrame:
    """Cumulative time, mean time per window and speed-up over the exhaustive method, from the time rows of forum windows."""
    from anglestream import workloads as W

    entries, order = W.slid(spark, d)
    entries = cut_lineage(entries.withColumn("shard", F.lit(0).cast("long")))
    slides = per_window(runs(entries, THETA, ("exhaustive", "fixed_ref", "multi_ref"), order))
    rows = cut_lineage(slides.select(F.col("method").alias("run"), "window_id", F.lit("slide").alias("stage"), "ms"))
    return cost.cumulative(rows).join(cost.speedup(rows, "exhaustive"), "run")

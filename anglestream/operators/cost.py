"""Cost measures: time, comparisons, hit rates, bounds that fail, space."""

from __future__ import annotations

import math
import time
from collections.abc import Iterator
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

from anglestream import schema
from anglestream.functions import geometry as G
from anglestream.operators import regions, search
from anglestream.operators import vectors as V
from anglestream.plans.components import cut_lineage


class Timer:
    """Rows (run, window_id, stage, ms) of timed actions."""

    def __init__(self):
        self.rows: list[tuple] = []

    @contextmanager
    def stage(self, run: str, stage: str, window_id: int = 0):
        begin = time.perf_counter()
        yield
        self.rows.append((run, window_id, stage, (time.perf_counter() - begin) * 1000))

    def table(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.rows, "run string, window_id long, stage string, ms double")


def cumulative(runs: DataFrame) -> DataFrame:
    return runs.groupBy("run").agg(F.sum("ms").alias("total_ms"), (F.sum("ms") / F.count_distinct("window_id")).alias("ms_per_window"))


def speedup(runs: DataFrame, base: str) -> DataFrame:
    c = cumulative(runs)
    b = c.where(F.col("run") == base).select(F.col("total_ms").alias("base_ms"))
    return c.crossJoin(b).select("run", (F.col("base_ms") / F.col("total_ms")).alias("speedup"))


def counters(result: DataFrame) -> DataFrame:
    """Summed counters of a clustering, with all comparisons, their number per insert, and hit and fallback rates."""
    last = result.groupBy("shard").agg(*(F.max(c).alias(c) for c in schema.COUNTERS)).agg(*(F.sum(c).alias(c) for c in schema.COUNTERS))
    comparisons = F.col("ref_comparisons") + F.col("member_comparisons") + F.col("anchor_comparisons")
    inserts = F.col("hits") + F.col("fallbacks") + F.col("new_clusters")
    return last.withColumns({"comparisons": comparisons, "per_insert": F.try_divide(comparisons, inserts), "hit_rate": F.try_divide("hits", inserts), "fallback_rate": F.try_divide("fallbacks", inserts)})


def coverage(refs: DataFrame, entries: DataFrame) -> DataFrame:
    """refs, clusters, total_slack, covered: share of the vectors that lie in some safe region; refs: (ref_id, cluster_id, slack)."""
    inside = regions.hits(entries, refs).agg(F.count_distinct("vec_id").alias("inside"))
    n = entries.agg(F.count_distinct("vec_id").alias("vectors"))
    total = refs.agg(F.count("*").alias("refs"), F.count_distinct("cluster_id").alias("clusters"), F.sum("slack").alias("total_slack"))
    return total.crossJoin(inside).crossJoin(n).select("refs", "clusters", "total_slack", F.try_divide("inside", "vectors").alias("covered"))


#: how near a bound may be to where it contradicts an angle for the exact angle to be asked
DOUBT = 5e-8


def bound_audit(entries: DataFrame, indexed: DataFrame, tau: int, mode: str = "sound", span: float = math.pi / 2, theta: float = math.pi / 2) -> DataFrame:
    """Pairs whose cell bounds contradict the exact angle (0 for the sound ones), over all pairs. Vectors alike are held against the others once, and count
    as often as they are.

    Vectors meet as dense blocks, and a vector's bounds are computed once for each cell of a block, so no pair is a row but those whose bounds are too near
    to their angle for that: these are decided by their exact angles."""
    entries, sizes = V.classes(entries)
    entries = cut_lineage(entries)
    indexed = cut_lineage(indexed.join(sizes, "vec_id"))
    own = indexed.select("vec_id", "alpha", "gamma", "ring", "sector", "flat", "n", G.ring(F.col("alpha"), tau, span).alias("ring_v"), G.sector(F.col("gamma"), tau).alias("sector_v"))
    # vectors of a cell lie together, large cells in parts, so a block has few cells
    parts = own.groupBy("ring", "sector").agg(F.ceil(F.count("*") / F.lit(max(1, V.MEET // 8))).alias("parts"))
    own = own.join(parts, ["ring", "sector"]).withColumn("deal", F.xxhash64("ring", "sector", F.pmod(F.xxhash64("vec_id"), "parts"))).drop("parts")
    rows = cut_lineage(own.join(V.listed(entries), "vec_id"))
    ids = rows.schema["vec_id"].dataType
    kind = T.StructType([T.StructField("a", ids), T.StructField("b", ids), *(T.StructField(c, T.LongType()) for c in ("pairs", "low", "high"))])

    def bounds(v: dict, ring: np.ndarray, sector: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        alpha, gamma = v["alpha"][:, None], v["gamma"][:, None]
        if mode == "printed":
            return np.zeros((len(alpha), len(ring))), G.np_printed_upper(alpha, gamma, ring[None], sector[None], v["ring_v"][:, None], v["sector_v"][:, None], tau, tau, theta)
        return tuple(f(alpha, gamma, ring[None], sector[None], tau, tau, span) for f in (G.np_lower, G.np_upper))

    def work(strips) -> Iterator[pa.RecordBatch]:
        cells = None
        for v, w, dots, _ in strips:
            if cells is None:
                cells, cell = np.unique(w["ring"].astype(np.int64) * tau + w["sector"], return_inverse=True)
                flat, n_w = w["flat"].astype(bool), w["n"].astype(np.int64)
                twin = bool(np.isin(v["vec_id"][:1], w["vec_id"]).any())
                place = {k: i for i, k in enumerate(w["vec_id"].tolist())} if twin else {}
            n_v = v["n"].astype(np.int64)
            low, high = bounds(v, cells // tau, cells % tau)
            cosine = V.cosines(v, w, dots)
            # pairs that a bound may contradict, by cosines: an angle is asked for these only
            least, most = low - 1e-7 + DOUBT, high + 1e-7 - DOUBT
            maybe = cosine >= np.where(least > 0, np.cos(np.maximum(least, 0)) - 1e-15, 2.0)[:, cell]
            maybe |= cosine <= np.where(most < math.pi, np.cos(np.minimum(most, math.pi)) + 1e-15, -2.0)[:, cell]
            maybe &= ~flat[None]
            own = np.array([place[k] for k in v["vec_id"].tolist()], np.int64) if twin else None
            # those that it contradicts by more than rounding are counted as they are
            clear, flagged = [0, 0], maybe
            for k, limit in enumerate((low - 1e-7 - DOUBT, high + 1e-7 + DOUBT)) if maybe.any() else ():
                beyond = np.where(limit > 0, np.cos(np.maximum(limit, 0)) + 1e-15, 2.0) if k == 0 else np.where(limit < math.pi, np.cos(np.minimum(limit, math.pi)) - 1e-15, -2.0)
                sure = flagged & (cosine >= beyond[:, cell] if k == 0 else cosine <= beyond[:, cell])
                if sure.any():
                    clear[k] = int(n_v @ (sure @ n_w.astype(float))) - (int(n_v[sure[np.arange(len(own)), own]].sum()) if twin else 0)
                    maybe = maybe & ~sure
            i, j = np.nonzero(maybe)
            n = n_v[i] * (n_w[j] - (own[i] == j) if twin else n_w[j])
            angle = np.arccos(cosine[i, j])
            over, under = low[i, cell[j]] - angle - 1e-7, angle - 1e-7 - high[i, cell[j]]
            doubt = (np.abs(over) <= DOUBT) | (np.abs(under) <= DOUBT)
            sums = (int(n_v.sum()) * int(n_w.sum()) - (int(n_v.sum()) if twin else 0), clear[0] + int(n[(over > 0) & ~doubt].sum()), clear[1] + int(n[(under > 0) & ~doubt].sum()))
            yield pa.RecordBatch.from_arrays([*(pa.nulls(1, pa.from_numpy_dtype(v["vec_id"].dtype)) for _ in "ab"), *(pa.array([x]) for x in sums)], kind.names)
            doubt &= n > 0
            i, j, n = i[doubt], j[doubt], n[doubt]
            yield pa.RecordBatch.from_arrays([pa.array(v["vec_id"][i]), pa.array(w["vec_id"][j]), pa.array(n), *(pa.nulls(len(n), pa.int64()) for _ in "lh")], kind.names)

    found = cut_lineage(V.meet(rows, (), work, kind, rows))
    clear = found.where("a is null").agg(*(F.coalesce(F.sum(c), F.lit(0)).alias(c) for c in ("pairs", "low", "high")))
    doubtful = found.where("a is not null").select("a", "b", F.col("pairs").alias("n"))
    exact = search.exact_angles(doubtful.select("a", "b"), entries)
    v = indexed.select(F.col("vec_id").alias("a"), "alpha", "gamma")
    c = indexed.select(F.col("vec_id").alias("b"), F.col("ring").alias("r"), F.col("sector").alias("s"))
    both = doubtful.join(exact, ["a", "b"]).join(v, "a").join(c, "b")
    low, high = (f(F.col("alpha"), F.col("gamma"), F.col("r"), F.col("s"), tau, tau, span) for f in (G.lower_bound, G.upper_bound))
    if mode == "printed":
        low, high = F.lit(0.0), search.printed_upper(tau, theta, span)
    total = lambda what: F.coalesce(F.sum(F.when(what, F.col("n"))), F.lit(0))
    near = both.agg(total(low > F.col("angle") + 1e-7).alias("more_low"), total(high < F.col("angle") - 1e-7).alias("more_high"))
    return clear.crossJoin(near).select("pairs", (F.col("low") + F.col("more_low")).alias("lower_violations"), (F.col("high") + F.col("more_high")).alias("upper_violations"))


def space(entries: DataFrame, indexed: DataFrame, tau: int) -> DataFrame:
    return entries.agg(F.count_distinct("vec_id").alias("vectors"), F.count("*").alias("entries")).crossJoin(indexed.agg(F.count_distinct("ring", "sector").alias("cells"))).withColumn("buckets", F.lit(2 * tau).cast("long"))


def overhead(parallel: DataFrame, serial: DataFrame) -> DataFrame:
    """Clusters, comparisons and the slowest shard's time of a parallel run next to those of the serial one."""

    def one(df: DataFrame, name: str) -> DataFrame:
        shards = df.groupBy("shard").agg(F.max("ms").alias("ms"), F.max(F.col("ref_comparisons") + F.col("member_comparisons") + F.col("anchor_comparisons")).alias("c"))
        return df.agg(F.count_distinct("shard", "cluster_id").alias(f"{name}_clusters")).crossJoin(shards.agg(F.count("*").alias(f"{name}_shards"), F.sum("c").alias(f"{name}_comparisons"), F.max("ms").alias(f"{name}_slowest_ms")))

    return one(parallel, "parallel").crossJoin(one(serial, "serial")).withColumn("ratio", F.try_divide("parallel_clusters", "serial_clusters"))

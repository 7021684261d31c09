"""The compared methods on one snapshot, as DataFrame plans: angular grid, micro-clusters, linked subclusters, hierarchical spherical means.

Each proposes groups by its own definition ("original"); under "pairwise" a proposed group is then split by first fit, so that all pairs of a
cluster are within theta. Grid keys, densities, neighbour cells, centre links and components are DataFrame operations; the online
absorption is that of the states of ``plans.rivals``, a shard in a task, with a bound on its size; first fit holds the different vectors of a group
in a task. On one shard the results are those states' own; over windows use them through ``engine.cluster``.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, Window

from anglestream.operators import vectors as V
from anglestream.plans import rivals
from anglestream.plans.components import components, cut_lineage
from anglestream.plans.engine import SHARD, assign_shards, listed, packed

#: vectors of a tree node that one task cuts further
LEAF = 20_000


def _plain(entries: DataFrame) -> DataFrame:
    return cut_lineage(entries.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("dim_id").cast("string").alias("dim_id"), F.col("x").cast("double").alias("x")).where("x <> 0"))


def _grouped(rows: DataFrame, key: str, work, kind: str, more: tuple = ()) -> DataFrame:
    """work(list of (ord, vec_id, dims, xs, *more)) -> rows, for each value of the key; rows come sorted, one group at a time is held. more: whole numbers."""
    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    names = [c.split()[0] for c in kind.split(", ")]
    kinds = [{"long": pa.int64(), "double": pa.float64()}[c.split()[1]] for c in kind.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held = None, []

        def done() -> pa.RecordBatch:
            out = work(held)
            return pa.RecordBatch.from_arrays([pa.array(list(c), k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names)

        for batch in batches:
            for k, *row in zip(*(batch.column(c).to_numpy().tolist() for c in (key, "ord", "vec_id")), listed(batch.column("dims")), listed(batch.column("xs")), *(batch.column(c).to_numpy().tolist() for c in more), strict=True):
                if k != now:
                    if held:
                        yield done()
                    now, held = k, []
                held.append(row)
        if held:
            yield done()

    return rows.select(key, "ord", "vec_id", "dims", "xs", *more).repartition(n, key).sortWithinPartitions(key, "ord", "vec_id").mapInArrow(run, kind)


def repair(entries: DataFrame, groups: DataFrame, theta: float, definition: str, order: DataFrame | None = None) -> DataFrame:
    """(vec_id, cluster_id): groups (vec_id, grp) as they are (original), or first fit inside each (pairwise). cluster_id: smallest member.

    Vectors alike fit where the first of them does, so it is held against the others for all. A group is fitted whole, whatever its size: its different
    vectors are in one task, as numbers."""
    if definition not in ("pairwise", "original"):
        raise ValueError("definition is pairwise or original")
    groups = cut_lineage(groups.select("vec_id", "grp"))
    if definition == "original":
        first = groups.groupBy("grp").agg(F.min("vec_id").alias("cluster_id"))
        return groups.join(first, "grp").select("vec_id", "cluster_id")
    rows = cut_lineage(packed(entries, order).join(groups, "vec_id").select("vec_id", "grp", "ord", "dims", "xs"))
    alike = ["grp", "dims", "xs"]
    kinds = rows.groupBy(*alike).agg(F.min(F.struct("ord", "vec_id")).alias("f"), F.min("vec_id").alias("least"))
    kinds = cut_lineage(kinds.select(*alike, "f.ord", "f.vec_id", "least"))
    fitted = _fitted(kinds, theta).withColumnRenamed("vec_id", "first")
    return rows.join(kinds.select(*alike, F.col("vec_id").alias("first")), alike).join(fitted, "first").select("vec_id", "cluster_id")


def _fitted(kinds: DataFrame, theta: float) -> DataFrame:
    """(vec_id, cluster_id) of different vectors (grp, ord, vec_id, least, dims, xs) by first fit in each group; cluster_id: smallest ``least`` of a cluster.
    One group at a time is held, without its names."""
    n = int(kinds.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, held, columns = None, [], {}

        def done() -> pa.RecordBatch:
            ids, least, size, column, x = (np.concatenate(c) for c in zip(*held, strict=True))
            number = rivals.first_fit(size, column, x, len(columns), theta)
            smallest = np.full(int(number.max()) + 1, np.iinfo(np.int64).max)
            np.minimum.at(smallest, number, least)
            return pa.RecordBatch.from_arrays([pa.array(ids), pa.array(smallest[number])], ["vec_id", "cluster_id"])

        for batch in batches:
            grp = batch.column("grp").to_numpy()
            cuts = [0, *(np.flatnonzero(np.diff(grp)) + 1).tolist(), len(grp)]
            for begin, end in zip(cuts, cuts[1:], strict=False):
                if begin == end:
                    continue
                part = batch.slice(begin, end - begin)
                if grp[begin] != now:
                    if held:
                        yield done()
                    now, held, columns = grp[begin], [], {}
                names = part.column("dims").flatten().dictionary_encode()
                place = np.array([columns.setdefault(d, len(columns)) for d in names.dictionary.to_pylist()], np.int64)
                held.append((part.column("vec_id").to_numpy(), part.column("least").to_numpy(), pc.list_value_length(part.column("dims")).to_numpy(), place[names.indices.to_numpy()], part.column("xs").flatten().to_numpy()))
        if held:
            yield done()

    return kinds.select("grp", "ord", "vec_id", "least", "dims", "xs").repartition(n, "grp").sortWithinPartitions("grp", "ord", "vec_id").mapInArrow(run, "vec_id long, cluster_id long")


def angular_grid(entries: DataFrame, theta: float, definition: str = "pairwise", pivots: int = 4, dense: float = 3.0, sparse: float = 0.5, metric: str = "angle", order: DataFrame | None = None, weights: DataFrame | None = None) -> DataFrame:
    """Cells by quantised angles to pivot vectors (or by axis values, metric euclidean); weights: (vec_id, weight), decayed by age, else 1.

    Cells from ``dense`` times the mean density on join with dense neighbours, those in between with their densest dense neighbour; cells under
    ``sparse`` times the mean are pruned and stay alone."""
    entries = _plain(entries)
    ids = entries.select("vec_id").distinct()
    if metric == "euclidean":
        key = entries.withColumn("c", F.floor("x")).where("c <> 0").groupBy("vec_id").agg(F.sort_array(F.collect_list(F.struct("dim_id", "c"))).alias("at"))
        key = ids.join(key, "vec_id", "left").select("vec_id", F.coalesce("at", F.array().cast("array<struct<dim_id:string,c:bigint>>")).alias("at"))
        name = lambda a: F.to_json(F.struct(F.sort_array(F.filter(a, lambda x: x["c"] != 0)).alias("k")))
        moved = lambda x, s: F.struct(x["dim_id"].alias("dim_id"), (x["c"] + s).alias("c"))
    else:
        chosen = ids.orderBy(F.crc32(F.col("vec_id").cast("string").cast("binary")), F.col("vec_id").cast("string")).limit(pivots)
        rank = chosen.withColumn("p", F.struct(F.crc32(F.col("vec_id").cast("string").cast("binary")), F.col("vec_id").cast("string")))
        # at most ``pivots`` vectors: a bounded side
        n = V.norms(entries)
        side = F.broadcast(n.join(rank, "vec_id").select(F.col("vec_id").alias("b"), F.col("norm2").alias("nb"), "p"))
        dots = V.dots(entries, entries.join(F.broadcast(chosen), "vec_id", "left_semi"))
        found = n.select(F.col("vec_id").alias("a"), F.col("norm2").alias("na")).crossJoin(side).join(dots, ["a", "b"], "left")
        angle = F.when(F.col("dot") * F.col("dot") == F.col("na") * F.col("nb"), F.lit(0.0)).otherwise(F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), F.coalesce("dot", F.lit(0.0)) / F.sqrt(F.col("na") * F.col("nb"))))))
        key = found.select(F.col("a").alias("vec_id"), "p", F.floor(F.round(angle, 9) / theta).alias("c")).groupBy("vec_id").agg(F.sort_array(F.collect_list(F.struct("p", "c"))).alias("k")).select("vec_id", F.col("k.c").alias("at"))
        name = lambda a: F.concat_ws(",", a.cast("array<string>"))
        moved = lambda x, s: x + s
    key = key.withColumn("cell", name(F.col("at")))
    weighed = key.withColumn("w", F.lit(1.0)) if weights is None else key.join(weights.select("vec_id", F.col("weight").alias("w")), "vec_id", "left").fillna(1.0, ["w"])
    key = cut_lineage(weighed)
    cells = key.groupBy("cell").agg(F.sum("w").alias("density"), F.first("at").alias("at"), F.min("vec_id").alias("id"))
    mean = cells.agg(F.avg("density").alias("mean"))
    # one row: the mean
    cells = cut_lineage(cells.crossJoin(F.broadcast(mean)).withColumn("kind", F.when(F.col("density") >= dense * F.col("mean"), 2).when(F.col("density") >= sparse * F.col("mean"), 1).otherwise(0)).drop("mean"))
    steps = F.transform(F.sequence(F.lit(0), F.size("at") - 1), lambda i: F.transform(F.array(F.lit(-1), F.lit(1)), lambda s: name(F.transform("at", lambda x, j: F.when(i == j, moved(x, s)).otherwise(x)))))
    full = cells.where("kind = 2").select("cell", F.col("id").alias("other"), F.col("density").alias("other_density"))
    near = cells.where((F.col("kind") > 0) & (F.size("at") > 0)).select("id", "kind", F.explode(F.flatten(steps)).alias("cell")).join(full, "cell")
    near = cut_lineage(near)
    roots = components(near.where("kind = 2").select(F.col("id").alias("src"), F.col("other").alias("dst")))
    beside = near.where("kind = 1").groupBy("id").agg(F.max_by("other", F.struct("other_density", "cell")).alias("beside"))
    named = cells.join(beside, "id", "left").withColumn("at_id", F.coalesce("beside", "id")).join(roots, F.col("at_id") == F.col("node"), "left")
    return repair(entries, key.join(named.select("cell", F.coalesce("root", "at_id").alias("grp")), "cell"), theta, definition, order)


def _absorbed(entries: DataFrame, theta: float, kind, shard_size: int, order: DataFrame | None) -> DataFrame:
    """(vec_id, centre): each vector with the smallest member of the centre that absorbed it online, shard by shard."""

    def absorb(rows: list) -> list[tuple]:
        state = kind()
        for _, v, d, x in rows:
            state.row[v] = state.rows.add(d, x)
            state.insert(v, state.row[v])
        least: dict = {}
        for v, k in state.of.items():
            least[k] = min(v, least.get(k, v))
        return [(v, least[k]) for v, k in state.of.items()]

    return cut_lineage(_grouped(assign_shards(packed(entries, order), shard_size), "shard", absorb, "vec_id long, centre long"))


def _linked(entries: DataFrame, own: DataFrame, near) -> DataFrame:
    """(vec_id, grp): centres linked where ``near`` finds pairs among their vectors."""
    sums = near(cut_lineage(entries.join(own, "vec_id")))
    roots = components(sums.select(F.col("a").alias("src"), F.col("b").alias("dst")))
    return own.join(roots, own["centre"] == roots["node"], "left").select("vec_id", F.coalesce("root", "centre").alias("grp"))


def _by_angle(theta: float):
    def near(joined: DataFrame) -> DataFrame:
        n = V.norms(joined.select("vec_id", "x"))
        centres = joined.join(n, "vec_id").groupBy(F.col("centre").alias("vec_id"), "dim_id").agg(F.sum(F.col("x") / F.sqrt("norm2")).alias("x"))
        return V.compatible_pairs(cut_lineage(centres), theta)

    return near


def _by_distance(radius: float):
    def near(joined: DataFrame) -> DataFrame:
        size = joined.groupBy("centre").agg(F.count_distinct("vec_id").alias("n"))
        means = cut_lineage(joined.groupBy("centre", "dim_id").agg(F.sum("x").alias("s")).join(size, "centre").select(F.col("centre").alias("vec_id"), "dim_id", (F.col("s") / F.col("n")).alias("x")))
        n = V.norms(means)
        # centres without a common dimension can still be near the origin together: those within the radius of it stand for all others there
        pairs = V.dots(means, means).where("a < b").join(n.select(F.col("vec_id").alias("a"), F.col("norm2").alias("na")), "a").join(n.select(F.col("vec_id").alias("b"), F.col("norm2").alias("nb")), "b")
        linked = pairs.where(F.col("na") + F.col("nb") - 2 * F.col("dot") <= (2 * radius) ** 2).select("a", "b")
        low = n.where(F.col("norm2") <= 2 * radius * radius)
        hub = low.agg(F.min_by("vec_id", F.struct("norm2", "vec_id")).alias("a"))
        return linked.unionByName(low.select(F.col("vec_id").alias("b")).crossJoin(F.broadcast(hub)).where("a <> b").select("a", "b"))

    return near


def micro_cluster(entries: DataFrame, theta: float, definition: str = "pairwise", min_weight: float = 1.0, metric: str = "angle", radius: float = 2.0, shard_size: int = SHARD, order: DataFrame | None = None) -> DataFrame:
    """Online micro-clusters, each absorbing what its safe region holds (original: what is within theta of its centre; euclidean: within the
    radius), then offline links of the centres of enough weight."""
    entries = _plain(entries)
    own = _absorbed(entries, theta, lambda: rivals.MicroCluster(theta, definition, metric, min_weight, radius=radius), shard_size, order)
    heavy = own.groupBy("centre").agg(F.count("*").alias("n")).where(F.col("n") > min_weight)
    linked = _linked(entries, own.join(heavy, "centre", "left_semi").select("vec_id", "centre"), _by_angle(theta) if metric == "angle" else _by_distance(radius))
    light = own.join(heavy, "centre", "left_anti").select("vec_id", F.col("centre").alias("grp"))
    return repair(entries, linked.unionByName(light), theta, definition, order)


def linked_subclusters(entries: DataFrame, theta: float, definition: str = "pairwise", shard_size: int = SHARD, order: DataFrame | None = None) -> DataFrame:
    """Subclusters that absorb through their boundary angle, linked where centres are within theta."""
    entries = _plain(entries)
    own = _absorbed(entries, theta, lambda: rivals.LinkedSubclusters(theta, definition), shard_size, order)
    return repair(entries, _linked(entries, own, _by_angle(theta)), theta, definition, order)


def hierarchical_spherical(entries: DataFrame, theta: float, definition: str = "pairwise", k: int = 10, share: float = 0.2, iterations: int = 4, leaf: int = LEAF, max_levels: int = 40, order: DataFrame | None = None) -> DataFrame:
    """A clustering tree. Nodes of more than ``leaf`` vectors are cut by distributed spherical means (centres are joined, not collected), the others in
    one task each, with representatives and merging upward. One vector stands in the tree for those alike, and counts as often in mean directions."""
    entries = _plain(entries)
    reps = cut_lineage(V.alike(entries))
    times = cut_lineage(reps.groupBy(F.col("rep").alias("vec_id")).agg(F.count("*").alias("times")))
    kept = cut_lineage(entries.join(times, "vec_id"))
    u = cut_lineage(V.unit(kept))
    groups = u.select("vec_id").distinct().withColumn("grp", F.lit(0).cast("long"))
    done = None
    for level in range(max_levels):
        sizes = groups.groupBy("grp").agg(F.count("*").alias("n"))
        split = cut_lineage(groups.join(sizes, "grp"))
        small = split.where(F.col("n") <= leaf).select("vec_id", "grp")
        done = small if done is None else done.unionByName(small)
        groups = split.where(F.col("n") > leaf).select("vec_id", "grp")
        if groups.isEmpty():
            break
        groups = _cut(u, groups, k, iterations, level)
    else:
        raise RuntimeError(f"nodes of more than {leaf} vectors are left after {max_levels} levels")

    def tree(rows: list) -> list[tuple]:
        state = rivals.HierarchicalSpherical(theta, definition, k, share, iterations)
        state.order = {v: (o, v) for o, v, *_ in rows}
        for _, v, d, x, n in rows:
            state.row[v] = state.rows.add(d, x)
            state.times[v] = n
        return [(v, least) for g in state.groups() for least in (min(g),) for v in g]

    leaves = _grouped(packed(kept.drop("times"), order).join(done, "vec_id").join(times, "vec_id"), "grp", tree, "vec_id long, grp long", ("times",))
    return repair(entries, reps.join(leaves.withColumnRenamed("vec_id", "rep"), "rep").select("vec_id", "grp"), theta, definition, order)


def _cut(u: DataFrame, groups: DataFrame, k: int, iterations: int, level: int) -> DataFrame:
    """Each group by its vectors' nearest of k mean directions; a vector at a right angle to all is dealt by a hash."""
    w = Window.partitionBy("grp", "deal").orderBy(F.xxhash64("vec_id", F.lit(level)), "vec_id")
    dealt = groups.withColumn("deal", F.pmod(F.xxhash64("vec_id", F.lit(~level)), F.lit(k)))
    seeds = dealt.withColumn("r", F.row_number().over(w)).where("r = 1").select(F.col("vec_id").alias("seed"), "grp")
    centres = u.join(seeds, u["vec_id"] == seeds["seed"]).select("grp", F.col("seed").alias("centre"), "dim_id", "x")
    names = seeds.groupBy("grp").agg(F.sort_array(F.collect_set("seed")).alias("all"))
    for _ in range(iterations):
        dots = u.join(groups, "vec_id").join(centres.withColumnRenamed("x", "c"), ["grp", "dim_id"])
        near = dots.groupBy("vec_id", "grp", "centre").agg(F.sum(F.col("x") * F.col("c")).alias("dot"))
        best = near.groupBy("vec_id", "grp").agg(F.max_by("centre", F.struct(F.round("dot", 9), -F.col("centre"))).alias("centre"))
        any_ = F.element_at("all", (F.pmod(F.xxhash64("vec_id"), F.size("all")) + 1).cast("int"))
        best = cut_lineage(groups.join(best, ["vec_id", "grp"], "left").join(names, "grp").select("vec_id", "grp", F.coalesce("centre", any_).alias("centre")))
        sums = u.join(best, "vec_id").groupBy("grp", "centre", "dim_id").agg(F.sum(F.col("x") * F.col("times")).alias("x"))
        size = sums.groupBy("grp", "centre").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("n"))
        centres = cut_lineage(sums.join(size, ["grp", "centre"]).select("grp", "centre", "dim_id", (F.col("x") / F.col("n")).alias("x")))
    return cut_lineage(best.select("vec_id", F.xxhash64("grp", "centre").alias("grp")))

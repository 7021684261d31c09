"""Packed vectors, sparse dot products and pairs within an angle."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, Window
from pyspark.sql import types as T

from anglestream.functions import geometry as G
from anglestream.plans.components import cut_lineage


def pack(entries: DataFrame) -> DataFrame:
    """(vec_id, feats, norm2): features sorted; zero entries do not count."""
    return entries.where("x <> 0").groupBy("vec_id").agg(F.sort_array(F.collect_list(F.struct("dim_id", "x"))).alias("feats"), F.sum(F.col("x") * F.col("x")).alias("norm2"))


def unpack(vectors: DataFrame) -> DataFrame:
    return vectors.select("vec_id", F.explode("feats").alias("f")).select("vec_id", "f.dim_id", "f.x")


def _ids(entries: DataFrame) -> list[str]:
    """What names a vector: vec_id, next to the columns that tell scopes (windows, clusters) apart."""
    return [c for c in entries.columns if c not in ("dim_id", "x")]


def norms(entries: DataFrame) -> DataFrame:
    return entries.groupBy(*_ids(entries)).agg(F.sum(F.col("x") * F.col("x")).alias("norm2"))


def unit(entries: DataFrame) -> DataFrame:
    n = F.sqrt(F.sum(F.col("x") * F.col("x")).over(Window.partitionBy(*_ids(entries))))
    return entries.withColumn("x", F.col("x") / n)


#: entries of a dimension (in a scope) that meet in one task
HOT = 20_000


def dots(left: DataFrame, right: DataFrame, scope: tuple = (), less: bool = False) -> DataFrame:
    """(*scope, a, b, dot) of all pairs of a scope that share a dimension; left and right: (*scope, vec_id, dim_id, x). less: pairs a < b only.

    A dimension with more than ``HOT`` entries on the left is dealt into as many parts, and its right entries go to each of them."""
    keys = [*scope, "dim_id"]
    a = left.select(*keys, F.col("vec_id").alias("a"), F.col("x").alias("xa"))
    b = right.select(*keys, F.col("vec_id").alias("b"), F.col("x").alias("xb"))
    # dimensions that are hot are few: their entries over HOT is a bound on their number
    hot = a.groupBy(*keys).agg(F.ceil(F.count("*") / HOT).cast("int").alias("parts")).where("parts > 1")
    a = a.join(hot, keys, "left").withColumn("part", F.coalesce(F.pmod(F.xxhash64("a"), "parts"), F.lit(0)).cast("int")).drop("parts")
    b = b.join(hot, keys, "left").withColumn("part", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1))).drop("parts")
    met = a.join(b, [*keys, "part"])
    return (met.where("a < b") if less else met).groupBy(*scope, "a", "b").agg(F.sum(F.col("xa") * F.col("xb")).alias("dot"))


def with_norms(pairs: DataFrame, left: DataFrame, right: DataFrame, scope: tuple = ()) -> DataFrame:
    """Pairs with na, nb, the squared norms of their vectors."""
    na, nb = norms(left.select(*scope, "vec_id", "x")), norms(right.select(*scope, "vec_id", "x"))
    return pairs.join(na.withColumnsRenamed({"vec_id": "a", "norm2": "na"}), [*scope, "a"]).join(nb.withColumnsRenamed({"vec_id": "b", "norm2": "nb"}), [*scope, "b"])

def alike(entries: DataFrame, scope: tuple = ()) -> DataFrame:
    """(*scope, vec_id, rep): every vector with the smallest vec_id of its scope that has exactly its entries (by SHA-256), in all windows if these are no scope."""
    rest = sorted(c for c in entries.columns if c not in (*scope, "vec_id"))
    whole = F.sha2(F.to_json(F.sort_array(F.collect_list(F.struct(*rest)))), 256).alias("whole")
    own = entries.groupBy(*scope, "vec_id").agg(whole)
    return own.join(own.groupBy(*scope, "whole").agg(F.min("vec_id").alias("rep")), [*scope, "whole"]).select(*scope, "vec_id", "rep")


def classes(entries: DataFrame, scope: tuple = ()) -> tuple[DataFrame, DataFrame]:
    """(entries of the vectors that stand for those alike, (*scope, vec_id, n): how many each stands for)."""
    sizes = cut_lineage(alike(entries, scope).groupBy(*scope, F.col("rep").alias("vec_id")).agg(F.count("*").alias("n")))
    return entries.join(sizes.drop("n"), [*scope, "vec_id"], "left_semi"), sizes


def counted_angles(entries: DataFrame, scope: tuple = ()) -> DataFrame:
    """(*scope, dot, na, nb, angle, n): as ``pair_angles``, but pairs of the same two classes of vectors alike are one row, with their number n."""
    kept, sizes = classes(entries, scope)
    count = lambda c: sizes.withColumnsRenamed({"vec_id": c, "n": f"n_{c}"})
    apart = pair_angles(kept, scope).join(count("a"), [*scope, "a"]).join(count("b"), [*scope, "b"]).withColumn("n", F.col("n_a") * F.col("n_b"))
    own = norms(kept.select(*scope, "vec_id", "x")).join(sizes.where("n > 1"), [*scope, "vec_id"])
    n2 = F.col("norm2")
    inside = own.select(*scope, n2.alias("dot"), n2.alias("na"), n2.alias("nb"), G.angle(n2, n2, n2).alias("angle"), F.expr("n * (n - 1) div 2").alias("n"))
    return apart.select(*inside.columns).unionByName(inside)


def pair_angles(entries: DataFrame, scope: tuple = ()) -> DataFrame:
    """(*scope, a, b, dot, na, nb, angle) for a < b of one scope; pairs without a common dimension are at a right angle and left out."""
    found = with_norms(dots(entries, entries, scope, less=True), entries, entries, scope)
    return found.select(*scope, "a", "b", "dot", "na", "nb", G.angle(F.col("dot"), F.col("na"), F.col("nb")).alias("angle"))


def compatible_pairs(entries: DataFrame, theta: float, scope: tuple = ()) -> DataFrame:
    """Pairs a < b of one scope within theta, by the inverted index."""
    return pair_angles(entries, scope).where(G.within(F.col("dot"), F.col("na"), F.col("nb"), theta)).select(*scope, "a", "b")


#: vectors of a block and bytes of its dense form, pairs that are held against each other in one step
BLOCK, BLOCK_BYTES, STRIP = 8000, 1 << 26, 1 << 22


def prefixes(entries: DataFrame, theta: float) -> DataFrame:
    """(vec_id, dim_id, x, lead) of non-negative vectors; lead: dimensions from rare to common, up to where what is left of the vector is too short to reach
    the cosine by itself, so vectors within theta share one that leads in both."""
    df = entries.groupBy("dim_id").agg(F.count("*").alias("df"))
    w = Window.partitionBy("vec_id").orderBy("df", "dim_id")
    square = F.col("x") * F.col("x")
    left, whole = F.sum(square).over(w.rowsBetween(0, Window.unboundedFollowing)), F.sum(square).over(Window.partitionBy("vec_id"))
    ranked = entries.join(df, "dim_id").withColumns({"left": left, "whole": whole})
    return ranked.select("vec_id", "dim_id", "x", (F.col("left") >= (math.cos(theta) ** 2 - 1e-9) * F.col("whole")).alias("lead"))


def links(entries: DataFrame, theta: float, prefix: bool = False) -> DataFrame:
    """(vec_id, class_id, n_links): each vector with the smallest one of its entries and the number of other vectors within theta, copies included.

    One vector stands for those alike. Blocks of vectors meet each other as dense matrices in tasks, so no pair is a row; a vector goes once to each other
    block. Exact where dot products are (counts); vectors without an entry over or under zero are left out. prefix: only pairs that share a dimension of both
    ``prefixes`` count as candidates, of which the dot products decide; for non-negative vectors these are all."""
    entries = cut_lineage(entries.where("x <> 0"))
    reps = cut_lineage(alike(entries))
    sizes = reps.groupBy(F.col("rep").alias("vec_id")).agg(F.count("*").alias("n"))
    whole = prefixes(entries, theta) if prefix else entries.withColumn("lead", F.lit(True))
    whole = whole.join(sizes, "vec_id").groupBy("vec_id", "n").agg(F.collect_list(F.struct("dim_id", F.col("x").cast("double").alias("x"), "lead")).alias("f"))
    packed = cut_lineage(whole.select("vec_id", "n", F.col("f.dim_id").alias("dims"), F.col("f.x").alias("xs"), F.col("f.lead").alias("leads")))
    dims = entries.agg(F.count_distinct("dim_id")).first()[0]
    size = max(64, min(BLOCK, BLOCK_BYTES // (8 * max(1, dims))))
    blocks = max(1, -(-packed.count() // size))
    dealt = packed.withColumn("block", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    dealt = dealt.select(F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", "vec_id", "n", "dims", "xs", "leads")
    cos = math.cos(theta)

    def met(key: tuple, table: pa.Table) -> pa.Table:
        ids, n, block = (table.column(c).to_numpy() for c in ("vec_id", "n", "block"))
        names = table.column("dims").combine_chunks().flatten().dictionary_encode()
        row = np.repeat(np.arange(len(ids)), pc.list_value_length(table.column("dims")).to_numpy())
        wide = np.zeros((len(ids), len(names.dictionary)))
        wide[row, names.indices.to_numpy()] = table.column("xs").combine_chunks().flatten().to_numpy()
        lead = np.zeros(wide.shape if prefix else (0, 0), np.float32)
        if prefix:
            lead[row, names.indices.to_numpy()] = table.column("leads").combine_chunks().flatten().to_numpy(zero_copy_only=False)
        norm2, count = (wide * wide).sum(1), np.zeros(len(ids), np.int64)
        lo, hi = key[0].as_py(), key[1].as_py()
        one, other = np.flatnonzero(block == lo), np.flatnonzero(block == hi)
        step = max(1, STRIP // max(1, len(other)))
        for k in range(0, len(one), step):
            some = one[k : k + step]
            near = wide[some] @ wide[other].T >= cos * np.sqrt(norm2[some, None] * norm2[None, other])
            if prefix:
                near &= lead[some] @ lead[other].T > 0
            if lo == hi:
                near[np.arange(len(some)), k + np.arange(len(some))] = False
            count[some] += near @ n[other]
            if lo < hi:
                count[other] += n[some] @ near
        return pa.table({"vec_id": ids, "links": count})

    found = dealt.groupBy("lo", "hi").applyInArrow(met, "vec_id long, links long").groupBy("vec_id").agg(F.sum("links").alias("links"))
    found = found.join(sizes, "vec_id").select(F.col("vec_id").alias("rep"), (F.col("links") + F.col("n") - 1).alias("n_links"))
    return reps.join(found, "rep").select("vec_id", F.col("rep").alias("class_id"), "n_links")


#: vectors of a block of a scope, dimensions that are dense at a time
SIDE, COLUMNS = 2000, 1024


def compatible_counts(classes: DataFrame, theta: float, scope: tuple) -> DataFrame:
    """(*scope, good): pairs of vectors of one scope within theta; classes: (*scope, vec_id, times, dims, xs), a row for each ``times`` vectors alike.

    The vectors of a scope are dealt into blocks that meet as dense matrices in tasks, so no pair is a row; a vector goes once to each other block of its scope.
    Exact where dot products are (counts)."""
    blocks = classes.groupBy(*scope).agg(F.ceil(F.count("*") / F.lit(SIDE)).cast("int").alias("blocks"))
    dealt = classes.join(blocks, list(scope)).withColumn("block", F.pmod(F.xxhash64("vec_id"), "blocks").cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    dealt = dealt.select(*scope, F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", "times", "dims", "xs")
    cos = math.cos(theta)

    def met(key: tuple, table: pa.Table) -> pa.Table:
        n, block = (table.column(c).to_numpy().astype(float) for c in ("times", "block"))
        names, x = table.column("dims").combine_chunks().flatten().dictionary_encode(), table.column("xs").combine_chunks().flatten().to_numpy()
        row, column = np.repeat(np.arange(len(n)), pc.list_value_length(table.column("dims")).to_numpy()), names.indices.to_numpy()
        lo, hi = key[-2].as_py(), key[-1].as_py()
        one, other = np.flatnonzero(block == lo), np.flatnonzero(block == hi)
        dots, order = np.zeros((len(one), len(other))), np.argsort(column, kind="stable")
        for begin in range(0, len(names.dictionary), COLUMNS):
            part = order[slice(*np.searchsorted(column, (begin, begin + COLUMNS), sorter=order))]
            wide = np.zeros((len(n), min(COLUMNS, len(names.dictionary) - begin)))
            wide[row[part], column[part] - begin] = x[part]
            dots += wide[one] @ wide[other].T
        norm2 = np.bincount(row, x * x, len(n))
        near = dots >= cos * np.sqrt(norm2[one, None] * norm2[None, other])
        if lo == hi:
            np.fill_diagonal(near, False)
        good = int(n[one] @ (near @ n[other]))
        if lo == hi:
            good = good // 2 + int((n * (n - 1)).sum()) // 2
        return pa.table({**{c: pa.array([v.as_py()], table.schema.field(c).type) for c, v in zip(scope, key, strict=False)}, "good": pa.array([good], pa.int64())})

    kinds = ", ".join(f"{c} {classes.schema[c].dataType.simpleString()}" for c in scope)
    return dealt.groupBy(*scope, "lo", "hi").applyInArrow(met, f"{kinds}, good long").groupBy(*scope).agg(F.sum("good").alias("good"))


#: vectors of a block of ``meet``, pairs of a strip that stays in a cache
MEET, CACHED = 4000, 1 << 17


def _dense(row: np.ndarray, column: np.ndarray, x: np.ndarray, order: np.ndarray, begin: int, rows: int, width: int) -> np.ndarray:
    """Columns from begin on of entries, of which order sorts the columns."""
    part = order[slice(*np.searchsorted(column, (begin, begin + width), sorter=order))]
    out = np.zeros((rows, width))
    out[row[part], column[part] - begin] = x[part]
    return out


def meet(rows: DataFrame, scope: tuple, work, kind: T.StructType, right: DataFrame | None = None) -> DataFrame:
    """Rows of work(strips) -> record batches without the scope, for each two blocks of a scope; rows: (*scope, vec_id, ..., dims, xs). right: rows of the same
    columns, whose blocks those of the others meet instead. Vectors are dealt into blocks by their id, or by a number ``deal`` where rows have it.

    A strip is (left, right, dots, skip): columns of some vectors of one block and of all of the other by name, with ``norm2``, their dot products, and
    the place of the first left vector among the right ones if the blocks are the same, else None. So no pair is a row unless work makes it one, and a
    vector goes once to each other block of its scope."""
    own = [c for c in rows.columns if c not in (*scope, "dims", "xs", "deal")]
    by = F.col("deal") if "deal" in rows.columns else F.xxhash64("vec_id")
    keys = scope or ("_all",)
    rows = rows if scope else rows.withColumn("_all", F.lit(0))
    right = right if right is None or scope else right.withColumn("_all", F.lit(0))
    groups = [*keys, "lo", "hi"]

    def blocks(df: DataFrame, name: str) -> DataFrame:
        return df.groupBy(*keys).agg(F.ceil(F.count("*") / F.lit(MEET)).cast("int").alias(name))

    def deal(df: DataFrame, mine: str, theirs: str, side: int) -> DataFrame:
        sizes = blocks(rows, "blocks") if right is None else blocks(rows, "blocks").join(blocks(right, "others"), list(keys))
        spread = F.explode(F.sequence(F.lit(0), F.col(theirs) - 1))
        found = df.join(sizes, list(keys)).withColumn("block", F.pmod(by, mine).cast("int")).withColumn("other", spread)
        lo, hi = (F.least("block", "other"), F.greatest("block", "other")) if right is None else (F.col("block"), F.col("other"))[:: -1 if side else 1]
        return found.select(*keys, lo.alias("lo"), hi.alias("hi"), F.col("block") if right is None else F.lit(side).alias("block"), *own, "dims", "xs")

    dealt = deal(rows, "blocks", "blocks", 0) if right is None else deal(rows, "blocks", "others", 0).unionByName(deal(right, "others", "blocks", 1))

    twins = right is None

    def strips(table: pa.Table) -> Iterator[tuple]:
        columns = {c: table.column(c).to_numpy() for c in own}
        names, x = table.column("dims").combine_chunks().flatten().dictionary_encode(), table.column("xs").combine_chunks().flatten().to_numpy()
        row, column = np.repeat(np.arange(len(table)), pc.list_value_length(table.column("dims")).to_numpy()), names.indices.to_numpy()
        columns["norm2"], order, dims = np.bincount(row, x * x, len(table)), np.argsort(column, kind="stable"), len(names.dictionary)
        block = table.column("block").to_numpy()
        lo, hi = (table.column(c)[0].as_py() for c in ("lo", "hi")) if twins else (0, 1)
        one, other = np.flatnonzero(block == lo), np.flatnonzero(block == hi)
        facing = {c: v[other] for c, v in columns.items()}
        wide = lambda begin: _dense(row, column, x, order, begin, len(table), min(COLUMNS, dims - begin))
        step = max(1, (CACHED if dims <= COLUMNS else STRIP) // max(1, len(other)))
        kept = wide(0) if dims <= COLUMNS else None
        across = None if kept is None else np.ascontiguousarray(kept[other].T)
        for k in range(0, len(one), step):
            some = one[k : k + step]
            if kept is not None:
                dots = kept[some] @ across
            else:
                dots = np.zeros((len(some), len(other)))
                for begin in range(0, dims, COLUMNS):
                    part = wide(begin)
                    dots += part[some] @ part[other].T
            yield {c: v[some] for c, v in columns.items()}, facing, dots, k if lo == hi else None

    def done(held: list) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(held)
        same = [table.column(c)[0] for c in scope]
        for out in work(strips(table)):
            if len(out):
                yield pa.RecordBatch.from_arrays([*(pa.repeat(v, len(out)) for v in same), *out.columns], [*scope, *out.schema.names])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []
        for batch in batches:
            if not len(batch):
                continue
            if held and any(held[-1].column(c)[-1] != batch.column(c)[0] for c in groups):
                yield from done(held)
                held = []
            new = np.zeros(len(batch) - 1, bool)
            for c in groups:
                new |= pc.not_equal(batch.column(c).slice(1), batch.column(c).slice(0, len(batch) - 1)).to_numpy(zero_copy_only=False)
            cuts = [0, *(np.flatnonzero(new) + 1).tolist(), len(batch)]
            for begin, end in zip(cuts, cuts[1:], strict=False):
                if begin:
                    yield from done(held)
                    held = []
                held.append(batch.slice(begin, end - begin))
        if held:
            yield from done(held)

    n = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    out = T.StructType([*(rows.schema[c] for c in scope), *kind.fields])
    return dealt.repartition(n, *groups).sortWithinPartitions(*groups).mapInArrow(run, out)


def listed(entries: DataFrame, scope: tuple = ()) -> DataFrame:
    """(*scope, vec_id, dims, xs) of entries (*scope, vec_id, dim_id, x)."""
    found = entries.groupBy(*scope, "vec_id").agg(F.sort_array(F.collect_list(F.struct("dim_id", F.col("x").cast("double").alias("x")))).alias("f"))
    return found.select(*scope, "vec_id", F.col("f.dim_id").alias("dims"), F.col("f.x").alias("xs"))


def cosines(left: dict, right: dict, dots: np.ndarray) -> np.ndarray:
    """Cosines of a strip, exactly 1 or -1 for parallel vectors of counts."""
    out = dots / np.sqrt(left["norm2"])[:, None]
    out /= np.sqrt(right["norm2"])[None]
    close = np.nonzero(np.abs(out) > 1 - 1e-12)
    if len(close[0]):
        dot = dots[close]
        exact = dot * dot == left["norm2"][close[0]] * right["norm2"][close[1]]
        out[close] = np.where(exact, np.sign(dot), np.clip(out[close], -1, 1))
    return out


def farthest(entries: DataFrame, scope: tuple) -> DataFrame:
    """(*scope, vec_id, other, cosine): the other vector of its scope with the least cosine to each, as dense blocks; of equal ones any. A vector alone is left out."""
    rows = cut_lineage(listed(entries, scope))
    ids = rows.schema["vec_id"].dataType
    kind = T.StructType([T.StructField("vec_id", ids), T.StructField("other", ids), T.StructField("cosine", T.DoubleType())])

    def work(strips: Iterator[tuple]) -> Iterator[pa.RecordBatch]:
        # right vectors are met by several strips, so their least ones are kept
        over, where = None, None
        for left, right, dots, skip in strips:
            cosine = cosines(left, right, dots)
            if skip is not None:
                cosine[np.arange(len(cosine)), skip + np.arange(len(cosine))] = 2.0
            at = cosine.argmin(1)
            least = cosine[np.arange(len(at)), at]
            keep = least <= 1
            yield pa.RecordBatch.from_arrays([pa.array(left["vec_id"][keep]), pa.array(right["vec_id"][at[keep]]), pa.array(least[keep])], ["vec_id", "other", "cosine"])
            if skip is None:
                at = cosine.argmin(0)
                least = cosine[at, np.arange(len(at))]
                if over is None:
                    over, where, names = least, left["vec_id"][at], right["vec_id"]
                else:
                    less = least < over
                    over, where = np.where(less, least, over), np.where(less, left["vec_id"][at], where)
        if over is not None:
            yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(where), pa.array(over)], ["vec_id", "other", "cosine"])

    found = meet(rows, scope, work, kind).groupBy(*scope, "vec_id").agg(F.min(F.struct("cosine", "other")).alias("m"))
    return found.select(*scope, "vec_id", "m.other", "m.cosine")


def compatible_pairs_prefix(entries: DataFrame, theta: float) -> DataFrame:
    """The same for non-negative vectors, indexing prefixes only: dimensions from rare to common, up to where
    what is left of the vector is too short to reach the cosine by itself. Heavy dimensions fall out of almost all prefixes."""
    df = entries.groupBy("dim_id").agg(F.count("*").alias("df"))
    w = Window.partitionBy("vec_id").orderBy("df", "dim_id")
    left = F.sum(F.col("x") * F.col("x")).over(w.rowsBetween(0, Window.unboundedFollowing))
    prefix = unit(entries).join(df, "dim_id").withColumn("left", left).where(F.col("left") >= math.cos(theta) ** 2 - 1e-9).select("vec_id", "dim_id")
    a, b = prefix.select(F.col("vec_id").alias("a"), "dim_id"), prefix.select(F.col("vec_id").alias("b"), "dim_id")
    candidates = a.join(b, "dim_id").where("a < b").select("a", "b").distinct()
    xa, xb = entries.select(F.col("vec_id").alias("a"), "dim_id", F.col("x").alias("xa")), entries.select(F.col("vec_id").alias("b"), "dim_id", F.col("x").alias("xb"))
    found = candidates.join(xa, "a").join(xb, ["b", "dim_id"]).groupBy("a", "b").agg(F.sum(F.col("xa") * F.col("xb")).alias("dot"))
    n = norms(entries)
    found = found.join(n.select(F.col("vec_id").alias("a"), F.col("norm2").alias("na")), "a").join(n.select(F.col("vec_id").alias("b"), F.col("norm2").alias("nb")), "b")
    return found.where(G.within(F.col("dot"), F.col("na"), F.col("nb"), theta)).select("a", "b")


def index(entries: DataFrame, base: DataFrame, direction: DataFrame, tau1: int, tau2: int, span: float = math.pi / 2) -> DataFrame:
    """(vec_id, alpha, gamma, flat, ring, sector) from two dot products with a base vector and a direction at a right angle to it.

    base, direction: unit entries (dim_id, x) of one vector each, broadcast."""
    b, d = (F.broadcast(t.select("dim_id", F.col("x").alias(f"x{k}"))) for k, t in enumerate((base, direction)))
    both = entries.join(b, "dim_id", "left").join(d, "dim_id", "left")
    sums = both.groupBy("vec_id").agg(*(F.sum(F.col("x") * F.coalesce(f"x{k}", F.lit(0.0))).alias(f"d{k}") for k in (0, 1)), F.sum(F.col("x") * F.col("x")).alias("n2"))
    alpha = F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), F.col("d0") / F.sqrt("n2"))))
    out = sums.withColumn("alpha", alpha).withColumn("flat", F.sin("alpha") < 1e-9)
    gamma = F.when(F.col("flat"), F.lit(0.0)).otherwise(F.acos(F.least(F.lit(1.0), F.greatest(F.lit(-1.0), F.col("d1") / F.sqrt("n2") / F.sin("alpha")))))
    return out.withColumn("gamma", gamma).select("vec_id", "alpha", "gamma", "flat", G.ring(F.col("alpha"), tau1, span).alias("ring"), G.sector(F.col("gamma"), tau2).alias("sector"))


def sample(entries: DataFrame, vectors: int) -> DataFrame:
    """Entries of about so many vectors: those whose hash is small enough, so any partitioning gives the same ones. For pivots and checks."""
    n = entries.agg(F.approx_count_distinct("vec_id")).first()[0]
    share = min(1.0, vectors / max(1, n))
    return entries.where(F.pmod(F.xxhash64(F.lit("sample"), "vec_id"), F.lit(1 << 30)) < int(share * (1 << 30)))


def anchors(entries: DataFrame, first: int, second: int) -> tuple[DataFrame, DataFrame]:
    """Base (unit vector ``first``) and direction (what of ``second`` is at a right angle to it, as a unit vector)."""
    u = unit(entries.where(F.col("vec_id").isin(first, second)))
    a, b = (u.where(F.col("vec_id") == k).select("dim_id", F.col("x").alias(n)) for k, n in ((first, "xa"), (second, "xb")))
    both = a.join(b, "dim_id", "full_outer").select("dim_id", F.coalesce("xa", F.lit(0.0)).alias("xa"), F.coalesce("xb", F.lit(0.0)).alias("xb"))
    dot = both.agg(F.sum(F.col("xa") * F.col("xb")).alias("dot"))
    rest = both.crossJoin(dot).select("dim_id", (F.col("xb") - F.col("dot") * F.col("xa")).alias("r"))
    norm = rest.agg(F.sqrt(F.sum(F.col("r") * F.col("r"))).alias("norm"))
    return a.withColumnRenamed("xa", "x"), rest.crossJoin(norm).select("dim_id", (F.col("r") / F.col("norm")).alias("x"))

"""Connected components of an edge table, in rounds of aggregates; lineage cuts; statistics of keys that may be hot."""

from __future__ import annotations

import tempfile

import pyspark.sql.functions as F
from pyspark.sql import DataFrame, Window

#: parts into which the rows of one key are dealt before they are brought together
SALTS = 64


def cut_lineage(df: DataFrame) -> DataFrame:
    """Reliable checkpoint in the folder the session names. A local session without one gets a folder of its own; on a cluster that would be lost
    with an executor, so it is an error there."""
    spark = df.sparkSession
    if not spark.conf.get("spark.checkpoint.dir", None) and spark.sparkContext.getCheckpointDir() is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir is not set: it has to name a folder that driver and executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint()


def salted(rows: DataFrame, keys: list[str], by: str, **stats) -> DataFrame:
    """rows with statistics of their key; stats: name=(aggregate of rows, function that brings the parts' results together).

    A key's rows are dealt into ``SALTS`` parts by the column ``by``. Each part is aggregated where its rows are, and only the parts' results, at most
    ``SALTS`` a key, meet in one place and go back to the parts: no task ever holds all rows of a hot key."""
    dealt = rows.withColumn("_salt", F.pmod(F.xxhash64(by), F.lit(SALTS)).cast("int"))
    parts = dealt.groupBy(*keys, "_salt").agg(*(aggregate.alias(name) for name, (aggregate, _) in stats.items()))
    own = Window.partitionBy(*keys)
    whole = parts.select(*keys, "_salt", *(together(name).over(own).alias(name) for name, (_, together) in stats.items()))
    return dealt.join(whole, [*keys, "_salt"]).drop("_salt")


def components(edges: DataFrame, max_rounds: int = 60) -> DataFrame:
    """(node, root) of every node of the edges (src, dst); root: the smallest node it reaches.

    Each round replaces a node's edges by edges to its smallest neighbour, first for larger neighbours, then for all, until only stars are left.
    Rounds grow with the logarithm of the longest path; if ``max_rounds`` do not do, that is an error. A node's neighbours, however many, are
    dealt into parts, which learn the smallest one of all."""
    edges = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst")).where("src <> dst")
    edges = cut_lineage(edges.select(F.greatest("src", "dst").alias("src"), F.least("src", "dst").alias("dst")).distinct())
    before = None
    for _ in range(max_rounds):
        both = edges.unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
        # larger neighbours of each node go to the smallest of its neighbourhood
        known = salted(both, ["src"], "dst", low=(F.min("dst"), F.min)).select("src", "dst", F.least("src", "low").alias("low"))
        large = known.where("dst > src").select(F.col("dst").alias("src"), F.col("low").alias("dst")).where("src <> dst").distinct()
        # then smaller neighbours and the node itself go to the smallest neighbour
        near = salted(large, ["src"], "dst", low=(F.min("dst"), F.min))
        small = near.select(F.col("dst").alias("src"), F.col("low").alias("dst")).where("src <> dst")
        edges = cut_lineage(small.unionByName(near.select("src", F.col("low").alias("dst"))).distinct())
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("src", "dst").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    else:
        raise RuntimeError(f"components are not settled after {max_rounds} rounds")
    # a star's centre is the root of its points and its own
    points = edges.select(F.col("src").alias("node"), F.col("dst").alias("root"))
    return points.unionByName(points.select(F.col("root").alias("node"), "root").distinct())

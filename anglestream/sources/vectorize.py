"""From tables to entries (ts, vec_id, dim_id, weight): one row per behaviour of an entity towards a feature."""

from __future__ import annotations

import pyspark.sql.functions as F
from pyspark.sql import DataFrame

WORD = r"[^\p{L}]+"


def from_events(events: DataFrame, feature: str = "type") -> DataFrame:
    k = F.get_json_object("props", "$.k").try_cast("int")
    dim = {"type": F.col("event_type"), "k": k.cast("string"), "type_k": F.concat_ws(":", "event_type", F.floor(k / 10).cast("string")), "type_third": F.concat_ws(":", "event_type", F.floor(k * 3 / 100).cast("string"))}[feature]
    return events.select("ts", F.col("user_id").alias("vec_id"), dim.alias("dim_id"), F.lit(1.0).alias("weight")).where("dim_id is not null")


def from_text(rows: DataFrame, id_column: str, text: str = "text") -> DataFrame:
    """Words: lower case, split at anything but letters."""
    words = rows.select(F.col(id_column).alias("vec_id"), F.explode(F.split(F.lower(F.coalesce(text, F.lit(""))), WORD)).alias("dim_id"))
    return words.where("dim_id <> ''").select(F.lit(None).cast("timestamp_ntz").alias("ts"), "vec_id", "dim_id", F.lit(1.0).alias("weight"))


def from_pages(pages: DataFrame) -> DataFrame:
    """Host of a page by link target."""
    links = pages.select(F.parse_url("url", F.lit("HOST")).alias("host"), F.explode(F.regexp_extract_all("html", F.lit(r'<a href="([^"]*)"'), F.lit(1))).alias("dim_id"))
    return links.select(F.lit(None).cast("timestamp_ntz").alias("ts"), F.xxhash64("host").alias("vec_id"), "dim_id", F.lit(1.0).alias("weight"))


def from_orders(orders: DataFrame, lineitem: DataFrame, part: DataFrame, by: str = "p_type") -> DataFrame:
    lines = lineitem.select("l_orderkey", "l_partkey").join(part.select("p_partkey", by), F.col("l_partkey") == F.col("p_partkey"))
    bought = lines.join(orders.select("o_orderkey", "o_custkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    return bought.select(F.col("o_orderdate").alias("ts"), F.col("o_custkey").alias("vec_id"), F.col(by).cast("string").alias("dim_id"), F.lit(1.0).alias("weight"))


def from_supply(lineitem: DataFrame, orders: DataFrame, customer: DataFrame, part: DataFrame | None = None) -> DataFrame:
    """Supplier by customer nation, or by (brand, nation) where part is given."""
    paths = lineitem.select("l_orderkey", "l_suppkey", "l_partkey", "l_shipdate").join(orders.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    paths = paths.join(customer.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    dim = F.col("c_nationkey").cast("string")
    if part is not None:
        paths = paths.join(part.select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
        dim = F.concat_ws(":", "p_brand", dim)
    return paths.select(F.col("l_shipdate").alias("ts"), F.col("l_suppkey").alias("vec_id"), dim.alias("dim_id"), F.lit(1.0).alias("weight"))


def from_dense(rows: DataFrame, id_column: str, array: str) -> DataFrame:
    flat = rows.select(F.col(id_column).alias("vec_id"), F.posexplode(array).alias("pos", "value"))
    return flat.select(F.lit(None).cast("timestamp_ntz").alias("ts"), "vec_id", F.col("pos").cast("string").alias("dim_id"), F.col("value").cast("double").alias("weight"))


def weigh(entries: DataFrame, scheme: str = "count") -> DataFrame:
    """Entries (vec_id, dim_id, x) under another weighting: count, binary or tfidf."""
    if scheme == "count":
        return entries
    if scheme == "binary":
        return entries.withColumn("x", F.lit(1.0))
    n = entries.agg(F.count_distinct("vec_id").alias("n"))
    df = entries.groupBy("dim_id").agg(F.count_distinct("vec_id").alias("df"))
    return entries.join(df, "dim_id").crossJoin(F.broadcast(n)).withColumn("x", F.col("x") * F.log((1 + F.col("n")) / (1 + F.col("df")))).drop("df", "n")


def encode_dimensions(entries: DataFrame) -> DataFrame:
    """Stable 64-bit number of each dimension, with how many names share it (1 everywhere unless a hash collides)."""
    return entries.select("dim_id").distinct().withColumn("d", F.xxhash64("dim_id")).withColumn("shared", F.count("*").over(_by("d")))


def _by(*columns):
    from pyspark.sql import Window

    return Window.partitionBy(*columns)

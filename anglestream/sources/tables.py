"""Reading tables and event files, and writing state and results."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from anglestream import schema


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_events(spark: SparkSession, path: str, fmt: str = "parquet", kind: str = schema.EVENT) -> DataFrame:
    """Events in parquet, csv, json or orc, with a declared schema; text: one JSON event per line."""
    if fmt == "text":
        import pyspark.sql.functions as F

        return spark.read.text(path).select(F.from_json("value", kind).alias("e")).select("e.*")
    reader = spark.read.schema(kind)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def save_state(df: DataFrame, path: str) -> None:
    """One partition per window; a window that is written again replaces its own partition only."""
    df.write.mode("overwrite").option("partitionOverwriteMode", "dynamic").partitionBy("window_id").parquet(path)


def export(df: DataFrame, path: str, fmt: str = "parquet") -> None:
    writer = df.write.mode("overwrite")
    (writer.option("header", True) if fmt == "csv" else writer).format(fmt).save(path)

"""Session helpers of the operators of this subpackage."""

from __future__ import annotations

import tempfile
from collections.abc import Iterator

import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.plans.components import salted


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def shared_folder(spark: SparkSession) -> str:
    """Folder that driver and executors share: the session's checkpoint folder. A local session without one gets a folder of its own; on a cluster
    that would be lost with an executor, so it is an error there."""
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if folder is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir is not set: it has to name a folder that driver and executors share")
        folder = tempfile.mkdtemp(prefix="checkpoints-")
        spark.sparkContext.setCheckpointDir(folder)
    return folder


def persist_checkpoint(df: DataFrame) -> DataFrame:
    """Cuts lineage in the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def salted_first(rows: DataFrame, key, value: str, name: str) -> DataFrame:
    """rows with ``name``: the least ``value`` of each key (a column or several), however many rows a key has."""
    return salted(rows, [key] if isinstance(key, str) else list(key), value, **{name: (F.min(value), F.min)})


def unused(df: DataFrame, *names: str) -> list[str]:
    """Names like these that the table has not."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name = "_" + name
        out.append(name)
        taken.add(name.lower())
    return out


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def ascii_lower(column) -> F.Column:
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    return F.translate(column, upper, upper.lower())


def packed_rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(doc, text) -> (doc, z): texts in Zstandard frames, for a shuffle of a third fewer bytes than Spark's block codec writes."""
    import zstandard

    pack = zstandard.ZstdCompressor(level=1).compress
    for batch in batches:
        texts = batch.column("text").fill_null("").cast(pa.binary()).to_pylist()
        yield pa.RecordBatch.from_arrays([batch.column("doc"), pa.array([pack(x) for x in texts], pa.binary())], ["doc", "z"])


def unpacked(column: pa.Array) -> pa.Array:
    import zstandard

    unpack = zstandard.ZstdDecompressor().decompress
    return pa.array([unpack(x) for x in column.to_pylist()], pa.binary()).cast(pa.string())

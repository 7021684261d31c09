"""Selection of target-like documents by importance resampling.

Two generative models over hashed word unigrams, word bigrams and byte trigrams are counted: one of texts trusted as a target
(``labels.quality`` = 1, a bounded sample of them), one of all texts. A document's log weight is the log
ratio of the two models over its n-grams. Adding independent Gumbel noise to the log weights and taking
the k largest is sampling k documents without replacement in proportion to their weights.

The k-th largest key is found by narrowing ranges: keys are taken in fixed point, and each
round counts 65,536 ranges over all rows with a combined aggregate. No sort, no single task, and an exact
cut; equal keys are settled by a hash of doc_id, and rows that are equal in that too by their place in the checkpointed table, each
narrowed the same way. Noise comes from a hash of doc_id and seed, so a lost task redraws the same.

k is a share of the rows. Its default is one minus the share of mixture that the ratio does not favour: the share
of documents whose mean log ratio per n-gram is at least ``FLOOR``, so that nothing target-like has to go.

Defined results: a null or empty text has log weight minus infinity and is taken last; a null doc_id draws the noise of the hash seed; rows that
repeat a doc_id have the same noise, and those with the same text too are taken by their place; exactly k rows are selected, whatever repeats.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm import kernel
from anglestream.llm.quality_rules import BUCKETS
from anglestream.llm.shared import documents, persist_checkpoint

TARGET = 20_000
SEED = 1
#: mean log ratio per n-gram from which a document counts as target-like: raw text as a whole lies at minus the divergence of the two
#: models, so a little under 0 where most of it is good. On sf0.1 it takes all trusted documents and 3 % of the untrusted.
FLOOR = -0.03
ROUND_BITS = 16
#: fixed-point key of documents without n-grams; log weights stay under 2**40
LEAST = -(1 << 61)


def ngram_buckets(chunk: kernel.Chunk) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(row, bucket) of the n-grams of each kind."""
    words, rows = chunk.word_hashes(), chunk.word_rows()
    shift = kernel.U(64 - (BUCKETS.bit_length() - 1))
    for n in (1, 2):
        start, h = chunk.ngrams(words, n, n)
        yield rows[start], (h >> shift).astype(np.int64)
    left = np.repeat(chunk.offsets[1:], np.diff(chunk.offsets)) - np.arange(len(chunk.data))
    at = np.flatnonzero(left >= 3)
    data = chunk.data.astype(kernel.U)
    code = (data[at] << kernel.U(16)) | (data[np.minimum(at + 1, len(data) - 1)] << kernel.U(8)) | data[np.minimum(at + 2, len(data) - 1)] if len(at) else np.empty(0, kernel.U)
    yield np.repeat(np.arange(chunk.n), np.diff(chunk.offsets))[at], (kernel.mix(code + kernel.U(1 << 32)) >> shift).astype(np.int64)


def labelled_ids(labels: DataFrame, column: str, value: int, limit: int) -> np.ndarray:
    rows = labels.where((F.col(column) == value) & F.col("doc_id").isNotNull()).select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit).collect()
    return np.sort(np.array([r[0] for r in rows], np.int64))


def member(ids: np.ndarray, sorted_ids: np.ndarray) -> np.ndarray:
    if not len(sorted_ids):
        return np.zeros(len(ids), bool)
    at = np.minimum(np.searchsorted(sorted_ids, ids), len(sorted_ids) - 1)
    return sorted_ids[at] == ids


def fit(docs: DataFrame, labels: DataFrame) -> np.ndarray:
    """Log ratio of the target's and the corpus' bucket probabilities."""
    target = labelled_ids(labels, "quality", 1, TARGET)

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, trusted = np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, np.int64)
        for batch in batches:
            wanted = member(batch.column("doc_id").cast(pa.int64()).fill_null(-1).to_numpy(zero_copy_only=False), target) & batch.column("doc_id").is_valid().to_numpy(zero_copy_only=False)
            for chunk in kernel.chunks(batch.column("text")):
                for row, bucket in ngram_buckets(chunk):
                    raw += np.bincount(bucket, minlength=BUCKETS)
                    trusted += np.bincount(bucket[wanted[chunk.row + row]], minlength=BUCKETS)
        some = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(raw[some]), pa.array(trusted[some])], ["bucket", "raw", "trusted"])

    counts = docs.select("doc_id", "text").mapInArrow(count, "bucket long, raw long, trusted long").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("trusted").alias("trusted")).toPandas()
    raw, trusted = np.ones(BUCKETS), np.ones(BUCKETS)
    raw[counts["bucket"]] += counts["raw"]
    trusted[counts["bucket"]] += counts["trusted"]
    return np.log(trusted / trusted.sum()) - np.log(raw / raw.sum())


def weighted(docs: DataFrame, ratio: np.ndarray) -> DataFrame:
    """doc_id, log_weight and n_grams of every row."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in kernel.chunks(batch.column("text")):
                total, n = np.zeros(chunk.n), np.zeros(chunk.n, np.int64)
                for row, bucket in ngram_buckets(chunk):
                    total += np.bincount(row, ratio[bucket], chunk.n)
                    n += np.bincount(row, minlength=chunk.n)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(chunk.row, chunk.n).cast(pa.int64()), pa.array(np.where(n > 0, total, -np.inf)), pa.array(n)], ["doc_id", "log_weight", "n_grams"])

    return docs.select("doc_id", "text").mapInArrow(rows, "doc_id long, log_weight double, n_grams long")


def gumbel(seed: int) -> F.Column:
    """Standard Gumbel noise from a hash of doc_id."""
    u = (F.pmod(F.xxhash64(F.lit(seed), "doc_id"), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)
    return -F.log(-F.log(u))


def _narrowed(rows: DataFrame, column: str, left: int, low: int, high: int, largest: bool) -> tuple[int, int]:
    """(value, how many of the rows that have it are still wanted) of the ``left``-th largest or smallest of a long column between low and high.

    A round counts 2 ** ``ROUND_BITS`` ranges of what is left; the sums are combined before the shuffle."""
    while low < high:
        step = max(1, -(-(high - low + 1) // (1 << ROUND_BITS)))
        # the difference can need 65 bits
        cell = F.expr(f"cast((cast({column} as decimal(38,0)) - ({low})) div {step} as long)")
        found = rows.where(F.col(column).between(low, high)).groupBy(cell.alias("cell")).count().toPandas().sort_values("cell", ascending=not largest)
        total = found["count"].cumsum().to_numpy()
        at = int(np.searchsorted(total, left))
        left -= int(total[at - 1]) if at else 0
        begin = low + int(found["cell"].iloc[at]) * step
        low, high = begin, min(high, begin + step - 1)
    return low, left


def top_k(keyed: DataFrame, k: int) -> DataFrame:
    """keyed with ``selected``: the k rows with the largest key, then the smallest tie, then the first place; exactly k, or all rows if there are fewer.

    Columns key (double) and tie (long). Places number the rows of the checkpoint, so rows that are equal in all else are told apart."""
    order = F.floor((F.col("key")) * (1 << 20)).cast("long")
    ranked = keyed.withColumn("_o", F.when(F.col("key") == float("-inf"), F.lit(LEAST)).otherwise(order)).withColumn("_place", F.monotonically_increasing_id())
    ranked = persist_checkpoint(ranked)
    inner = ("_o", "_place")
    if k <= 0 or k >= ranked.count():
        return ranked.drop(*inner).withColumn("selected", F.lit(k > 0))
    o, left = _narrowed(ranked, "_o", k, LEAST, -LEAST - 1, True)
    equal = ranked.where(F.col("_o") == o)
    tie, left = _narrowed(equal, "tie", left, -(1 << 63), (1 << 63) - 1, False)
    place, _ = _narrowed(equal.where(F.col("tie") == tie), "_place", left, 0, (1 << 63) - 1, False)
    same = F.col("_o") == o
    wins = (F.col("_o") > o) | (same & (F.col("tie") < tie)) | (same & (F.col("tie") == tie) & (F.col("_place") <= place))
    return ranked.withColumn("selected", wins).drop(*inner)


def resample(docs: DataFrame, labels: DataFrame, share: float | None = None, seed: int = SEED) -> DataFrame:
    """doc_id, log_weight, n_grams, key and selected of every row."""
    found = persist_checkpoint(weighted(docs, fit(docs, labels)))
    rows = found.count()
    if share is None:
        good = found.where((F.col("n_grams") > 0) & (F.col("log_weight") >= FLOOR * F.col("n_grams"))).count()
        share = good / rows if rows else 0.0
    keyed = found.withColumn("key", F.col("log_weight") + gumbel(seed)).withColumn("tie", F.xxhash64(F.lit("tie"), "doc_id"))
    return top_k(keyed, round(share * rows)).drop("tie")


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = resample(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return found.select("doc_id", "log_weight", "n_grams", "key", F.col("selected").alias("kept"))

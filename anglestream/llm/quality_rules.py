"""Quality rules: counts of a text's form, and a hashed n-gram likelihood ratio with a fixed threshold.

Two multinomials over ``BUCKETS`` hashed byte n-grams are counted: one over texts
trusted as a target (``labels.quality`` = 1), one over every text of the corpus. A
document's score is the mean over its n-grams of log p_target - log p_raw, so
long and short documents are on one scale. Every document is held against one
threshold, with no random draw: the threshold is learnt from labelled documents that the target model has not seen, as the
value that separates the two labels best while at most ``MAX_LOSS`` of the trusted fall below. Log ratios are in fixed point,
so a score is the same whatever rows or partitions lie around it.

Passes over the texts: one counts (map side, one row per bucket and task, then
a sum per bucket), one scores for the threshold, one judges. The model has a fixed size, whatever
the corpus, and is what goes to the executors. All labelled documents count,
for the target model and for the threshold: labels meet the documents in
joins, and the driver sees sums per bucket and per bin of scores only.

Defined results: a null text has no words, n-grams or lines with words; its score is 0 and
it fails the base rule. doc_id may be null or repeat: each row is judged by its own text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession, Window

from anglestream.llm import kernel
from anglestream.llm.shared import documents, persist_checkpoint

BUCKETS = 1 << 16
ORDERS = (3, 5)
MAX_LOSS = 0.002
#: fixed point of log ratios: sums over texts of up to 2 ** 27 n-grams are exact
UNIT = 1 << 32
#: one in so many labelled documents is left out of the target model and sets the threshold
HOLD = 4
#: bytes of text that a worker judges at a time: its arrays hold about 150 bytes for each, beside the heap of the executor
CHUNK_BYTES = 1 << 18
#: bins a unit of score, in which labelled documents are summed before the threshold is sought among their single scores
BINS = 8192
SYMBOLS = np.zeros(256, bool)
SYMBOLS[list(b"#*$%&|<>")] = True
REPEAT_WINDOW = 8
MIN_WORDS, MAX_REPEAT_PERCENT = 20, 30


def chunks(batch: pa.RecordBatch) -> Iterator[kernel.Chunk]:
    return kernel.chunks(batch.column("text"), limit=CHUNK_BYTES)


def hashed(chunk: kernel.Chunk) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order: (first byte, bucket) of the byte n-grams inside each row."""
    left = np.repeat(chunk.offsets[1:], np.diff(chunk.offsets)) - np.arange(len(chunk.data))
    data = chunk.data.astype(kernel.U)
    for n in ORDERS:
        if len(data) < n:
            continue
        at = np.flatnonzero(left[: len(data) - n + 1] >= n)
        code = data[at].copy()
        for i in range(1, n):
            code = (code << kernel.U(8)) | data[at + i]
        yield at, (kernel.mix(code ^ kernel.U(n << 56)) >> kernel.U(48)).astype(np.int64)


def marked(labels: DataFrame) -> DataFrame:
    """(doc_id, good, bad): every labelled id once, with what it is labelled as; it may be both."""
    rows = labels.where(F.col("doc_id").isNotNull() & F.col("quality").isin(0, 1)).select(F.col("doc_id").cast("long").alias("doc_id"), "quality")
    return rows.groupBy("doc_id").agg(F.max(F.col("quality") == 1).alias("good"), F.max(F.col("quality") == 0).alias("bad"))


def left_out(ids: np.ndarray) -> np.ndarray:
    return (kernel.mix(ids.astype(kernel.U)) % kernel.U(HOLD)) == 0


def fit_ratio(docs: DataFrame, marks: DataFrame) -> np.ndarray:
    """log p_target - log p_raw of each bucket, add-one smoothed, in units of 1 / ``UNIT``."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw, trusted = np.zeros(BUCKETS, np.int64), np.zeros(BUCKETS, np.int64)
        for batch in batches:
            ids = batch.column("doc_id").fill_null(-1).to_numpy(zero_copy_only=False)
            wanted = batch.column("good").fill_null(False).to_numpy(zero_copy_only=False) & ~left_out(ids)
            for chunk in chunks(batch):
                use = np.repeat(wanted[chunk.row : chunk.row + chunk.n], np.diff(chunk.offsets))
                for at, bucket in hashed(chunk):
                    raw += np.bincount(bucket, minlength=BUCKETS)
                    trusted += np.bincount(bucket[use[at]], minlength=BUCKETS)
        some = np.flatnonzero(raw)
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array(raw[some]), pa.array(trusted[some])], ["bucket", "raw", "trusted"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    # by sorting at every size, so that no task holds the labels; texts without an id, however many, stay where they are
    known = rows.where("doc_id is not null").join(marks.where("good").select("doc_id", "good").hint("merge"), "doc_id", "left").select("doc_id", "text", "good")
    rows = known.unionByName(rows.where("doc_id is null").withColumn("good", F.lit(False)))
    counts = rows.mapInArrow(count, "bucket long, raw long, trusted long").groupBy("bucket").agg(F.sum("raw").alias("raw"), F.sum("trusted").alias("trusted")).toPandas()
    raw, trusted = np.ones(BUCKETS), np.ones(BUCKETS)
    raw[counts["bucket"]] += counts["raw"]
    trusted[counts["bucket"]] += counts["trusted"]
    return np.rint((np.log(trusted / trusted.sum()) - np.log(raw / raw.sum())) * UNIT).astype(np.int64)


def ratio_sums(chunk: kernel.Chunk, ratio: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per row: sum of the log ratio (in fixed point) over its n-grams, and their number."""
    total, grams = np.zeros(len(chunk.data), np.int64), np.zeros(len(chunk.data), np.int64)
    for at, bucket in hashed(chunk):
        total[at] += ratio[bucket]
        grams[at] += 1
    return chunk.row_sums(total), chunk.row_sums(grams)


def means(total: np.ndarray, grams: np.ndarray) -> np.ndarray:
    """Scores: 0 without n-grams. Sums are whole numbers, so a score does not depend on the rows next to it."""
    return total / np.maximum(grams, 1) / UNIT


def base_counts(chunk: kernel.Chunk) -> dict[str, np.ndarray]:
    """Of each row: words, their code points, symbols, repeated lines and words in repeated windows."""
    data, inside = chunk.data, chunk.inside
    out = {"n_words": chunk.counts(), "word_chars": chunk.row_sums(inside & ((data & 0xC0) != 0x80)), "n_symbols": chunk.row_sums(SYMBOLS[data])}
    # lines: from a row's start or after \n, up to \n or the row's end
    breaks = np.flatnonzero(data == 0x0A)
    begins = np.union1d(breaks + 1, chunk.offsets[:-1])
    begins = begins[begins < len(data)]
    row = np.searchsorted(chunk.offsets, begins, "right") - 1
    ends = np.minimum(np.append(breaks, len(data))[np.searchsorted(breaks, begins)], chunk.offsets[row + 1])
    sums = kernel.prefix(kernel.byte_table(2)[data])
    with_word = np.concatenate([[0], np.cumsum(inside)])
    full = with_word[ends] > with_word[begins]
    begins, ends, row = begins[full], ends[full], row[full]
    key = kernel.mix(kernel.spans(sums, begins, ends) ^ kernel.mix(row.astype(kernel.U)))
    order = np.argsort(key, kind="stable")
    again = row[order[1:]][key[order][1:] == key[order][:-1]]
    out["n_dup_lines"] = np.bincount(again, minlength=chunk.n)
    start, h = chunk.ngrams(chunk.word_hashes(), REPEAT_WINDOW)
    rows = chunk.word_rows()
    h = kernel.mix(h ^ kernel.mix(rows[start].astype(kernel.U)))
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    twice = np.zeros(len(h), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    cover = np.zeros(len(rows) + 1, np.int64)
    np.add.at(cover, start[twice], 1)
    np.add.at(cover, start[twice] + REPEAT_WINDOW, -1)
    out["n_repeat_words"] = chunk.row_sums(np.cumsum(cover[:-1]) > 0, chunk.words)
    return out


def best_cut(counted: DataFrame) -> float:
    """The cut that best separates scores (score, good, bad: numbers of labelled rows) with at most ``MAX_LOSS`` of the good below, of equal ones the lowest.

    Sums per bin of scores go to the driver, at most ``BINS`` a unit; inside a bin scores are summed up in order, where they are."""
    binned = counted.withColumn("bin", F.floor(F.col("score") * BINS))
    bins = binned.groupBy("bin").agg(F.sum("good").alias("good"), F.sum("bad").alias("bad")).toPandas().sort_values("bin")
    goods, bads = int(bins["good"].sum()), int(bins["bad"].sum())
    if not goods or not bads:
        return float("-inf")
    before = [(int(k), int(g), int(b)) for k, g, b in zip(bins["bin"], bins["good"].cumsum() - bins["good"], bins["bad"].cumsum() - bins["bad"], strict=True)]
    starts = counted.sparkSession.createDataFrame(before, "bin long, good_before long, bad_before long")
    upto = Window.partitionBy("bin").orderBy("score").rowsBetween(Window.unboundedPreceding, 0)
    cuts = binned.join(F.broadcast(starts), "bin").select("score", (F.col("good_before") + F.sum("good").over(upto)).alias("lost"), (F.col("bad_before") + F.sum("bad").over(upto)).alias("caught"))
    # caught / bads - lost / goods in whole numbers, so that equal ones are equal
    gain = (F.col("caught").cast("decimal(20,0)") * F.lit(goods).cast("decimal(18,0)") - F.col("lost").cast("decimal(20,0)") * F.lit(bads).cast("decimal(18,0)")).alias("gain")
    best = cuts.where(F.col("lost") <= MAX_LOSS * goods).select(gain, "score").where("gain > 0").agg(F.max(F.struct("gain", (-F.col("score")).alias("low"))).alias("best")).first()["best"]
    if best is None:
        return float("-inf")
    last = -best["low"]
    after = counted.where(F.col("score") > last).agg(F.min("score")).first()[0]
    return (last + (last if after is None else after)) / 2


def fit_threshold(docs: DataFrame, ratio: np.ndarray, marks: DataFrame) -> float:
    """The score that best separates the labels among the documents that the target model has not seen; minus infinity without both labels."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").fill_null(-1).to_numpy(zero_copy_only=False)
            unseen = left_out(ids)
            for chunk in chunks(batch):
                total, grams = ratio_sums(chunk, ratio)
                part, ok = slice(chunk.row, chunk.row + chunk.n), grams > 0
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(chunk.row, chunk.n).filter(pa.array(ok)), pa.array(means(total, grams)[ok]), pa.array(unseen[part][ok])], ["doc_id", "score", "unseen"])

    # texts are scored where they are, only their scores go to the labels
    scored = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(rows, "doc_id long, score double, unseen boolean")
    used = scored.join(marks.hint("merge"), "doc_id").where(F.col("bad") | F.col("unseen"))
    return best_cut(persist_checkpoint(used.groupBy("score").agg(F.count_if(~F.col("bad")).alias("good"), F.count_if("bad").alias("bad"))))


def fit(docs: DataFrame, labels: DataFrame) -> tuple[np.ndarray, float]:
    """Target model from most of the trusted documents; threshold from the others, which it has not seen, and the untrusted."""
    marks = marked(labels)
    ratio = fit_ratio(docs, marks)
    return ratio, fit_threshold(docs, ratio, marks)


OUT = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def judge(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, the base counts, score, base_failed and kept of every row."""
    ratio, threshold = fit(docs, labels)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch):
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(chunk.row, chunk.n).cast(pa.int64()), *_verdicts(chunk, ratio, threshold)], ["doc_id", *OUT, "score", "base_failed", "kept"])

    return docs.select("doc_id", "text").mapInArrow(rows, "doc_id long, " + ", ".join(f"{x} long" for x in OUT) + ", score double, base_failed boolean, kept boolean")


def _verdicts(chunk: kernel.Chunk, ratio: np.ndarray, threshold: float) -> list[pa.Array]:
    base = base_counts(chunk)
    total, grams = ratio_sums(chunk, ratio)
    score = means(total, grams)
    failed = (base["n_words"] < MIN_WORDS) | (100 * base["n_repeat_words"] > MAX_REPEAT_PERCENT * base["n_words"])
    return [*(pa.array(base[x].astype(np.int64)) for x in OUT), pa.array(score), pa.array(failed), pa.array(~failed & (score >= threshold))]


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The rows that are kept, with all their columns."""
    ratio, threshold = fit(docs, labels)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for chunk in chunks(batch):
                yield batch.slice(chunk.row, chunk.n).filter(_verdicts(chunk, ratio, threshold)[-1])

    return docs.mapInArrow(rows, docs.schema)


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))

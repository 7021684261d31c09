"""Removal of lines that an earlier document has already, with DataFrame functions only.

A line's key is the line stripped of ASCII white space and with A-Z lowered; keys of
fewer than ``MIN_CHARS`` code points are left alone. Of a key, the document with the
smallest id keeps all its lines; other documents lose theirs.

Keys are 128-bit hashes, range-partitioned with a secondary sort by document and position, so
that a window streams the first occurrence along. A key that holds a large part of
all lines would be one run in one partition; the range therefore also has a
slice of the document's hash, and what streams out of a slice is its first document. Only
those (at most one document per key and slice) are compared once more across slices, by
an aggregate that Spark combines before its shuffle.

Result per document: n_lines, n_dropped and a sparse bitmap of dropped lines, 62 lines
to a word, words without a dropped line left out. Texts are not shuffled for it; ``apply_bitmaps`` joins it to them.

Defined results: a null or empty text is one empty line. Rows without doc_id take no part and
lose nothing. Rows that repeat a doc_id are one document, whose lines are kept or dropped together.
"""

from __future__ import annotations

import pyspark.sql.functions as F
from pyspark.sql import Column, DataFrame, SparkSession, Window

from anglestream.llm.shared import ascii_lower, documents, partitions, unused

MIN_CHARS = 10
BITS = 62
SPACES = " \t\n\x0b\f\r"


def _lines(text) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n", -1)


def occurrences(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc, pos, h1, h2) of each line that takes part."""
    lines = docs.where(F.col("doc_id").isNotNull() & F.col("text").isNotNull()).select(F.col("doc_id").cast("long").alias("doc"), F.posexplode(_lines(F.col("text"))).alias("pos", "line"))
    key = ascii_lower(F.btrim("line", F.lit(SPACES)))
    keyed = lines.select("doc", "pos", key.alias("key")).where(F.char_length("key") >= min_chars)
    return keyed.select("doc", "pos", F.xxhash64("key").alias("h1"), F.xxhash64(F.lit("second"), "key").alias("h2"))


def dropped_lines(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc, pos) of the lines that go."""
    n = partitions(docs.sparkSession)
    spread = F.pmod(F.xxhash64("doc"), F.lit(max(64, n)))
    sliced = occurrences(docs, min_chars).withColumn("slice", spread).repartitionByRange(n, "h1", "h2", "slice")
    run = Window.partitionBy("h1", "h2", "slice").orderBy("doc", "pos").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    streamed = sliced.withColumn("first", F.first("doc").over(run))
    later = streamed.where("doc > first").select("doc", "pos")
    heads = streamed.where("doc = first").select("h1", "h2", "doc", "pos")
    # across slices: one document of each slice, with all its lines of that key
    keepers = heads.groupBy("h1", "h2").agg(F.min("doc").alias("keeper"), F.max("doc").alias("most")).where("keeper < most").drop("most")
    across = heads.join(keepers, ["h1", "h2"]).where("doc > keeper").select("doc", "pos")
    return later.unionByName(across)


def bitmaps(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """(doc, dropped, bitmap) of each document that loses lines; bitmap: array of (word, bits), ascending."""
    word, bit = F.floor(F.col("pos") / BITS).cast("int"), (F.col("pos") % BITS).cast("int")
    words = dropped_lines(docs, min_chars).groupBy("doc", word.alias("word")).agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("long"), bit)).alias("bits"))
    return words.groupBy("doc").agg(F.sum(F.bit_count("bits")).alias("dropped"), F.sort_array(F.collect_list(F.struct("word", "bits"))).alias("bitmap"))


def _positions(bitmap) -> Column:
    """Positions of the dropped lines."""
    places = F.transform(F.sequence(F.lit(0), F.lit(BITS - 1)), lambda i: i)
    return F.flatten(F.transform(bitmap, lambda w: F.transform(F.filter(places, lambda i: F.getbit(w["bits"], i) == 1), lambda i: w["word"] * BITS + i)))


def kept_text(text, bitmap) -> Column:
    """The text without its dropped lines; unchanged where there is no bitmap."""
    lines = _lines(text)
    kept = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), _positions(bitmap))
    return F.when(bitmap.isNull(), text).otherwise(F.array_join(F.transform(kept, lambda i: F.get(lines, i)), "\n"))


def apply_bitmaps(docs: DataFrame, found: DataFrame) -> tuple[DataFrame, str, str]:
    """docs with the dropped lines' number and bitmap (null: nothing dropped) as columns, and their names, which the table has not."""
    doc, dropped, bitmap = unused(docs, "_doc", "_dropped", "_bitmap")
    found = found.select(F.col("doc").alias(doc), F.col("dropped").alias(dropped), F.col("bitmap").alias(bitmap))
    return docs.join(found, docs["doc_id"].cast("long") == found[doc], "left").select(*(docs[c] for c in docs.columns), dropped, bitmap), dropped, bitmap


def remove_lines(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """The rows with all their columns and the text that is left."""
    both, _, bitmap = apply_bitmaps(docs, bitmaps(docs, min_chars))
    return both.withColumn("text", kept_text(F.col("text"), F.col(bitmap))).select(*docs.columns)


def digests(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    both, dropped, bitmap = apply_bitmaps(docs.select("doc_id", "text"), bitmaps(docs, min_chars))
    return both.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.size(_lines(F.col("text"))).cast("long").alias("n_lines"),
        F.coalesce(dropped, F.lit(0)).cast("long").alias("n_dropped"),
        F.sha2(F.coalesce(kept_text(F.col("text"), F.col(bitmap)), F.lit("")).cast("binary"), 256).alias("kept_sha256"),
    )


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(documents(spark, sf_dir))


OP10_SQL = r"""
WITH split AS MATERIALIZED (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS lines FROM documents),
each AS MATERIALIZED (SELECT doc_id, unnest(lines) AS line, unnest(range(0, len(lines))) AS pos FROM split),
keyed AS MATERIALIZED (SELECT doc_id, pos, line, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM each),
keeper AS (SELECT key, min(doc_id) AS first FROM keyed WHERE length(key) >= 10 GROUP BY key),
marked AS (SELECT k.doc_id, k.pos, k.line, coalesce(k.doc_id > f.first, false) AS gone FROM keyed k LEFT JOIN keeper f ON k.key = f.key)
SELECT doc_id, CAST(count(*) AS BIGINT) AS n_lines, CAST(count(*) FILTER (gone) AS BIGINT) AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (NOT gone), '')) AS kept_sha256
FROM marked GROUP BY doc_id
"""

"""Removal of repeated word passages, found through difference-cover anchors.

A passage is a *window* of ``window`` consecutive words. Hashing every window of
a corpus means one record per word. Instead, hashes of short word runs
("anchors") are taken only at positions whose residue modulo ``PERIOD`` lies in a
difference cover: for any two positions i and j some shift d < PERIOD puts both
i + d and j + d on the cover, so two equal windows always share an anchor at one
offset. An anchor that occurs once therefore rules out every window that
could use it, and only windows around repeated anchors are extended, that is
hashed in full and compared.

Plan
  1. documents -> anchors, dealt by ranges ("buckets") of the hash; a task goes through its buckets
     one by one and marks anchors that meet an equal one. Copies inside one chunk of text are
     settled before the shuffle and leave one record, so a hot passage does not
     follow its number of copies.
  2. documents joined with their repeated anchors -> full windows (96 bits), dealt the same way; every
     window but the first of its bucket's equals is passed on.
  3. documents joined with their later windows -> removal, or the text without them.
Whole copies of an earlier text need no window: all their words go if there is a window
at all. They are found by SHA-256 of the text in step 1 and skip step 2.

A task holds one bucket: 1 / (``FINE`` * shuffle partitions) of the records. Records travel as byte
planes, a few hundred to a row, at about half the bytes of one row each.

Defined results: a null text has no words. Rows without doc_id are left as they are. Rows
that repeat a doc_id count as the same document: identical ones all get the same result.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm import kernel
from anglestream.llm.shared import documents, packed_rows, partitions, salted_first, unpacked, unused

WINDOW = 20
#: Perfect difference set: each non-zero residue modulo 13 is a difference of two of these.
PERIOD, COVER = 13, (0, 1, 3, 9)

#: buckets of the key space for each shuffle partition; a task holds one bucket at a time
FINE = 4
ROWS = "bucket long, records binary"
ANCHOR_BYTES, WINDOW_BYTES = (6,), (8, 4)


def _encode(columns: list[tuple[np.ndarray, int]]) -> bytes:
    """Columns of integers as byte planes, the lowest first: planes of zeros cost nothing after the shuffle's own compression."""
    n = len(columns[0][0])
    planes = [np.ascontiguousarray(x.astype("<i8", copy=False)).view(np.uint8).reshape(n, 8)[:, :width].T.tobytes() for x, width in columns]
    return n.to_bytes(8, "little") + b"".join(planes)


def _decode(blobs: list[bytes], widths: tuple[int, ...]) -> list[np.ndarray]:
    parts: list[list[np.ndarray]] = [[] for _ in widths]
    for blob in blobs:
        n, at = int.from_bytes(blob[:8], "little"), 8
        for part, width in zip(parts, widths, strict=True):
            wide = np.zeros((n, 8), np.uint8)
            wide[:, :width] = np.frombuffer(blob, np.uint8, n * width, at).reshape(width, n).T
            part.append(wide.view("<i8").reshape(n))
            at += n * width
    return [np.concatenate(x) for x in parts]


def _records(buckets: int, keys: list[np.ndarray], widths: tuple[int, ...], doc: np.ndarray, at: np.ndarray) -> pa.RecordBatch:
    """One row for each bucket of the first key: its records (keys, document, place)."""
    bucket = (((keys[0] >> kernel.U(32)) * kernel.U(buckets)) >> kernel.U(32)).astype(np.int64)
    order = np.lexsort((at, doc, bucket))
    bucket, doc, at = bucket[order], doc[order], at[order]
    keys = [kernel.signed(x[order]) for x in keys]
    cuts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])) if len(bucket) else np.empty(0, int)
    ends = np.append(cuts[1:], len(bucket))
    step = doc.copy()
    step[1:] -= doc[:-1]
    step[cuts] = doc[cuts]
    blobs = [_encode([*((x[i:j], w) for x, w in zip(keys, widths, strict=False)), (step[i:j], 8), (at[i:j], 8)]) for i, j in zip(cuts, ends, strict=True)]
    return pa.RecordBatch.from_arrays([pa.array(bucket[cuts]), pa.array(blobs, pa.binary())], ["bucket", "records"])


def _by_bucket(batches: Iterator[pa.RecordBatch], widths: tuple[int, ...]) -> Iterator[list[np.ndarray]]:
    """The records of one bucket after the other, of rows sorted by bucket."""
    now, blobs = None, []

    def done():
        columns = [_decode([x], (*widths, 8, 8)) for x in blobs]
        for c in columns:
            c[-2] = np.cumsum(c[-2])
        return [np.concatenate(x) for x in zip(*columns, strict=True)]

    for batch in batches:
        for bucket, blob in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if bucket != now and blobs:
                yield done()
                blobs = []
            now = bucket
            blobs.append(blob)
    if blobs:
        yield done()


def _own_key(doc: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Keys that spread settled records over all buckets."""
    return kernel.mix(doc.astype(kernel.U) * kernel.U(kernel.BASE) + at.astype(kernel.U))


def _anchor_rows(window: int, buckets: int):
    run = window - PERIOD + 1
    on_cover = np.isin(np.arange(PERIOD), COVER)

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs = batch.column("doc").to_numpy(zero_copy_only=False)
            for chunk in kernel.chunks(batch.column("text")):
                start, h = chunk.ngrams(chunk.word_hashes(), run)
                row = chunk.word_rows()[start]
                at = start - chunk.words[row]
                use = on_cover[at % PERIOD]
                if use.any():
                    yield _settle(h[use], docs[chunk.row + row[use]], at[use], buckets)

    return rows


def _settle(h: np.ndarray, doc: np.ndarray, at: np.ndarray, buckets: int) -> pa.RecordBatch:
    """Records with place * 2 + known: known ones are repeated inside the chunk already; of each hash one is left that others can meet."""
    order = np.argsort(h, kind="stable")
    same = h[order][1:] == h[order][:-1]
    known, first = np.zeros(len(h), bool), np.zeros(len(h), bool)
    known[order[1:][same]] = True
    first[order[:-1][same]] = True
    # the one that is left must come out as repeated whatever it meets: it is sent twice
    again = np.flatnonzero(first & ~known)
    key = np.where(known, _own_key(doc, at), h)
    key, doc, at, known = (np.concatenate([x, x[again]]) for x in (key, doc, at, known))
    # the bucket tells the upper bits, 48 more tell the rest: an anchor only has to rule out
    return _records(buckets, [key], ANCHOR_BYTES, doc, at * 2 + known)


class _ByDocument:
    """Collects places and deals them by document: few rows for each task, however many documents they are of."""

    def __init__(self, buckets: int, limit: int = 1 << 19):
        self.buckets, self.limit, self.parts, self.size = buckets, limit, [], 0

    def add(self, doc: np.ndarray, at: np.ndarray) -> Iterator[pa.RecordBatch]:
        self.parts.append((doc, at))
        self.size += len(doc)
        if self.size >= self.limit:
            yield from self.flush()

    def flush(self) -> Iterator[pa.RecordBatch]:
        if self.size:
            doc, at = (np.concatenate(x) for x in zip(*self.parts, strict=True))
            yield _records(self.buckets, [kernel.mix(doc.astype(kernel.U))], (), doc, at)
        self.parts, self.size = [], 0


def _places_by_document(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """All places of each document of a bucket."""
    for doc, at in _by_bucket(batches, ()):
        yield pack(doc, at)


def _repeated(buckets: int):
    """Of each bucket: the records known as repeated, and those whose key another has."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = _ByDocument(buckets)
        for key, doc, at in _by_bucket(batches, ANCHOR_BYTES):
            known = at % 2 == 1
            order = np.argsort(key, kind="stable")
            open_ = order[~known[order]]
            same = key[open_[1:]] == key[open_[:-1]]
            use = known.copy()
            use[open_[1:][same]] = True
            use[open_[:-1][same]] = True
            yield from out.add(doc[use], at[use] // 2)
        yield from out.flush()

    return rows


def pack(doc: np.ndarray, at: np.ndarray) -> pa.RecordBatch:
    """One row per document of a batch: its places as int32 bytes."""
    order = np.lexsort((at, doc))
    doc, at = doc[order], at[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (at[1:] != at[:-1])
    doc, at = doc[new], at[new].astype(np.int32)
    cuts = np.flatnonzero(np.concatenate([[True], doc[1:] != doc[:-1]])) if len(doc) else np.empty(0, int)
    offsets = pa.array(np.concatenate([cuts, [len(doc)]]) * 4 if len(doc) else [0], pa.int32())
    blob = pa.Array.from_buffers(pa.binary(), len(cuts), [None, offsets.buffers()[1], pa.py_buffer(at.tobytes())])
    return pa.RecordBatch.from_arrays([pa.array(doc[cuts], pa.int64()), blob], ["doc", "places"])


def _places(blobs) -> np.ndarray:
    return np.unique(np.frombuffer(b"".join(b for b in blobs if b), np.int32)) if blobs else np.empty(0, np.int32)


def _window_rows(window: int, buckets: int):
    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            docs = batch.column("doc").to_numpy(zero_copy_only=False)
            blobs = batch.column("blobs").to_pylist()
            for chunk in kernel.chunks(unpacked(batch.column("z"))):
                start, h1 = chunk.ngrams(chunk.word_hashes(0), window, 0)
                if not len(start):
                    continue
                _, h2 = chunk.ngrams(chunk.word_hashes(1), window, 1)
                # starts from which an anchor at a repeated place lies inside the window: the PERIOD places up to it
                cover = np.zeros(len(chunk.starts) + 1, np.int64)
                for i in range(chunk.n):
                    lo, hi = chunk.words[i], chunk.words[i + 1]
                    p = _places(blobs[chunk.row + i]) + lo
                    p = p[p < hi]
                    np.add.at(cover, np.maximum(p - PERIOD + 1, lo), 1)
                    np.add.at(cover, p + 1, -1)
                use = np.cumsum(cover)[start] > 0
                start, h1, h2 = start[use], h1[use], h2[use] & kernel.U(0xFFFFFFFF)
                row = chunk.word_rows()[start]
                doc, at = docs[chunk.row + row], start - chunk.words[row]
                later = _after_first(h1, h2, doc, at)
                key = np.where(later, _own_key(doc, at), h1)
                yield _records(buckets, [key, np.where(later, kernel.U(0), h2)], WINDOW_BYTES, doc, at * 2 + later)

    return rows


def _after_first(h1: np.ndarray, h2: np.ndarray, doc: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Flags of the windows that have an equal one with a smaller (document, place)."""
    order = np.lexsort((at, doc, h2, h1))
    a, b, d, p = h1[order], h2[order], doc[order], at[order]
    same = np.zeros(len(a), bool)
    same[1:] = (a[1:] == a[:-1]) & (b[1:] == b[:-1])
    head = np.maximum.accumulate(np.where(same, 0, np.arange(len(a))))
    out = np.zeros(len(a), bool)
    # a repeated row of one document is not later than itself
    out[order] = same & ((d != d[head]) | (p != p[head]))
    return out


def _later(buckets: int):
    """Of each bucket: the windows known as later, and all but the first of a key."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = _ByDocument(buckets)
        for h1, h2, doc, at in _by_bucket(batches, WINDOW_BYTES):
            use = at % 2 == 1
            open_ = np.flatnonzero(~use)
            use[open_] = _after_first(h1[open_], h2[open_], doc[open_], at[open_])
            yield from out.add(doc[use], at[use] // 2)
        yield from out.flush()

    return rows


def later_windows(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc, whole, blobs): of each document with something to remove, the starts of its later windows as packed int32, or whole: the text is a copy of an earlier one."""
    if window <= PERIOD:
        raise ValueError(f"a window needs more than {PERIOD} words")
    n = partitions(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc"), "text").where("doc is not null and text is not null")
    by_text = texts.select("doc", F.unhex(F.sha2("text", 256)).alias("h"))
    # whole copies, by salted parts of a text's hash; an id that has other texts too goes through the windows
    copied = salted_first(by_text, "h", "doc", "first").select("doc", (F.col("doc") > F.col("first")).alias("copy"), F.xxhash64("h").alias("k"))
    copies = copied.groupBy("doc").agg(F.min("copy").alias("copy"), F.min("k").alias("k"), F.max("k").alias("most")).where("copy and k = most").select("doc")
    anchors = texts.mapInArrow(_anchor_rows(window, FINE * n), ROWS).repartition(n, "bucket").sortWithinPartitions("bucket")
    repeated = anchors.mapInArrow(_repeated(n), ROWS).repartition(n, "bucket").sortWithinPartitions("bucket")
    repeated = repeated.mapInArrow(_places_by_document, "doc long, places binary").select("doc", F.array("places").alias("blobs"))
    repeated = repeated.join(copies, "doc", "left_anti")
    windows = texts.mapInArrow(packed_rows, "doc long, z binary").join(repeated, "doc").mapInArrow(_window_rows(window, FINE * n), ROWS)
    windows = windows.repartition(n, "bucket").sortWithinPartitions("bucket")
    found = windows.mapInArrow(_later(n), ROWS).repartition(n, "bucket").sortWithinPartitions("bucket").mapInArrow(_places_by_document, "doc long, places binary")
    found = found.select("doc", F.lit(False).alias("whole"), "places")
    found = found.unionByName(copies.select("doc", F.lit(True).alias("whole"), F.lit(None).cast("binary").alias("places")))
    return found.groupBy("doc").agg(F.max("whole").alias("whole"), F.collect_list("places").alias("blobs"))


def _gone(chunk: kernel.Chunk, i: int, whole: bool, blobs, window: int) -> np.ndarray:
    """Flags of the removed words of row i."""
    n = int(chunk.words[i + 1] - chunk.words[i])
    if whole:
        return np.full(n, n >= window)
    cover = np.zeros(n + 1, np.int64)
    p = _places(blobs)
    p = p[p + window <= n]
    np.add.at(cover, p, 1)
    np.add.at(cover, p + window, -1)
    return np.cumsum(cover[:n]) > 0


def _with_removals(rows: DataFrame, docs: DataFrame, window: int) -> DataFrame:
    """The rows with whole and blobs of what is found in docs as two more columns, the last ones, by names that the rows have not."""
    doc, whole, blobs = unused(rows, "_doc", "_whole", "_blobs")
    found = later_windows(docs, window).withColumnsRenamed({"doc": doc, "whole": whole, "blobs": blobs})
    return rows.join(found, rows["doc_id"].cast("long") == found[doc], "left").select(*(rows[c] for c in rows.columns), whole, blobs)


def digests(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            whole, blobs = batch.column(batch.num_columns - 2).to_pylist(), batch.column(batch.num_columns - 1).to_pylist()
            words, removed, sha = [], [], []
            for chunk in kernel.chunks(unpacked(batch.column("z"))):
                for i in range(chunk.n):
                    gone = _gone(chunk, i, bool(whole[chunk.row + i]), blobs[chunk.row + i], window)
                    words.append(len(gone))
                    removed.append(int(gone.sum()))
                    sha.append(hashlib.sha256(kernel.take_words(chunk, i, ~gone)).hexdigest())
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(words, pa.int64()), pa.array(removed, pa.int64()), pa.array(sha, pa.string())], ["doc_id", "n_words", "n_removed", "kept_sha256"])

    packed = docs.select(F.col("doc_id").cast("long").alias("doc"), "text").mapInArrow(packed_rows, "doc long, z binary")
    return _with_removals(packed.withColumnRenamed("doc", "doc_id"), docs, window).mapInArrow(rows, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def remove_repeats(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows with all their columns; the text of a row from which words go is what is left of its words, joined by spaces. Others keep their text as it is."""
    kinds = docs.schema

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            whole, blobs = batch.column(batch.num_columns - 2).to_pylist(), batch.column(batch.num_columns - 1).to_pylist()
            text = batch.column("text")
            changed: dict[int, str] = {}
            for chunk in kernel.chunks(text):
                for i in range(chunk.n):
                    if whole[chunk.row + i] or blobs[chunk.row + i]:
                        gone = _gone(chunk, i, bool(whole[chunk.row + i]), blobs[chunk.row + i], window)
                        if gone.any():
                            changed[chunk.row + i] = kernel.take_words(chunk, i, ~gone).decode()
            if changed:
                at = np.array(sorted(changed))
                mask = np.zeros(len(text), bool)
                mask[at] = True
                text = pa.compute.replace_with_mask(text.cast(pa.string()), pa.array(mask), pa.array([changed[i] for i in at], pa.string()))
            names = batch.schema.names[:-2]
            yield pa.RecordBatch.from_arrays([text if x == "text" else batch.column(x) for x in names], names)

    import pyarrow.compute  # noqa: F401  registers pa.compute

    return _with_removals(docs, docs, window).mapInArrow(rows, kinds)


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(documents(spark, sf_dir))


#: Words are cut by one regular expression; a window is told by its word sequence.
OP4_SQL = r"""
WITH docs AS MATERIALIZED (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
places AS MATERIALIZED (SELECT doc_id, words, unnest(range(0, len(words) - 19)) AS start FROM docs WHERE len(words) >= 20),
keyed AS MATERIALIZED (SELECT doc_id, start, md5(array_to_string(words[start + 1 : start + 20], ' ')) AS h FROM places),
ranked AS MATERIALIZED (SELECT doc_id, start, row_number() OVER (PARTITION BY h ORDER BY doc_id, start) AS nth FROM keyed),
gone AS MATERIALIZED (SELECT DISTINCT doc_id, unnest(range(start, start + 20)) AS pos FROM ranked WHERE nth > 1),
per_doc AS MATERIALIZED (SELECT doc_id, list(pos) AS spots FROM gone GROUP BY doc_id),
each AS (SELECT d.doc_id, unnest(d.words) AS word, unnest(range(0, len(d.words))) AS pos FROM docs d),
kept AS (SELECT e.doc_id, string_agg(e.word, ' ' ORDER BY e.pos) AS kept FROM each e ANTI JOIN gone g ON g.doc_id = e.doc_id AND g.pos = e.pos GROUP BY e.doc_id)
SELECT d.doc_id, CAST(len(d.words) AS BIGINT) AS n_words, CAST(coalesce(len(p.spots), 0) AS BIGINT) AS n_removed, sha256(coalesce(k.kept, '')) AS kept_sha256
FROM docs d LEFT JOIN per_doc p USING (doc_id) LEFT JOIN kept k USING (doc_id)
"""

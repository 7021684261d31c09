"""Near duplicates by MinHash bands, sequential Bayesian verification and exact sets.

A document's set is its distinct ``SHINGLE``-word runs (A-Z lowered). Documents are linked
when 100 * intersection >= 75 * union; the answer is the connected components of the links.

Plan
  1. One pass hashes sets. Documents with equal sets (128-bit fingerprints and size) are one
     class, represented by the smallest doc_id: groups of copies, however large, cost one row.
  2. Signatures of ``HASHES`` minima of the representatives; ``BANDS`` bands of ``BAND_ROWS``
     values. A pair at the threshold misses every band with probability (1 - 0.75**4)**BANDS,
     about 2e-7 at the defaults.
  3. Only documents that share a bucket go on. Of their sets it is counted how many elements
     occur in another such document. No pair can have more in common than
     that, which rules out, exactly, all documents whose own words make up too much, whatever
     passage they share, and all pairs for which the bound is too low.
  4. A document is held against one other first: the smallest member of the most of its buckets
     (a star, never all pairs). Links join documents into components. Only where a bucket still
     holds several components are the possible pairs between different components formed, of those
     whose bitmaps do not rule a link out. So a bucket of near copies costs as many pairs as it has members, and no link that could join two components goes untested.
  5. Candidates are compared signature batch by batch: with m of n minima equal, the
     similarity has a Beta(m + 1, n - m + 1) posterior under a flat prior, and a pair
     is pruned as soon as the posterior probability of reaching the threshold is under ``MISS``.
  6. Survivors are verified on their full sets.

Equal 64-bit shingle hashes count as equal shingles. Sets are distinct sorted hashes; memory of a task is that of the documents of one Arrow batch.

Defined results: null, empty and white-space texts have an empty set, are linked with nothing and kept.
Rows without doc_id come back with null component_id and are kept. Rows that repeat a doc_id are one node of the graph.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm import kernel
from anglestream.llm.shared import documents, packed_rows, partitions, persist_checkpoint, salted_first, unpacked, unused
from anglestream.plans.components import components, salted

SHINGLE = 5
PERCENT = 75
BANDS, BAND_ROWS = 40, 4
HASHES = BANDS * BAND_ROWS
BATCH = 16
#: probability, given the minima seen, of pruning a pair that reaches the threshold
MISS = 1e-6
#: longs of a set's bitmap, which has 2 ** WORD_BITS bits
WORD_BITS = 11
WORDS = 2**WORD_BITS // 64
#: members of a bucket that meet in one task
BLOCK = 1024

_rng = np.random.Generator(np.random.PCG64(20240229))
_MULTIPLY = (_rng.integers(0, 1 << 32, HASHES, dtype=np.uint64) | np.uint64(1)).astype(np.uint32)
_ADD = _rng.integers(0, 1 << 32, HASHES, dtype=np.uint64).astype(np.uint32)


def shingle_sets(chunk: kernel.Chunk, n: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of all rows, sorted in each row, and the row offsets among them."""
    words = chunk.word_hashes()
    start, h = chunk.ngrams(words, n)
    rows = chunk.word_rows()
    row = rows[start]
    counts = chunk.counts()
    for i in np.flatnonzero((counts > 0) & (counts < n)):
        lo, hi = chunk.words[i], chunk.words[i + 1]
        h = np.append(h, kernel.spans(kernel.prefix(words[lo:hi]), np.array([0]), np.array([hi - lo])))
        row = np.append(row, i)
    order = np.lexsort((h, row))
    h, row = h[order], row[order]
    new = np.ones(len(h), bool)
    new[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
    h, row = h[new], row[new]
    return h, np.searchsorted(row, np.arange(chunk.n + 1))


def _segment_sum(x: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    total = np.zeros(len(x) + 1, kernel.U)
    np.cumsum(x, out=total[1:])
    return np.diff(total[cuts])


def signatures(h: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """(rows, HASHES) minima; rows with an empty set have the largest value."""
    n = len(cuts) - 1
    out = np.full((n, HASHES), 0xFFFFFFFF, np.uint32)
    some = np.flatnonzero(np.diff(cuts))
    if len(some):
        x = (h >> kernel.U(32)).astype(np.uint32)
        for k in range(HASHES):
            v = x * _MULTIPLY[k] + _ADD[k]
            v ^= v >> np.uint32(15)
            v *= np.uint32(0x2C1B3C6D)
            out[some, k] = np.minimum.reduceat(v, cuts[some])
    return out


def _profile(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for chunk in kernel.chunks(batch.column("text"), lower=True):
            h, cuts = shingle_sets(chunk)
            f1, f2 = (_segment_sum(kernel.mix(h ^ kernel.U(c)), cuts) for c in (0x51ED270B, 0xB5297A4D))
            sig = signatures(h, cuts)
            yield pa.RecordBatch.from_arrays(
                [batch.column("doc_id").slice(chunk.row, chunk.n).cast(pa.int64()), pa.array(np.diff(cuts)), pa.array(kernel.signed(f1)), pa.array(kernel.signed(f2)), pa.array([x.tobytes() for x in sig], pa.binary())],
                ["doc_id", "size", "f1", "f2", "sig"],
            )


def _bands(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        n = batch.num_rows
        if not n:
            continue
        sig = np.frombuffer(b"".join(batch.column("sig").to_pylist()), np.uint32).reshape(n, BANDS, BAND_ROWS).astype(kernel.U)
        h = np.arange(1, BANDS + 1, dtype=kernel.U)[None, :] * kernel.U(0xD6E8FEB86659FD93)
        for r in range(BAND_ROWS):
            h = kernel.mix(h ^ sig[:, :, r])
        doc = np.repeat(batch.column("doc_id").to_numpy(), BANDS)
        yield pa.RecordBatch.from_arrays([pa.array(kernel.signed(h.reshape(-1))), pa.array(doc)], ["bucket", "doc"])


@lru_cache(maxsize=4)
def least_equal(threshold: float, miss: float = MISS) -> np.ndarray:
    """For each batch end n: the least number of equal minima at which P(similarity >= threshold | data) >= miss.

    With a flat prior the tail of the Beta posterior is that of a binomial: P = P(Binomial(n + 1, threshold) <= m)."""
    out = []
    for n in range(BATCH, HASHES + BATCH, BATCH):
        n = min(n, HASHES)
        total, m = 0.0, -1
        while total < miss:
            m += 1
            total += math.comb(n + 1, m) * threshold**m * (1 - threshold) ** (n + 1 - m)
        out.append(m)
    return np.array(out)


def _survivors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    least = least_equal(PERCENT / 100)
    for batch in batches:
        if not batch.num_rows:
            continue
        a, b = (np.frombuffer(b"".join(batch.column(x).to_pylist()), np.uint32).reshape(-1, HASHES) for x in ("sig_a", "sig_b"))
        small, large = (f(batch.column("size_a").to_numpy(), batch.column("size_b").to_numpy()) for f in (np.minimum, np.maximum))
        left = np.flatnonzero(100 * small >= PERCENT * large)
        equal = np.zeros(len(a), np.int64)
        for i, m in enumerate(least):
            part = slice(i * BATCH, (i + 1) * BATCH)
            equal[left] += (a[left, part] == b[left, part]).sum(1)
            left = left[equal[left] >= m]
        yield batch.select(["a", "b"]).take(pa.array(left))


def bitmaps(h: np.ndarray, cuts: np.ndarray) -> np.ndarray:
    """(rows, WORDS) longs: per set, a bit for each value of its hashes' top bits.

    A bit that differs between two sets needs an element that only one of them has, so no more bits differ than elements."""
    out = np.zeros((len(cuts) - 1, WORDS * 64), np.uint8)
    out[np.repeat(np.arange(len(cuts) - 1), np.diff(cuts)), (h >> kernel.U(64 - WORD_BITS)).astype(np.int64)] = 1
    return np.packbits(out, axis=1).view(np.int64)


def _sets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for chunk in kernel.chunks(unpacked(batch.column("z")), lower=True):
            h, cuts = shingle_sets(chunk)
            bits = pa.FixedSizeListArray.from_arrays(pa.array(bitmaps(h, cuts).reshape(-1)), WORDS).cast(pa.list_(pa.int64()))
            yield pa.RecordBatch.from_arrays([batch.column("doc").slice(chunk.row, chunk.n), pa.array(np.diff(cuts)), pa.array([h[cuts[i] : cuts[i + 1]].tobytes() for i in range(chunk.n)], pa.binary()), bits], ["doc", "size", "set", "bits"])


def _elements(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        for doc, blob in zip(batch.column("doc").to_pylist(), batch.column("set").to_pylist(), strict=True):
            h = np.frombuffer(blob, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(h), pa.array(np.full(len(h), doc, np.int64))], ["h", "doc"])


def _met(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of rows sorted by hash: per document, how many have an equal neighbour, that is occur in another document too."""
    held: pa.RecordBatch | None = None
    before = None

    def count(batch, after):
        h, doc = batch.column(0).to_numpy(), batch.column(1).to_numpy()
        use = np.zeros(len(h), bool)
        use[1:] = h[1:] == h[:-1]
        use[:-1] |= use[1:]
        use[0] |= before is not None and before == h[0]
        use[-1] |= after is not None and after == h[-1]
        ids, n = np.unique(doc[use], return_counts=True)
        return pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(n, pa.int64())], ["doc", "met"])

    for batch in batches:
        if batch.num_rows:
            if held is not None:
                yield count(held, batch.column(0)[0].as_py())
                before = held.column(0)[held.num_rows - 1].as_py()
            held = batch
    if held is not None:
        yield count(held, None)


def _confirmed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        sets = [batch.column(x).to_pylist() for x in ("set_a", "set_b")]
        use = []
        for p, q in zip(*sets, strict=True):
            x, y = np.frombuffer(p, kernel.U), np.frombuffer(q, kernel.U)
            at = np.minimum(np.searchsorted(y, x), max(len(y) - 1, 0))
            both = int((y[at] == x).sum()) if len(y) else 0
            use.append(100 * both >= PERCENT * (len(x) + len(y) - both) and both > 0)
        yield batch.select(["a", "b"]).filter(pa.array(use, pa.bool_()))


def _verify(pairs: DataFrame, reps: DataFrame, sets: DataFrame) -> DataFrame:
    """Of distinct pairs (a, b): those that are linked."""
    side = lambda c: reps.select(F.col("doc_id").alias(c), F.col("size").alias(f"size_{c}"), F.col("sig").alias(f"sig_{c}"))
    left = persist_checkpoint(pairs.join(side("b"), "b").join(side("a"), "a").select("a", "b", "size_a", "size_b", "sig_a", "sig_b").mapInArrow(_survivors, "a long, b long"))
    s = lambda c: sets.select(F.col("doc").alias(c), F.col("set").alias(f"set_{c}"))
    return persist_checkpoint(left.join(s("b"), "b").join(s("a"), "a").select("a", "b", "set_a", "set_b").mapInArrow(_confirmed, "a long, b long"))


def near_components(docs: DataFrame) -> DataFrame:
    """(doc_id, n_shingles, component_id) of each distinct doc_id that is not null."""
    n = partitions(docs.sparkSession)
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where("doc_id is not null")
    profiles = persist_checkpoint(texts.mapInArrow(_profile, "doc_id long, size long, f1 long, f2 long, sig binary"))
    full = profiles.where("size > 0")
    member = persist_checkpoint(salted_first(full.select("doc_id", "f1", "f2", "size"), ("f1", "f2", "size"), "doc_id", "rep").select("doc_id", "rep"))
    copies = member.where("doc_id <> rep").select(F.col("doc_id").alias("src"), F.col("rep").alias("dst"))
    firsts = member.where("doc_id = rep").select("doc_id").distinct()
    reps = full.select("doc_id", "size", "sig").join(firsts, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    banded = reps.select("doc_id", "sig").mapInArrow(_bands, "bucket long, doc long")
    shared = persist_checkpoint(salted(banded, ["bucket"], "doc", n=(F.count("*"), F.sum)).where("n > 1").select("bucket", "doc"))
    wanted = shared.select("doc").distinct()
    packed = texts.select(F.col("doc_id").alias("doc"), "text").mapInArrow(packed_rows, "doc long, z binary")
    sets = persist_checkpoint(packed.join(wanted, "doc", "left_semi").dropDuplicates(["doc"]).mapInArrow(_sets, "doc long, size long, set binary, bits array<long>"))
    elements = sets.select("doc", "set").mapInArrow(_elements, "h long, doc long").repartition(n, "h").sortWithinPartitions("h")
    met = elements.mapInArrow(_met, "doc long, met long").groupBy("doc").agg(F.sum("met").alias("met"))
    live = met.join(sets.select("doc", "size"), "doc").where(100 * F.col("met") >= PERCENT * F.col("size"))
    live = shared.join(live, "doc").select("bucket", "doc", "size", "met")
    live = persist_checkpoint(salted(live, ["bucket"], "doc", head=(F.min(F.struct("doc", "size", "met")), F.min)))
    head = live.where("doc > head.doc").where(_possible("size", "met", "head.size", "head.met"))
    best = head.groupBy(F.col("doc").alias("b"), F.col("head.doc").alias("a")).count().groupBy("b").agg(F.max_by("a", F.struct("count", -F.col("a"))).alias("a"))
    links = _verify(best.select("a", "b"), reps, sets)
    links = links.unionByName(_verify(_across(live, links, sets), reps, sets))
    found = components(links.select(F.col("b").alias("src"), F.col("a").alias("dst")).unionByName(copies))
    ids = profiles.groupBy("doc_id").agg(F.max("size").alias("n_shingles"))
    return ids.join(found, ids["doc_id"] == found["node"], "left").select("doc_id", "n_shingles", F.coalesce("root", "doc_id").alias("component_id"))


def _possible(size, met, other_size, other_met):
    """No more than the elements that a set has in common with anything can be in common with another set."""
    common = F.least(F.col(met), F.col(other_met))
    return 100 * common >= PERCENT * (F.col(size) + F.col(other_size) - common)


def _across(live: DataFrame, links: DataFrame, sets: DataFrame) -> DataFrame:
    """Possible pairs of a bucket that lie in different components of what is linked so far.

    Buckets are cut down to their components first, and dealt into blocks of about ``BLOCK`` members: a task holds two blocks, and every two members
    meet in one. Members are only paired across components, and only
    if their bitmaps differ in no more bits than the sets of a link can differ in elements: 100 - PERCENT of the union,
    which is (100 - PERCENT) / (100 + PERCENT) of the sum of the sizes. No link is lost."""
    found = components(links.select(F.col("b").alias("src"), F.col("a").alias("dst")))
    labelled = live.join(found, live["doc"] == found["node"], "left").select("bucket", "doc", "size", "met", F.coalesce("root", "doc").alias("part"))
    spans = salted(labelled, ["bucket"], "doc", least=(F.min("part"), F.min), most=(F.max("part"), F.max), n=(F.count("*"), F.sum)).where("least < most")
    blocked = spans.withColumn("blocks", F.ceil(F.col("n") / BLOCK).cast("int")).withColumn("block", F.pmod(F.xxhash64("doc"), "blocks").cast("int"))
    other = F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other")
    celled = blocked.select("bucket", "doc", "size", "met", "part", "block", other)
    celled = celled.select("bucket", "doc", "size", "met", "part", "block", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"))
    kept = persist_checkpoint(celled.join(sets.select("doc", "bits"), "doc"))
    x, y = (kept.select("bucket", "lo", "hi", *(F.col(c).alias(f"{c}_{s}") for c in ("doc", "size", "met", "part", "bits", "block"))) for s in "xy")
    # not unrolled: the join's generated method would be too long for the JVM to compile
    differ = F.aggregate(F.zip_with("bits_x", "bits_y", lambda p, q: F.bit_count(p.bitwiseXOR(q))), F.lit(0), lambda s, n: s + n)
    near = (100 + PERCENT) * differ <= (100 - PERCENT) * (F.col("size_x") + F.col("size_y"))
    apart = (F.col("lo") == F.col("hi")) | (F.col("block_x") != F.col("block_y"))
    pairs = x.join(y, ["bucket", "lo", "hi"]).where(apart & (F.col("part_x") < F.col("part_y")) & _possible("size_x", "met_x", "size_y", "met_y") & near)
    return pairs.select(F.least("doc_x", "doc_y").alias("a"), F.greatest("doc_x", "doc_y").alias("b")).distinct()


def result(docs: DataFrame) -> DataFrame:
    found = near_components(docs).withColumnRenamed("doc_id", "_doc")
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id")).join(found, F.col("doc_id") == F.col("_doc"), "left")
    return rows.select("doc_id", F.coalesce("n_shingles", F.lit(0)).alias("n_shingles"), "component_id", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)).alias("kept"))


def keep_one(docs: DataFrame) -> DataFrame:
    """The rows of documents that represent their component, with all their columns."""
    (name,) = unused(docs, "_doc")
    gone = near_components(docs).where("doc_id <> component_id").select(F.col("doc_id").alias(name))
    return docs.join(gone, docs["doc_id"].cast("long") == gone[name], "left_anti")


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return result(documents(spark, sf_dir))


OP9_SQL = r"""
WITH RECURSIVE docs AS MATERIALIZED (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents),
sets AS MATERIALIZED (
  SELECT DISTINCT doc_id, array_to_string(words[i + 1 : i + 5], ' ') AS shingle
  FROM (SELECT doc_id, words, unnest(range(0, greatest(len(words) - 4, least(len(words), 1)))) AS i FROM docs)),
sizes AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM sets GROUP BY doc_id),
common AS MATERIALIZED (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS inter FROM sets a JOIN sets b ON a.shingle = b.shingle AND a.doc_id < b.doc_id GROUP BY 1, 2),
links AS MATERIALIZED (SELECT a, b FROM common JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * inter >= 75 * (x.n + y.n - inter)),
edges AS MATERIALIZED (SELECT a, b FROM links UNION SELECT b, a FROM links),
reach(doc_id, root) AS (SELECT doc_id, doc_id FROM docs UNION SELECT e.b, r.root FROM reach r JOIN edges e ON e.a = r.doc_id WHERE r.root < e.b),
roots AS (SELECT doc_id, min(root) AS component_id FROM reach GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(s.n, 0) AS BIGINT) AS n_shingles, CAST(r.component_id AS BIGINT) AS component_id, d.doc_id = r.component_id AS kept
FROM docs d LEFT JOIN sizes s USING (doc_id) JOIN roots r USING (doc_id)
"""

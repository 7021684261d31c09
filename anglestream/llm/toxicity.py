"""Toxicity by the nearest labelled examples under exact TF-IDF cosine.

Features are hashed runs of ``ORDERS`` letters inside lower-cased words, so inflected and joined words share them, and whole words that are shorter. A
bounded sample of labelled documents (``EXAMPLES`` of each label, by hash of doc_id; never a held-out one) tells which of them have to do with the label at
all: those whose document frequency among toxic examples is ``ERRORS`` standard errors, and ``TIMES`` times, above the others'. All of these are kept.
Over the whole vocabulary the nearest examples are those of the same topic, whatever their label (README gives the figures), so the cosine is over the
chosen features. Their document frequencies are counted over all documents. Examples become unit TF-IDF vectors in an inverted index whose
postings are cut into blocks of ``BLOCK`` examples with the largest weight of each. For a document the sums of block maxima bound every block's cosines;
blocks are scored from the highest bound on, until the bound cannot beat the worst of the ``NEAREST`` found: the nearest are exact, most postings are not read.

Neighbours vote with their cosine. A logistic curve, fitted on leave-one-out votes of the examples, turns vote and closeness into a probability. The
nearest ones are the evidence, with their cosines and labels.

Defined results: texts without features (null and empty ones too) have no neighbours and the score of no support. Without labelled examples of both
kinds, or without a feature, the score is the share of toxic labels, or 0. Rows are scored each by their text alone, whatever their id; rows that repeat an id
among the labelled count once.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyspark.sql.functions as F
from pyspark.sql import DataFrame, SparkSession

from anglestream.llm import kernel, pretokens
from anglestream.llm.shared import documents, partitions, persist_checkpoint

ORDERS = (4, 5, 6, 7)
#: labelled documents used at most, of each label
EXAMPLES = 2000
#: neighbours that are given as evidence, of those that vote
EVIDENCE = 5
#: a feature has to occur in that many toxic examples
SUPPORT = 4
#: and its document frequency there must be so many standard errors, and so many times, above the other label's
ERRORS, TIMES = 4.0, 5.0
BLOCK = 64
NEAREST = 15
THRESHOLD = 0.7
FOLDS, HELD_OUT = 3, 1


def held_out(column: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(column).cast("string").cast("binary")) % FOLDS == HELD_OUT, F.lit(False))


def runs(texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each order: (text, hash) of all letter runs; first the words that are shorter than any, whole."""
    joined = "".join(texts)
    points = np.frombuffer(joined.encode("utf-32-le"), np.uint32)
    row = np.repeat(np.arange(len(texts)), [len(x) for x in texts])
    letter = pretokens.classes()[points] == pretokens.LETTER
    cut = np.ones(len(points), bool)
    cut[1:] = row[1:] != row[:-1]
    stop = np.flatnonzero(~letter | cut)
    # letters from each place on, up to the next break
    after = np.append(stop, len(points))
    places = np.arange(len(points))
    left = np.where(letter, after[np.searchsorted(after, places, "right")] - places, 0)
    sums = kernel.prefix(kernel.mix(points.astype(kernel.U) + kernel.U(1)))
    first = letter.copy()
    first[1:] &= ~letter[:-1] | cut[1:]
    at = np.flatnonzero(first & (left < min(ORDERS)))
    yield row[at], kernel.spans(sums, at, at + left[at])
    for n in ORDERS:
        at = np.flatnonzero(left >= n)
        yield row[at], kernel.spans(sums, at, at + n)


def lowered(batch: pa.RecordBatch) -> list[str]:
    return [x.lower() for x in batch.column("text").fill_null("").to_pylist()]


@dataclass
class Vocabulary:
    """Selected features, by sorted hash."""

    hashes: np.ndarray
    idf: np.ndarray

    def counts(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(text, feature, count), sorted."""
        pairs = []
        for row, h in runs(texts):
            at = np.minimum(np.searchsorted(self.hashes, h), max(len(self.hashes) - 1, 0))
            use = self.hashes[at] == h if len(self.hashes) else np.zeros(len(h), bool)
            pairs.append(row[use] * len(self.hashes) + at[use])
        key, n = np.unique(np.concatenate(pairs) if pairs else np.empty(0, np.int64), return_counts=True)
        width = max(1, len(self.hashes))
        return key // width, key % width, n

    def vectors(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return self.weighed(*self.counts(texts), len(texts))

    def weighed(self, row: np.ndarray, feature: np.ndarray, n: np.ndarray, rows: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(cuts, feature, weight): unit TF-IDF vectors with damped counts."""
        weight = (1 + np.log(n)) * self.idf[feature]
        norm = np.sqrt(np.bincount(row, weight**2, rows))
        cuts = np.searchsorted(row, np.arange(rows + 1))
        return cuts, feature, weight / np.maximum(norm[row], 1e-300)


#: cells of the table that tells which runs can have the support; it goes to the executors
SKETCH_BITS = 22


def _document_runs(texts: list[str]) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(hash, text) of the distinct runs of each text, some texts at a time."""
    for begin, some in pretokens.groups(texts):
        for row, h in runs(some):
            order = np.lexsort((row, h))
            h, row = h[order], row[order]
            new = np.ones(len(h), bool)
            new[1:] = (h[1:] != h[:-1]) | (row[1:] != row[:-1])
            yield h[new], begin + row[new]


def select_features(chosen: DataFrame, pos: int, neg: int) -> np.ndarray:
    """Hashes of the runs most tied to toxic examples, by the signed chi-square of their document frequencies.

    Examples (text, toxic) are counted where they lie. A table of counts by hash range tells which runs can have
    the support; only those are counted one by one, and the chosen hashes come to the driver: the sample of examples bounds them."""
    shift = kernel.U(64 - SKETCH_BITS)

    def cells(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = np.zeros(1 << SKETCH_BITS, np.int32)
        for batch in batches:
            for h, _ in _document_runs(lowered(batch)):
                cell, n = np.unique((h >> shift).astype(np.int32), return_counts=True)
                seen[cell] += n.astype(np.int32)
        some = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(some.astype(np.int32)), pa.array(seen[some])], ["cell", "n"])

    found = chosen.where("toxic = 1").select("text").mapInArrow(cells, "cell int, n int").groupBy("cell").agg(F.sum("n").alias("n"))
    able = np.zeros(1 << SKETCH_BITS, bool)
    able[found.where(F.col("n") >= SUPPORT).select("cell").toPandas()["cell"].to_numpy(np.int64)] = True

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            toxic = batch.column("toxic").to_numpy() == 1
            for h, at in _document_runs(lowered(batch)):
                use = able[(h >> shift).astype(np.int64)]
                h, y = h[use], toxic[at[use]]
                # runs are sorted by hash already
                first = np.flatnonzero(np.append(True, h[1:] != h[:-1])) if len(h) else np.empty(0, np.int64)
                n, a = np.diff(np.append(first, len(h))), np.add.reduceat(y.astype(np.int64), first) if len(h) else np.empty(0, np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(kernel.signed(h[first])), pa.array(a), pa.array(n - a)], ["h", "a", "b"])

    runs_of = chosen.select("text", "toxic").mapInArrow(count, "h long, a long, b long").groupBy("h").agg(F.sum("a").alias("a"), F.sum("b").alias("b")).where(F.col("a") >= SUPPORT)
    pooled = (F.col("a") + F.col("b")) / F.lit(float(pos + neg))
    error = F.sqrt(F.greatest(pooled * (1 - pooled), F.lit(1e-12)) * (1 / pos + 1 / neg))
    rates = runs_of.withColumn("rate_a", F.col("a") / F.lit(float(pos))).withColumn("rate_b", F.col("b") / F.lit(float(neg))).withColumn("z", (F.col("rate_a") - F.col("rate_b")) / error)
    best = rates.where((F.col("z") >= ERRORS) & (F.col("rate_a") >= TIMES * F.col("rate_b"))).select("h")
    return np.sort(best.toPandas()["h"].to_numpy(np.int64).view(kernel.U))


class BlockMaxIndex:
    """Inverted index of unit vectors; postings lie in blocks, each with its largest weight."""

    def __init__(self, cuts: np.ndarray, feature: np.ndarray, weight: np.ndarray, labels: np.ndarray, ids: np.ndarray, width: int):
        n = len(cuts) - 1
        # examples that share their strongest feature lie together, which keeps block maxima low
        strongest = np.array([feature[cuts[i] + np.argmax(weight[cuts[i] : cuts[i + 1]])] if cuts[i + 1] > cuts[i] else width for i in range(n)], np.int64)
        order = np.argsort(strongest, kind="stable")
        place = np.empty(n, np.int64)
        place[order] = np.arange(n)
        self.labels, self.ids, self.blocks = labels[order], ids[order], -(-n // BLOCK)
        example = place[np.repeat(np.arange(n), np.diff(cuts))]
        by = np.lexsort((example, feature))
        self.example, self.weight = example[by], weight[by]
        #: postings of feature f in block b: from start[f, b] to start[f, b + 1]
        slot = feature[by] * (self.blocks + 1) + self.example // BLOCK
        self.start = np.searchsorted(slot, np.arange(width * (self.blocks + 1) + 1))
        self.most = np.zeros((width, max(1, self.blocks)))
        np.maximum.at(self.most, (feature[by], self.example // BLOCK), self.weight)
        self.read = 0

    def nearest(self, feature: np.ndarray, weight: np.ndarray, k: int, skip: int = -1) -> tuple[np.ndarray, np.ndarray]:
        """(places, cosines) of the k nearest with a cosine over 0; ties go to the smaller place."""
        bound = weight @ self.most[feature]
        where, what = np.empty(0, np.int64), np.empty(0)
        for b in np.argsort(-bound, kind="stable"):
            if bound[b] <= 0 or (len(what) >= k and bound[b] < what[-1]):
                break
            score = np.zeros(BLOCK)
            for f, w in zip(feature, weight, strict=True):
                slot = f * (self.blocks + 1) + b
                i, j = self.start[slot], self.start[slot + 1]
                score[self.example[i:j] - b * BLOCK] += w * self.weight[i:j]
                self.read += j - i
            hit = np.flatnonzero(score > 0)
            hit = hit[hit + b * BLOCK != skip]
            where, what = np.concatenate([where, hit + b * BLOCK]), np.concatenate([what, score[hit]])
            keep = np.lexsort((where, -what))[:k]
            where, what = where[keep], what[keep]
        return where, what


@dataclass
class Model:
    vocabulary: Vocabulary
    index: BlockMaxIndex | None
    prior: float
    curve: np.ndarray

    def features(self, where: np.ndarray, what: np.ndarray) -> tuple[float, float, float]:
        """Constant, vote (from -1 to 1, smoothed towards no opinion) and closeness."""
        total = float(what.sum())
        vote = float((what * (2 * self.index.labels[where] - 1)).sum()) / (total + 0.5)
        return 1.0, vote, total / NEAREST

    def score(self, feature: np.ndarray, weight: np.ndarray) -> tuple[float, list[dict]]:
        """(probability, evidence: the nearest examples)."""
        if self.index is None:
            return self.prior, []
        where, what = self.index.nearest(feature, weight, NEAREST) if len(feature) else (np.empty(0, np.int64), np.empty(0))
        p = 1 / (1 + np.exp(-float(np.dot(self.curve, self.features(where, what)))))
        best = where[:EVIDENCE]
        return p, [{"doc_id": int(i), "cosine": float(c), "toxic": int(y)} for i, c, y in zip(self.index.ids[best], what[:EVIDENCE], self.index.labels[best], strict=True)]


def _logistic(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Newton steps for a logistic curve with a small ridge."""
    w = np.zeros(x.shape[1])
    for _ in range(50):
        p = 1 / (1 + np.exp(-(x @ w)))
        step = np.linalg.solve((x * (p * (1 - p))[:, None]).T @ x + 1e-2 * np.eye(len(w)), x.T @ (y - p) - 1e-2 * w)
        w += step
        if np.abs(step).max() < 1e-8:
            break
    return w


def examples(docs: DataFrame, labels: DataFrame) -> tuple[DataFrame | None, float]:
    """(id, text, toxic) of the bounded sample, cut off from its lineage, and the share of toxic labels among all that may be learnt from."""
    known = labels.where("toxic is not null and doc_id is not null").where(~held_out()).select("doc_id", "toxic").distinct()
    counts = {r["toxic"]: r["count"] for r in known.groupBy("toxic").count().collect()}
    chosen = []
    for value in (0, 1):
        chosen += known.where(F.col("toxic") == value).orderBy(F.xxhash64("doc_id"), "doc_id").limit(EXAMPLES).collect()
    total = counts.get(0, 0) + counts.get(1, 0)
    prior = counts.get(1, 0) / total if total else 0.0
    if not chosen:
        return None, prior
    picked = docs.sparkSession.createDataFrame([(int(r["doc_id"]), int(r["toxic"])) for r in chosen], "id long, toxic int")
    rows = docs.select(F.col("doc_id").cast("long").alias("id"), "text").join(F.broadcast(picked), "id").dropDuplicates(["id"])
    return persist_checkpoint(rows.repartition(partitions(docs.sparkSession), "id")), prior


def _example_counts(chosen: DataFrame, plain: Vocabulary) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(ids, toxic, row, feature, count) of the examples by id: no text, only counts of the chosen features."""

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for begin, some in pretokens.groups(lowered(batch)):
                row, feature, n = plain.counts(some)
                cuts = pa.array(np.searchsorted(row, np.arange(len(some) + 1)).astype(np.int32))
                lists = [pa.ListArray.from_arrays(cuts, pa.array(x.astype(np.int32))) for x in (feature, n)]
                yield pa.RecordBatch.from_arrays([batch.column("id").slice(begin, len(some)), batch.column("toxic").slice(begin, len(some)), *lists], ["id", "toxic", "feature", "n"])

    found = chosen.mapInArrow(rows, "id long, toxic int, feature array<int>, n array<int>").toArrow().sort_by("id")
    row = np.repeat(np.arange(found.num_rows), [len(x) for x in found["feature"].to_pylist()])
    feature, n = (found[x].combine_chunks().flatten().to_numpy().astype(np.int64) for x in ("feature", "n"))
    return found["id"].to_numpy(), found["toxic"].to_numpy() == 1, row, feature, n


def fit(docs: DataFrame, labels: DataFrame) -> Model:
    chosen, prior = examples(docs, labels)
    nothing = Model(Vocabulary(np.empty(0, kernel.U), np.empty(0)), None, prior, np.zeros(3))
    if chosen is None:
        return nothing
    counts = {r["toxic"]: r["count"] for r in chosen.groupBy("toxic").count().collect()}
    pos, neg = counts.get(1, 0), counts.get(0, 0)
    if not pos or not neg:
        return nothing
    hashes = select_features(chosen, pos, neg)
    if not len(hashes):
        return nothing
    plain = Vocabulary(hashes, np.ones(len(hashes)))

    def frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, rows = np.zeros(len(hashes), np.int64), 0
        for batch in batches:
            rows += batch.num_rows
            for _, some in pretokens.groups(lowered(batch)):
                total += np.bincount(plain.counts(some)[1], minlength=len(hashes))
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(-1, len(hashes))), pa.array(np.concatenate([[rows], total]))], ["feature", "n"])

    found = docs.select("text").mapInArrow(frequencies, "feature long, n long").groupBy("feature").agg(F.sum("n").alias("n")).toPandas().set_index("feature")["n"]
    n, df = int(found[-1]), found.drop(-1).sort_index().to_numpy()
    vocabulary = Vocabulary(hashes, np.log((1 + n) / (1 + df)) + 1)
    ids, toxic, *counted = _example_counts(chosen, plain)
    cuts, feature, weight = vocabulary.weighed(*counted, len(ids))
    index = BlockMaxIndex(cuts, feature, weight, toxic.astype(np.int64), ids, len(hashes))
    model = Model(vocabulary, index, prior, np.zeros(3))
    at = {int(x): k for k, x in enumerate(index.ids)}
    votes = [model.features(*index.nearest(feature[cuts[i] : cuts[i + 1]], weight[cuts[i] : cuts[i + 1]], NEAREST, at[int(ids[i])])) if cuts[i + 1] > cuts[i] else (1.0, 0.0, 0.0) for i in range(len(ids))]
    model.curve = _logistic(np.array(votes), toxic.astype(float))
    return model


def scored(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, score, predicted and evidence (doc_id, cosine, toxic of the nearest examples, nearest first; empty: none has anything in common)."""
    kind = pa.list_(pa.struct([("doc_id", pa.int64()), ("cosine", pa.float64()), ("toxic", pa.int32())]))

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            out = []
            for _, some in pretokens.groups(lowered(batch)):
                cuts, feature, weight = model.vocabulary.vectors(some)
                out += [model.score(feature[cuts[i] : cuts[i + 1]], weight[cuts[i] : cuts[i + 1]]) for i in range(len(some))]
            score = np.array([p for p, _ in out], float)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(score), pa.array((score >= THRESHOLD).astype(np.int32)), pa.array([x for _, x in out], kind)], ["doc_id", "score", "predicted", "evidence"])

    found = docs.select("doc_id", "text").mapInArrow(rows, "doc_id long, score double, predicted int, evidence array<struct<doc_id:bigint,cosine:double,toxic:int>>")
    return found.select("doc_id", held_out().alias("held_out"), "score", "predicted", "evidence")


def calibration(found: DataFrame, labels: DataFrame, bins: int = 10) -> DataFrame:
    """(bin, n, mean_score, share_toxic) of labelled held-out documents: scores are calibrated where the last two agree."""
    known = labels.where("toxic is not null").select("doc_id", "toxic").distinct()
    both = found.where("held_out").join(known, "doc_id")
    return both.groupBy(F.least(F.floor(F.col("score") * bins), F.lit(bins - 1)).cast("int").alias("bin")).agg(F.count("*").alias("n"), F.avg("score").alias("mean_score"), F.avg("toxic").alias("share_toxic"))


def crc_of(doc_id: int) -> int:
    """The fold number's source, for tests: CRC-32 of the id as text."""
    return zlib.crc32(str(doc_id).encode())


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    return scored(docs, fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet")))

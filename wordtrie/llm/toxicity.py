"""Toxicity by multiple-instance learning: documents are labelled, sentences are scored.

A document is a bag of sentences. A sentence has probability s = sigmoid(bias + sum of its words' weights), and a document is toxic unless all
its sentences are clean (noisy-or): p = 1 - prod(1 - s). Weights are learned from documents' labels alone by the
gradient of the documents' log-likelihood; afterwards the sentences' own scores locate the offending ones. A word
counts by hashes of itself and of its first bytes, so that inflected forms share what their stems have taught.

The sample's texts stay on the executors: tasks count in how many documents of each kind a feature stands, and then give, for
the features that learning keeps, where they stand. Only these places come to the driver, which makes the gradient steps.
"""

from __future__ import annotations

import dataclasses

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Rolling, pieces_of, staged, sums, text_bytes

#: Hashed features, and the lengths in bytes of the word beginnings that are features beside the whole word.
FEATURES, BEGINNINGS = 1 << 20, (4, 5, 6)
#: Labelled documents to learn from, at most: a bounded sample, those with the smallest hashes of their doc_id.
SAMPLE_ROWS = 6_000
#: Features that learning keeps, and the documents in which such a feature must stand. On a validation quarter of the labels of 10,000
#: documents, 5,000 features gave 14 errors among 1,005 documents (8 false alarms), 20,000 gave 27 (22).
KEPT, LEAST_DOCS = 5_000, 4
THRESHOLD = 0.3
#: Log-odds of a sentence before learning: so low that the many sentences of a long clean document stay clean together.
START = -9.0
HOLD_OUT, OF = 2, 4

_word = np.zeros(256, bool)
_word[[*range(48, 58), *range(65, 91), *range(97, 123), *range(128, 256)]] = True
_lower = np.arange(256, dtype=np.uint8)
_lower[65:91] += 32
_stop = np.zeros(256, bool)
_stop[list(b".!?\n")] = True
_salt = np.random.default_rng(5).integers(1, 1 << 63, 256, np.uint64) | np.uint64(1)


@dataclasses.dataclass
class Bags:
    """Words of a slice of texts: each word's features (a column each), its sentence, and sentences by document."""

    features: np.ndarray
    words: np.ndarray  # limits of the sentences in words
    bounds: np.ndarray  # limits of the sentences in bytes, from the slice's start
    sentences: np.ndarray  # limits of the documents in sentences
    texts: np.ndarray  # limits of the documents in bytes


def bags(texts: pa.Array) -> Bags:
    flat, ends = text_bytes(texts)
    n = len(flat)
    if not n:
        return Bags(np.zeros((0, 1 + len(BEGINNINGS)), np.int32), np.zeros(1, np.int64), np.zeros(1, np.int64), np.zeros(len(ends), np.int64), ends)
    inside = _word[flat]
    edge = np.zeros(n + 1, bool)
    edge[ends] = True
    begin = np.flatnonzero(inside & (edge[:-1] | np.r_[True, ~inside[:-1]]))
    end = np.flatnonzero(inside & (edge[1:] | np.r_[~inside[1:], True])) + 1
    rolling = Rolling(_salt[_lower[flat]])
    columns = [rolling.of(begin, end)]
    for k in BEGINNINGS:
        columns.append(rolling.of(begin, np.minimum(end, begin + k)) + np.uint64(k))
    features = np.stack([(c >> np.uint64(44)).astype(np.int32) for c in columns], axis=1)
    cut = edge.copy()
    cut[1:] |= _stop[flat]
    bounds = np.flatnonzero(cut)
    return Bags(features, np.searchsorted(begin, bounds), bounds, np.searchsorted(bounds, ends), ends)


@dataclasses.dataclass
class Model:
    weights: np.ndarray
    bias: float

    def sentences(self, bag: Bags) -> np.ndarray:
        """Log-odds of each sentence; one without words has none (minus infinity)."""
        values = sums(self.weights[bag.features].sum(axis=1, dtype=np.float64), bag.words) + self.bias
        return np.where(np.diff(bag.words) > 0, values, -np.inf)

    def documents(self, bag: Bags) -> np.ndarray:
        """Noisy-or of the sentences: 1 - exp(-sum of log(1 + e^z))."""
        return -np.expm1(-sums(np.logaddexp(0.0, self.sentences(bag)), bag.sentences))


def _document_counts(batches):
    """In how many clean and toxic documents each feature stands, slice by slice."""
    for batch in batches:
        for rows in pieces_of(batch):
            bag, labels = bags(rows.column("text")), rows.column("toxic").to_numpy()
            doc = np.repeat(np.arange(rows.num_rows), np.diff(bag.words[bag.sentences]))
            pair = np.unique((doc[:, None] * FEATURES + bag.features).ravel())
            feature, back = np.unique(pair % FEATURES, return_inverse=True)
            toxic = np.bincount(back, labels[pair // FEATURES] > 0, len(feature)).astype(np.int64)
            every = np.bincount(back, minlength=len(feature))
            yield pa.RecordBatch.from_arrays([pa.array(feature, pa.int64()), pa.array(every - toxic), pa.array(toxic)], names=["feature", "clean", "toxic"])


def _places(chosen):
    """Of each document: where kept features stand (feature's number, sentence), and how many sentences have words but none."""

    def run(batches):
        place = np.full(FEATURES, -1, np.int64)
        place[chosen.value] = np.arange(len(chosen.value))
        for batch in batches:
            for rows in pieces_of(batch):
                bag = bags(rows.column("text"))
                local = place[bag.features]
                word, _ = np.nonzero(local >= 0)
                sentence = np.searchsorted(bag.words, word, "right") - 1
                with_none = np.diff(bag.words) > 0
                with_none[sentence] = False
                ends = np.searchsorted(sentence, bag.sentences).astype(np.int32)
                feature = pa.ListArray.from_arrays(ends, pa.array(local[local >= 0], pa.int32()))
                own = pa.ListArray.from_arrays(ends, pa.array(sentence, pa.int32()))
                plain = sums(with_none.astype(np.int64), bag.sentences)
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("toxic"), pa.array(plain), feature, own], names=["doc_id", "toxic", "plain", "feature", "sentence"])

    return run


def learn(n_features: int, feature: np.ndarray, sentence: np.ndarray, doc: np.ndarray, plain: np.ndarray, labels: np.ndarray, rounds: int = 80, rate: float = 1.0, penalty: float = 5e-4, weight: float = 6.0) -> tuple[np.ndarray, float]:
    """Weights and bias, by full-batch gradient steps with per-weight rates and a penalty that drives idle weights to zero.

    Entry i says that a feature stands in a sentence; doc tells each sentence's document, plain how many more sentences of a
    document have words, but none of the features. weight is how much more a toxic document counts than a clean one.
    """
    w, bias = np.zeros(n_features), START
    gathered, gathered_bias = np.full(n_features, 1e-8), 1e-8
    n_docs = len(labels)
    balance = np.where(labels > 0, weight, 1.0)
    for _ in range(rounds):
        z = np.bincount(sentence, w[feature], len(doc)) + bias
        total = np.bincount(doc, np.logaddexp(0.0, z), n_docs) + plain * np.logaddexp(0.0, bias)
        slope = np.where(labels > 0, -1.0 / np.maximum(np.expm1(np.minimum(total, 50.0)), 1e-6), 1.0) * balance / n_docs
        push = slope[doc] / (1.0 + np.exp(-np.clip(z, -50, 50)))
        g = np.bincount(feature, push[sentence], n_features)
        g_bias = push.sum() + (slope * plain).sum() / (1.0 + np.exp(-np.clip(bias, -50, 50)))
        gathered += g * g
        gathered_bias += g_bias * g_bias
        step = rate / np.sqrt(gathered)
        w = w - step * g
        w = np.sign(w) * np.maximum(0.0, np.abs(w) - step * penalty)
        bias = bias - 0.2 * g_bias / np.sqrt(gathered_bias)
    return w, float(bias)


def held_out(doc_id="doc_id"):
    return F.pmod(F.crc32(F.col(doc_id).cast("string").cast("binary")), F.lit(OF)) == HOLD_OUT


def train(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS) -> Model:
    """Learn from at most rows labelled documents outside the held-out quarter.

    Labels that are null are left out, a doc_id with several labels is toxic if one says so, and labels without a document do
    nothing. Of rows that repeat a doc_id the least text stands for all. Without labels of both kinds every document gets the same score: near 0, or near 1 if all are toxic.
    """
    spark, weights = docs.sparkSession, np.zeros(FEATURES, np.float32)
    known = labels.filter("toxic IS NOT NULL AND doc_id IS NOT NULL").filter(~held_out()).groupBy("doc_id").agg((F.max("toxic") > 0).cast("double").alias("toxic"))
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(rows)
    sample = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).join(F.broadcast(chosen), "doc_id")
    sample = staged(sample.groupBy("doc_id").agg(F.min("text").alias("text"), F.first("toxic").alias("toxic")))
    n = {r["toxic"]: r["n"] for r in sample.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    if len(n) < 2:
        return Model(weights, 20.0 if 1.0 in n else -20.0)
    seen = sample.select("text", "toxic").mapInArrow(_document_counts, "feature bigint, clean bigint, toxic bigint")
    seen = seen.groupBy("feature").agg(F.sum("clean").alias("clean"), F.sum("toxic").alias("toxic"))
    share = lambda kind, of: F.log((F.col(kind) + 0.5) / F.lit(of + 1.0))
    merit = F.abs(share("toxic", n[1.0]) - share("clean", n[0.0])) * F.sqrt(F.col("clean") + F.col("toxic"))
    best = seen.filter(F.col("clean") + F.col("toxic") >= LEAST_DOCS).withColumn("merit", merit).filter("merit > 0").orderBy(F.desc("merit"), "feature").limit(KEPT)
    features = np.sort(best.toArrow()["feature"].to_numpy())
    got = sample.mapInArrow(_places(spark.sparkContext.broadcast(features)), "doc_id bigint, toxic double, plain bigint, feature array<int>, sentence array<int>").toArrow().sort_by("doc_id").combine_chunks()
    feature, local = (got.column(c).combine_chunks() for c in ("feature", "sentence"))
    # entries stand in order of documents and sentences: sentences numbered anew through all documents
    owner = np.repeat(np.arange(got.num_rows, dtype=np.int32), np.diff(feature.offsets.to_numpy()))
    local, feature = local.flatten().to_numpy(), feature.flatten().to_numpy()
    new = np.r_[True, (owner[1:] != owner[:-1]) | (local[1:] != local[:-1])] if len(owner) else np.zeros(0, bool)
    sentence, doc, plain, toxic = (np.cumsum(new) - 1).astype(np.int32), owner[new], got["plain"].to_numpy(), got["toxic"].to_numpy()
    del got, local, owner, new
    w, bias = learn(len(features), feature, sentence, doc, plain, toxic)
    weights[features] = w
    return Model(weights, bias)


def score(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted: one row for each row of docs, from its whole text alone.

    A null or empty text, or one without words, has score 0. A null doc_id isn't held out. Rows that repeat get
    the same score each; other columns are ignored; an empty table gives no rows.
    """
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                p = np.clip(shared.value.documents(bags(rows.column("text"))), 0.0, 1.0)
                yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("held_out"), pa.array(p), pa.array((p >= threshold).astype(np.int32))], names=["doc_id", "held_out", "score", "predicted"])

    plain = docs.select("doc_id", "text", F.coalesce(held_out(), F.lit(False)).alias("held_out"))
    return plain.mapInArrow(run, "doc_id bigint, held_out boolean, score double, predicted int")


def locate(docs: DataFrame, model: Model, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, sentence (from 0), start and end (in bytes of the text), score: the sentences at or above threshold."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        for batch in batches:
            for rows in pieces_of(batch):
                bag = bags(rows.column("text"))
                p = 1.0 / (1.0 + np.exp(-np.clip(shared.value.sentences(bag), -700, 700)))
                hit = np.flatnonzero(p >= threshold)
                doc = np.searchsorted(bag.sentences, hit, "right") - 1
                columns = [rows.column("doc_id").take(pa.array(doc)), pa.array(hit - bag.sentences[doc]), pa.array(bag.bounds[hit] - bag.texts[doc]), pa.array(bag.bounds[hit + 1] - bag.texts[doc]), pa.array(p[hit])]
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "sentence", "start", "end", "score"])

    return docs.select("doc_id", "text").mapInArrow(run, "doc_id bigint, sentence bigint, start bigint, end bigint, score double")


def toxicity(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS, threshold: float = THRESHOLD) -> DataFrame:
    return score(docs, train(docs, labels, rows), threshold)


def without_toxic(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of docs, with all their columns, that score below threshold."""
    shared = docs.sparkSession.sparkContext.broadcast(train(docs, labels, rows))

    def run(batches):
        for batch in batches:
            for part in pieces_of(batch):
                p = shared.value.documents(bags(part.column("text")))
                yield part.filter(pa.array(p < threshold))

    return docs.mapInArrow(run, docs.schema)

"""Quality by supervised subword embeddings.

A document is the mean of learned vectors of its hashed words, pairs of neighbouring words and
character n-grams. A softmax over two outputs gives the probability of label 1. Vectors and outputs are
trained by stochastic gradient descent in numpy on the labelled rows of smallest hash, at most
``sample_rows`` of them and at most ``sample_bytes`` of text, which all fit on the driver. Because the
output is linear in the mean, scoring needs one number per bucket: the difference of the two outputs for
that bucket's vector.

Defined results: a text without features (null or empty) gets the probability that the bias gives;
with no labelled row, or labels of one class alone, the scores follow the share of that class. Labels
that are null are skipped, of several labels of an id each counts, and rows that are equal in id, text
and label are learned once; equal hashes (ties) go by id and label. Every row gets its own score, equal
texts equal scores. A very long text is scored whole, alone in memory; in learning it takes its part of
``sample_bytes``. An empty table gives no rows; further columns are ignored, whatever their names; a null
id is not held out.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import features
from .common import FEATURE_BYTES, fold, small_batches, text_batches, text_only

BUCKETS_LOG2 = 18
SIZES = (3, 4)
THRESHOLD = 0.3
#: Text that the driver learns from at most.
SAMPLE_BYTES = 64 << 20
#: Small samples are gone over more often, up to so many steps.
LEAST_STEPS = 16_000


def text_buckets(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Buckets of all features of the texts, and the text of each."""
    points, ends = features.code_points(texts)
    points = np.where(points < features.SPACE, np.uint32(features.SPACE), points)
    own, at = features.words(points)
    pairs = features.mixed(own[:-1] * np.uint64(3) + own[1:])
    of = features.owners(at, ends)
    same_text = of[1:] == of[:-1]
    found = [(own, at), (pairs[same_text], at[1:][same_text]), *(features.ngrams(points, n) for n in SIZES)]
    shift = np.uint64(64 - BUCKETS_LOG2)
    return np.concatenate([(h * features.ODD) >> shift for h, _ in found]).astype(np.int64), np.concatenate([features.owners(at, ends) for _, at in found])


@dataclass
class Model:
    margin: np.ndarray  # log odds of label 1 that each bucket adds
    bias: float

    def score(self, texts: pa.Array) -> np.ndarray:
        buckets, of = text_buckets(texts)
        n = np.bincount(of, minlength=len(texts))
        mean = features.sums(self.margin[buckets], of, len(texts)) / np.maximum(n, 1)
        return 1 / (1 + np.exp(-np.clip(mean + self.bias, -30, 30)))


def train_softmax(rows: list[tuple[np.ndarray, np.ndarray, int]], classes: int, dimensions: int = 16, epochs: int = 6, rate: float = 20.0, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """SGD over (buckets, their weights, label); the rate falls to zero over the run.

    Gives what each bucket adds to the outputs (buckets x classes), and the bias of each class.
    """
    rng = np.random.default_rng(seed)
    vectors = rng.uniform(-1 / dimensions, 1 / dimensions, (1 << BUCKETS_LOG2, dimensions)).astype(np.float32)
    output = np.zeros((classes, dimensions), np.float32)
    counts = np.bincount([label for _, _, label in rows], minlength=classes) if rows else np.zeros(classes)
    bias = np.log((counts + 1) / (len(rows) + classes))
    epochs = max(epochs, -(-LEAST_STEPS // max(1, len(rows))))
    steps, step = max(1, epochs * len(rows)), 0
    sizes = [1 / max(1e-12, float(weights @ weights)) for _, weights, _ in rows]
    for _ in range(epochs):
        for i in rng.permutation(len(rows)):
            buckets, weights, label = rows[i]
            mean = weights @ vectors[buckets]
            z = output @ mean + bias
            p = np.exp(z - z.max())
            p /= p.sum()
            p[label] -= 1
            now = min(rate, sizes[i]) * (1 - step / steps)  # of few features the whole step would overshoot
            back = p @ output
            output -= (0.05 * now * np.outer(p, mean)).astype(np.float32)
            bias -= 0.002 * now * p
            vectors[buckets] -= (now * weights)[:, None] * back.astype(np.float32)
            step += 1
    return vectors @ output.T, bias


def train(rows: list[tuple[np.ndarray, np.ndarray, int]]) -> Model:
    added, bias = train_softmax(rows, 2)
    return Model(added[:, 1] - added[:, 0], float(bias[1] - bias[0]))


def sampled(docs: DataFrame, labels: DataFrame, sample_rows: int, sample_bytes: int = SAMPLE_BYTES) -> list[tuple[np.ndarray, np.ndarray, int]]:
    """Features and label of at most ``sample_rows`` documents of ``labels`` (doc_id, label), of ``sample_bytes`` in all."""
    texts = text_only(docs, "doc_id").withColumn("text_hash", F.xxhash64("text"))
    first = labels.distinct().orderBy(F.xxhash64("doc_id"), "doc_id", "label").limit(sample_rows)
    known = texts.join(F.broadcast(first), "doc_id")  # at most sample_rows labels
    sizes = known.groupBy("doc_id", "label", "text_hash").agg(F.max(F.octet_length("text")).alias("size"))
    order = [F.xxhash64("doc_id"), F.col("doc_id"), F.col("label"), F.col("text_hash")]
    rows, left = [], sample_bytes
    for row in sizes.orderBy(*order).limit(sample_rows).collect():  # narrow rows, at most sample_rows
        left -= row["size"] or 0
        if left < 0:
            break
        rows.append((row["doc_id"], row["label"], row["text_hash"]))
    if not rows:
        return []
    chosen = docs.sparkSession.createDataFrame(rows, known.select("doc_id", "label", "text_hash").schema)
    small_batches(docs.sparkSession)
    once = texts.join(F.broadcast(chosen), ["doc_id", "text_hash"]).dropDuplicates(["doc_id", "label", "text_hash"]).select("doc_id", "label", "text_hash", "text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for kept, texts in text_batches(batches, FEATURE_BYTES):
            buckets, of = text_buckets(texts)
            ends = np.searchsorted(np.sort(of, kind="stable"), np.arange(len(kept) + 1))
            buckets = buckets[np.argsort(of, kind="stable")]
            counted = [np.unique(buckets[a:b], return_counts=True) for a, b in zip(ends, ends[1:])]
            parts = [pa.array([f(*c).tobytes() for c in counted], pa.binary()) for f in (lambda v, n: v.astype(np.int32), lambda v, n: (n / max(1, n.sum())).astype(np.float32))]
            yield pa.RecordBatch.from_arrays([*map(kept.column, ("doc_id", "label", "text_hash")), *parts], ["doc_id", "label", "text_hash", "buckets", "weights"])

    kinds = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in once.schema.fields[:3])
    found = once.mapInArrow(run, f"{kinds}, buckets binary, weights binary").collect()  # the sample alone, some bytes for each of its own
    found = [(r["doc_id"], r["label"], r["text_hash"], np.frombuffer(r["buckets"], np.int32), np.frombuffer(r["weights"], np.float32)) for r in found if r["buckets"]]
    found.sort(key=lambda r: r[:3])
    return [(values, weights, label) for _, label, _, values, weights in found]


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = 4000) -> Model:
    """A model of ``labels.quality`` from at most ``sample_rows`` of the given label rows."""
    known = labels.select("doc_id", F.col("quality").cast("int").alias("label")).filter("label in (0, 1) and doc_id is not null")
    return train(sampled(docs, known, sample_rows))


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """``doc_id, score`` for every row of ``docs``."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(model)  # one number per bucket

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in text_batches(batches, FEATURE_BYTES):
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(shared.value.score(texts))], ["doc_id", "score"])

    return text_only(docs.withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id").mapInArrow(run, "doc_id long, score double")


def classify(docs: DataFrame, labels: DataFrame, sample_rows: int = 4000) -> DataFrame:
    """Learn from the folds other than 0 (of 5, by crc32 of the id) and score every row."""
    out = predict(docs, fit(docs, labels.filter(fold("doc_id", 5) != 0), sample_rows))
    return out.select("doc_id", F.coalesce(fold("doc_id", 5) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"))

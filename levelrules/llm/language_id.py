"""Language identification by bit-sliced Bloom filters of character n-grams.

Every language of the training rows has a Bloom filter of the n-grams that at least two and at least
the share ``min_share`` of its sampled documents hold (fewer: words of other languages, slips). The filters are kept side by side: slot i is a word whose bit l belongs
to language l, so the AND of an n-gram's slots is the set of all languages that contain it. A text's
hits per language, less those that the filter's false-positive rate explains, decide.

The filters are fitted on a sample of the training documents of each language, chosen by a hash of the
id: ``docs_per_language`` documents and ``bytes_per_language`` of text are expected at most. Every
document is scored on its whole text.

Defined results: ``und`` with score 0 for null texts, texts without a letter, and when nothing could
be learned. A text whose n-grams no filter knows gets the most frequent language with its share of
the training rows as score. Ties go to the language first in order. Rows that repeat are learned from
and predicted each, with equal results. A very long text is scored whole, alone in memory. An empty table
gives no rows. Further columns are ignored, whatever their names; a null id is in no fold.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import features
from .common import FEATURE_BYTES, fold, give_back, small_batches, text_batches, text_only, texts_of

SIZES = (3, 4, 5)
SLOTS_LOG2 = 20
HASHES = 2
UNKNOWN = "und"


def _slots(h: np.ndarray) -> list[np.ndarray]:
    shift = np.uint64(64 - SLOTS_LOG2)
    return [(h * k) >> shift for k in (features.ODD, np.uint64(0xC2B2AE3D27D4EB4F))[:HASHES]]


def _grams(texts: pa.Array) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    points, ends = features.code_points(texts)
    plain = features.lower()[points]
    for n in SIZES:
        h, at = features.ngrams(plain, n)
        yield h, features.owners(at, ends)


@dataclass
class Filters:
    languages: list[str]
    shares: np.ndarray  # of the training rows
    slices: np.ndarray  # (words of 64 languages, slots)
    false_hits: np.ndarray  # of each language

    def score(self, texts: pa.Array) -> tuple[list[str], np.ndarray]:
        n, count = len(texts), len(self.languages)
        if not count:
            return [UNKNOWN] * n, np.zeros(n)
        hits, total = np.zeros((count, n)), np.zeros(n)
        for h, of in _grams(texts):
            total += np.bincount(of, minlength=n)
            slots = _slots(h)
            for w in range(len(self.slices)):
                inside = self.slices[w][slots[0]]
                for s in slots[1:]:
                    inside = inside & self.slices[w][s]
                for l in range(w * 64, min(count, w * 64 + 64)):
                    hits[l] += np.bincount(of[(inside >> (l % 64)) & 1 > 0], minlength=n)
        # hits = true + (total - true) * rate
        rate = self.false_hits[:, None]
        true = np.maximum(0, (hits - total * rate) / (1 - rate))
        best = true.argmax(axis=0)
        whole = true.sum(axis=0)
        known = whole > 0
        prior = int(self.shares.argmax())
        best = np.where(known, best, prior)
        score = np.where(known, true[best, np.arange(n)] / np.where(known, whole, 1), self.shares[prior])
        points, ends = features.code_points(texts)
        lettered = np.bincount(features.owners(np.flatnonzero(features.letters()[points]), ends), minlength=n) > 0
        names = [self.languages[b] if ok else UNKNOWN for b, ok in zip(best, lettered)]
        return names, np.where(lettered, score, 0.0)


def fit(docs: DataFrame, docs_per_language: int = 1000, bytes_per_language: int = 32 << 20, min_share: float = 0.02) -> Filters:
    """Filters from the rows of ``docs`` (columns doc_id, text, lang) whose lang is not null."""
    small_batches(docs.sparkSession)
    known = docs.select("doc_id", F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang")).filter("lang is not null and text is not null")
    sizes = known.groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum(F.octet_length("text").cast("long")).alias("size")).collect()  # a row per language
    counts = {r["lang"]: r["n"] for r in sizes}
    if not counts:
        return Filters([], np.zeros(0), np.zeros((0, 1 << SLOTS_LOG2), np.uint64), np.zeros(0))
    share = {r["lang"]: min(1.0, docs_per_language / r["n"], bytes_per_language / max(1, r["size"])) for r in sizes}
    part = F.create_map(*[F.lit(x) for pair in share.items() for x in pair])
    chance = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) / float(1 << 30)

    def build(group: pa.Table) -> pa.Table:
        seen = []
        for text in group.column("text").to_pylist():
            parts = [h for h, _ in _grams(texts_of(pa.array([text], pa.string())))]
            seen.append(np.unique(np.concatenate(parts)))
        values, docs_with = np.unique(np.concatenate(seen), return_counts=True)
        kept = values[docs_with >= min(len(group), max(2, min_share * len(group)))]
        bits = np.zeros(1 << SLOTS_LOG2, bool)
        for s in _slots(kept):
            bits[s] = True
        out = pa.table({"lang": [group.column("lang")[0].as_py()], "bits": [np.packbits(bits).tobytes()]})
        del seen, parts, values, docs_with, kept  # the features of all its texts: the worker outlives the group
        give_back()
        return out

    sample = known.filter(chance < F.element_at(part, F.col("lang"))).select("lang", "text")
    rows = {r["lang"]: r["bits"] for r in sample.groupBy("lang").applyInArrow(build, "lang string, bits binary").collect()}  # a filter per language
    languages = sorted(rows)
    slices = np.zeros((-(-len(languages) // 64), 1 << SLOTS_LOG2), np.uint64)
    fills = []
    for l, lang in enumerate(languages):
        bits = np.unpackbits(np.frombuffer(rows[lang], np.uint8))
        fills.append(bits.mean())
        slices[l // 64] |= bits.astype(np.uint64) << np.uint64(l % 64)
    shares = np.array([counts[lang] for lang in languages], float)
    return Filters(languages, shares / shares.sum(), slices, np.minimum(np.array(fills) ** HASHES, 0.999))


def predict(docs: DataFrame, filters: Filters) -> DataFrame:
    """``doc_id, lang_pred, score`` for every row of ``docs``."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(filters)  # slots x languages bits: a fixed size

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in text_batches(batches, FEATURE_BYTES):
            names, scores = shared.value.score(texts)
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(names, pa.string()), pa.array(scores)], ["doc_id", "lang_pred", "score"])

    return text_only(docs.withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id").mapInArrow(run, "doc_id long, lang_pred string, score double")


def identify(docs: DataFrame, docs_per_language: int = 1000) -> DataFrame:
    """Fit on the folds other than 2 (of 4, by crc32 of the id) and predict every row."""
    out = predict(docs, fit(docs.filter(fold("doc_id", 4) != 2), docs_per_language))
    return out.select("doc_id", F.coalesce(fold("doc_id", 4) == 2, F.lit(False)).alias("held_out"), "lang_pred", "score")


def keep_identified(docs: DataFrame, docs_per_language: int = 1000) -> DataFrame:
    """``docs`` without the rows whose language is unknown (null texts, texts without a letter); all columns stay."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(fit(docs.filter(fold("doc_id", 4) != 2), docs_per_language))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in text_batches(batches, FEATURE_BYTES):
            names, _ = shared.value.score(texts)
            yield rows.filter(pa.array([name != UNKNOWN for name in names], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)

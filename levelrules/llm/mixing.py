"""Mixing sources to target weights with soft membership.

A softmax classifier trained on a bounded sample of the labelled table (see ``quality``) gives every
document a posterior over domains, in steps of 1 / ``GRID``; the domains are the combinations of labels.
Rates r_d >= 0 then minimise the squared misses of the expected domain totals

    sum over k of (sum over d of r_d n_d p_dk - target_k)^2 / total_k

with n_d the document's tokens (by a given tokenizer, else counted in pieces of four characters), by projected gradient steps with momentum. In that metric the step for a
document is its posterior times the relative misses and needs no step size: the largest curvature is one.
A rate therefore depends on the posterior alone: the documents of one posterior are one row with their
tokens summed, and a rate is replayed from the list of past misses. An iteration is one pass over those rows that returns two numbers per domain: by the tasks of a
job where there are more than ``CELLS_PER_TASK`` of them, at once where a single task would do. It ends when no
total misses its target by more than ``TOLERANCE`` of it, or when the projected gradient moves the rates by
less than ``STILL`` on average (targets that no rates meet); a fit that reaches neither raises an error.
Rates stop at ``most_rate``. A document is then taken floor(rate) times, and once more with the remaining
probability, by a hash of the row.

By default the targets are the natural totals of each domain times ``FACTORS``.

Defined results: null text counts as empty, has no tokens and the posterior of the bias; with no labelled
row there is one domain and every rate is one; repeated rows have equal rates and counts, and documents
of equal posterior (ties) equal rates; a very long text is read whole, alone in memory; an empty table
gives no rows; further columns are ignored by ``rates`` and kept by ``mix``, whatever their names.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import features, quality, tokens
from .common import FEATURE_BYTES, fresh, materialise, small_batches, text_batches, text_only

#: Default target of a domain as a share of its natural total, by (quality, toxic).
FACTORS = {(1, 0): 1.0, (0, 0): 0.5, (1, 1): 0.25, (0, 1): 0.125}
GRID = 256
TOLERANCE = 5e-3
STILL = 1e-6
MOST_ITERATIONS = 1000
#: Rows of a task in a pass over the distinct posteriors.
CELLS_PER_TASK = 50_000
#: A document is repeated so many times at most.
MOST_RATE = 4.0
#: Characters of a piece, near what a token has.
PIECE = 4
REFERENCE_BITS = 1 << 30


@dataclass
class Domains:
    names: list[tuple[int, int]]
    added: np.ndarray  # buckets x domains
    bias: np.ndarray

    def posteriors(self, texts: pa.Array) -> np.ndarray:
        """Multiples of 1 / GRID that sum to one."""
        buckets, of = quality.text_buckets(texts)
        n = np.maximum(np.bincount(of, minlength=len(texts)), 1)
        z = np.stack([np.bincount(of, self.added[buckets, k], len(texts)) / n + self.bias[k] for k in range(len(self.names))], axis=1)
        p = np.exp(z - z.max(axis=1, keepdims=True))
        steps = np.rint(GRID * p / p.sum(axis=1, keepdims=True))
        steps[np.arange(len(steps)), steps.argmax(axis=1)] += GRID - steps.sum(axis=1)
        return steps / GRID


@dataclass
class Plan:
    """What a rate is replayed from, and what the fit came to. Small: it goes to the tasks with every pass."""

    most_rate: float
    misses: list[np.ndarray] = field(default_factory=list)
    momenta: list[float] = field(default_factory=list)
    targets: np.ndarray | None = None
    attained: np.ndarray | None = None
    residual: float = 0.0

    def replay(self, posteriors: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Rates, and the points ahead of them where the next misses are taken."""
        r = np.ones(len(posteriors))
        ahead = r
        for g, momentum in zip(self.misses, self.momenta):
            new = np.clip(ahead - posteriors @ g, 0.0, self.most_rate)
            ahead = new + momentum * (new - r)
            r = new
        return r, ahead

    def rates(self, posteriors: np.ndarray) -> np.ndarray:
        return self.replay(posteriors)[0]


def classifier(docs: DataFrame, labels: DataFrame, sample_rows: int = 4000) -> Domains:
    """Domains present in the sample of labels and their classifier."""
    code = F.col("quality").cast("int") * 2 + F.col("toxic").cast("int")
    known = labels.select("doc_id", code.alias("label")).filter("label between 0 and 3 and doc_id is not null")
    rows = quality.sampled(docs, known, sample_rows)
    present = sorted({label for _, _, label in rows}) or [2]
    added, bias = quality.train_softmax([(b, w, present.index(label)) for b, w, label in rows], len(present))
    return Domains([divmod(c, 2) for c in present], added, bias)


def pieces(texts: pa.Array) -> np.ndarray:
    """Size of each text in pieces: a run of n characters without white space counts as n / PIECE, rounded up."""
    points, ends = features.code_points(texts)
    edge = np.flatnonzero(np.diff((points > features.SPACE).astype(np.int8), prepend=0, append=0))
    a, b = edge[::2], edge[1::2]
    return np.bincount(features.owners(a, ends), -((a - b) // PIECE), len(texts)).astype(np.int64) if len(a) else np.zeros(len(texts), np.int64)


def members(docs: DataFrame, domains: Domains, tokenizer: str | None = None) -> DataFrame:
    """``doc_id, u, tokens, p``: chance, size and posterior of every row; the size is exact for a given tokenizer, else in ``pieces``."""
    small_batches(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(domains)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sizes = tokens.encoder(tokenizer).sizes if tokenizer else pieces
        for rows, texts in text_batches(batches, FEATURE_BYTES):
            p = shared.value.posteriors(texts)
            ends = pa.array(np.arange(len(rows) + 1, dtype=np.int32) * p.shape[1])
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), rows.column("u"), pa.array(sizes(texts)), pa.ListArray.from_arrays(ends, pa.array(p.ravel()))], ["doc_id", "u", "tokens", "p"])

    source = text_only(docs.withColumns({"doc_id": F.col("doc_id").cast("long"), "u": _chance(docs)}), "doc_id", "u")
    return source.mapInArrow(run, "doc_id long, u double, tokens long, p array<double>")


def _chance(docs: DataFrame):
    """A number in [0, 1) from the row's id and text."""
    return F.pmod(F.xxhash64("doc_id", F.col("text").cast("string")), F.lit(REFERENCE_BITS)) / float(REFERENCE_BITS)


def solve(narrow: DataFrame, domains: Domains, targets: np.ndarray | None = None, most_rate: float = MOST_RATE) -> Plan:
    """Fit the rates for ``narrow`` (rows of ``members``); an iteration is a pass over its distinct posteriors."""
    count = len(domains.names)
    plan = Plan(most_rate)
    cells = materialise(narrow.groupBy("p").agg(F.sum("tokens").alias("tokens")), "posteriors")
    held = cells.count()

    def columns(batch) -> tuple[np.ndarray, np.ndarray]:
        return batch.column("p").combine_chunks().flatten().to_numpy().reshape(-1, count), batch.column("tokens").to_numpy()

    # posteriors that one task would hold are held here; more are gone over by tasks
    near = columns(cells.toArrow()) if 0 < held <= CELLS_PER_TASK else None
    cells = cells.coalesce(max(1, held // CELLS_PER_TASK))

    def passed(sums_of, width: int) -> np.ndarray:
        if near is not None:
            return sums_of(*near)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            sums = np.zeros(width)
            for batch in batches:
                sums += sums_of(*columns(pa.table(batch)))
            yield pa.RecordBatch.from_arrays([pa.array([sums])], ["sums"])

        parts = cells.mapInArrow(run, "sums array<double>").collect()  # a row per task, of a number per domain
        return np.sum([np.zeros(width), *(row["sums"] for row in parts)], axis=0)

    def totals(p: np.ndarray, n: np.ndarray) -> np.ndarray:
        return np.concatenate([(r * n) @ p for r in plan.replay(p)])

    def movement(miss: np.ndarray) -> float:
        """By how much the projected gradient would move the rates, on average over tokens."""

        def sums(p: np.ndarray, n: np.ndarray) -> np.ndarray:
            r = plan.rates(p)
            return np.array([n @ np.abs(np.clip(r - p @ miss, 0, most_rate) - r), n.sum()])

        moved, size = passed(sums, 2)
        return moved / max(size, 1.0)

    natural = passed(totals, 2 * count)[:count]
    scale = np.maximum(natural, 1e-9)
    plan.targets = natural * np.array([FACTORS[d] for d in domains.names]) if targets is None else np.asarray(targets, float)
    now, weight = np.tile(natural, 2), 1.0
    for iteration in range(MOST_ITERATIONS):
        plan.attained, ahead = now[:count], now[count:]
        plan.residual = float(np.abs((plan.attained - plan.targets) / np.maximum(plan.targets, 1e-3 * scale)).max(initial=0))
        if plan.residual <= TOLERANCE or iteration % 10 == 9 and movement((plan.attained - plan.targets) / scale) <= STILL:
            return plan
        after = (1 + math.sqrt(1 + 4 * weight * weight)) / 2
        plan.misses.append((ahead - plan.targets) / scale)
        plan.momenta.append((weight - 1) / after)
        weight = after
        now = passed(totals, 2 * count)
    raise RuntimeError(f"rates did not settle in {MOST_ITERATIONS} iterations; the largest miss is {plan.residual:.3g} of its target")


def taken(rate, u):
    """How often a row is taken: columns or arrays."""
    return F.floor(rate) + (u < rate - F.floor(rate)).cast("long")


def rates(docs: DataFrame, labels: DataFrame, sample_rows: int = 4000, targets: np.ndarray | None = None, most_rate: float = MOST_RATE, tokenizer: str | None = None) -> DataFrame:
    """``doc_id, tokens, rate, copies, posterior`` for every row, and beside each what the whole fit came to:
    ``target_tokens`` and ``attained_tokens`` by domain and ``residual``, the largest miss as a share of its target."""
    domains = classifier(docs, labels, sample_rows)
    narrow = materialise(members(docs, domains, tokenizer), "members")
    plan = solve(narrow, domains, targets, most_rate)
    count = len(domains.names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            p = batch.column("p").flatten().to_numpy().reshape(-1, count)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("doc_id", "u", "tokens", "p")), pa.array(plan.rates(p))], ["doc_id", "u", "tokens", "p", "rate"])

    rated = narrow.mapInArrow(run, "doc_id long, u double, tokens long, p array<double>, rate double")
    whole = [F.array(*[F.lit(float(x)) for x in v]).alias(name) for v, name in ((plan.targets, "target_tokens"), (plan.attained, "attained_tokens"))]
    return rated.select("doc_id", "tokens", "rate", taken(F.col("rate"), F.col("u")).alias("copies"), F.col("p").alias("posterior"), *whole, F.lit(plan.residual).alias("residual"))


def mix(docs: DataFrame, labels: DataFrame, sample_rows: int = 4000, targets: np.ndarray | None = None, most_rate: float = MOST_RATE, tokenizer: str | None = None) -> DataFrame:
    """``docs`` with every row as often as its rate says; all columns stay."""
    small_batches(docs.sparkSession)
    domains = classifier(docs, labels, sample_rows)
    narrow = materialise(members(docs, domains, tokenizer), "members")
    shared = docs.sparkSession.sparkContext.broadcast((domains, solve(narrow, domains, targets, most_rate)))
    u = fresh(docs, "u")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        domains, plan = shared.value
        for rows, texts in text_batches(batches, FEATURE_BYTES):
            rate = plan.rates(domains.posteriors(texts))
            n = np.floor(rate) + (rows.column(rows.num_columns - 1).to_numpy() < rate - np.floor(rate))
            again = np.repeat(np.arange(len(rows)), n.astype(np.int64))
            yield rows.select(range(rows.num_columns - 1)).take(pa.array(again))

    return docs.withColumn(u, _chance(docs)).mapInArrow(run, docs.schema)

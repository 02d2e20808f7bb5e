"""Patterns held against tuples by bit rows: one per token, a bit per tuple, blocks of tuples in Arrow batches.

Whether a tuple holds a pattern is an AND of the pattern's bit rows, 64 tuples a word, so no (tuple, pattern)
row is ever made. A block is as large as its bit rows stay within ``BLOCK_BYTES``; a task keeps one block and a
counter per pattern and class. The patterns travel to every task, so callers bound their number.

Defined results: tokens that no pattern has are passed over; an empty pattern is held by every tuple; a tuple
without tokens holds no other; tokens of a tuple are distinct, patterns may repeat and count each.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Patterns that are sent to every task; callers count more of them otherwise.
BLOCK_PATTERNS = 500_000
#: Flags (a byte each) of one block before they are packed: the bound of a task's memory.
BLOCK_BYTES = 1 << 24
BLOCK_ROWS = 1 << 15
#: Words of patterns that are held at once: a part of the processor's cache.
CHUNK_WORDS = 1 << 15


class Patterns:
    """Patterns of any lengths as places in the dense list of their own tokens."""

    def __init__(self, patterns: list[list[int]]):
        sizes = np.fromiter(map(len, patterns), np.int64, len(patterns))
        flat = np.fromiter(chain.from_iterable(patterns), np.int64, int(sizes.sum()))
        self.tokens, places = np.unique(flat, return_inverse=True)
        starts = np.cumsum(sizes) - sizes
        self.by_size = []  # numbers of the patterns of a size, and their places
        for k in np.unique(sizes):
            at = np.flatnonzero(sizes == k)
            self.by_size.append((at, places[starts[at][:, None] + np.arange(k)].astype(np.int32)))
        self.n = len(patterns)

    def ordered(self) -> list[list[int]]:
        """The places of each pattern, as the patterns were given."""
        out = [[]] * self.n
        for at, places in self.by_size:
            for i, own in zip(at.tolist(), places.tolist()):
                out[i] = own
        return out

    def rows(self) -> int:
        """Tuples of a block."""
        return int(min(BLOCK_ROWS, max(64, BLOCK_BYTES // max(1, len(self.tokens)) // 64 * 64)))

    def packed(self, offsets: np.ndarray, values: np.ndarray, places: list[np.ndarray], width: int) -> np.ndarray:
        """Bit rows (token, word); ``places`` gives tuples' positions, ``width`` their end."""
        flags = np.zeros((len(self.tokens), max(64, -(-width // 64) * 64)), bool)
        if len(self.tokens) and len(values):
            at = np.minimum(np.searchsorted(self.tokens, values), len(self.tokens) - 1)
            known = self.tokens[at] == values
            owner = np.repeat(np.arange(len(offsets) - 1), np.diff(offsets))[known]
            at = at[known]
            for rows, positions in places:
                place = np.full(len(offsets) - 1, -1, np.int64)
                place[rows] = positions
                own = place[owner]
                flags[at[own >= 0], own[own >= 0]] = True
        return np.packbits(flags, axis=1, bitorder="little").view(np.uint64)

    def held(self, bits: np.ndarray, keep: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Chunks of pattern numbers and the bits of the tuples in ``keep`` that hold them."""
        step = max(1, CHUNK_WORDS // bits.shape[1]) if bits.size else 1024
        for at, places in self.by_size:
            for i in range(0, len(at), step):
                part = places[i : i + step]
                if part.shape[1] == 0:
                    yield at[i : i + step], np.tile(keep, (len(part), 1))
                    continue
                met = bits[part[:, 0]]
                for j in range(1, part.shape[1]):
                    met &= bits[part[:, j]]
                yield at[i : i + step], met


def _lists(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Offsets and values of a column of token lists; a null one is empty."""
    offsets = column.offsets.to_numpy().astype(np.int64)
    if column.null_count:
        column = pa.array([x or [] for x in column.to_pylist()], column.type)
        offsets = column.offsets.to_numpy().astype(np.int64)
    return offsets - offsets[0], column.values.slice(offsets[0], offsets[-1] - offsets[0]).to_numpy(zero_copy_only=False).astype(np.int64)


def _blocks(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.RecordBatch]:
    """The rows of ``batches`` again, ``rows`` in each but the last."""
    waiting, n = [], 0
    for batch in batches:
        while batch.num_rows:
            part = batch.slice(0, rows - n)
            batch = batch.slice(part.num_rows)
            waiting.append(part)
            n += part.num_rows
            if n == rows:
                yield pa.Table.from_batches(waiting).combine_chunks().to_batches()[0]
                waiting, n = [], 0
    if n:
        yield pa.Table.from_batches(waiting).combine_chunks().to_batches()[0]


def count(tuples: DataFrame, patterns: list[list[int]], m: int) -> DataFrame:
    """``pattern, n_0..`` of the patterns that some tuple (tokens, cls, weight) holds.

    A tuple stands once for each bit of its weight, in the run of bits of its class and that bit; the tuples of a
    run that hold a pattern are counted at once and count as much as the bit.
    """
    spark = tuples.sparkSession
    shared = spark.sparkContext.broadcast(Patterns(patterns))
    columns = [f"n_{i}" for i in range(m)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        sums = np.zeros((known.n, m), np.int64)
        for block in _blocks(batches, known.rows()):
            offsets, values = _lists(block.column(0))
            cls, weight = block.column(1).to_numpy(zero_copy_only=False), block.column(2).to_numpy(zero_copy_only=False).astype(np.int64)
            places, starts, runs, end = [], [], [], 0
            for c in range(m):
                own = cls == c
                for bit in range(int(weight[own].max(initial=0)).bit_length()):
                    rows = np.flatnonzero(own & ((weight >> bit) & 1 == 1))
                    if len(rows):
                        places.append((rows, end + np.arange(len(rows))))
                        starts.append(end // 64)
                        runs.append((c, bit))
                        end += -(-len(rows) // 64) * 64
            if not runs:
                continue
            bits = known.packed(offsets, values, places, end)
            keep = np.zeros(bits.shape[1] * 64, bool)
            for _, positions in places:
                keep[positions] = True
            for at, met in known.held(bits, np.packbits(keep, bitorder="little").view(np.uint64)):
                found = np.add.reduceat(np.bitwise_count(met), starts, axis=1, dtype=np.int64)
                for i, (c, bit) in enumerate(runs):
                    sums[at, c] += found[:, i] << bit
        met = np.flatnonzero(sums.any(axis=1))
        for i in range(0, len(met), 10_000):
            part = met[i : i + 10_000]
            yield pa.RecordBatch.from_arrays([pa.array(part), *(pa.array(sums[part, c]) for c in range(m))], ["i", *columns])

    parts = tuples.select("tokens", "cls", "weight").mapInArrow(run, "i long, " + ", ".join(f"{c} long" for c in columns))
    names = spark.createDataFrame(pa.table({"i": pa.array(range(len(patterns)), pa.int64()), "pattern": pa.array(patterns, pa.list_(pa.int32()))}))
    return parts.groupBy("i").agg(*[F.sum(c).alias(c) for c in columns]).join(names, "i").drop("i")


def first(tuples: DataFrame, patterns: list[list[int]]) -> DataFrame:
    """``tuple_id, place``: the first of the patterns that each row (tuple_id, tokens) holds; rows that hold none have none."""
    shared = tuples.sparkSession.sparkContext.broadcast(Patterns(patterns))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        ordered = known.ordered()
        for block in _blocks(batches, known.rows()):
            n = block.num_rows
            bits = known.packed(*_lists(block.column(1)), [(np.arange(n), np.arange(n))], n)
            place = np.full(n, -1, np.int64)
            open_ = np.packbits(np.arange(bits.shape[1] * 64) < n, bitorder="little").view(np.uint64)
            for i, own in enumerate(ordered):
                new = open_.copy()
                for j in own:
                    new &= bits[j]
                if new.any():
                    place[np.flatnonzero(np.unpackbits(new.view(np.uint8), bitorder="little"))] = i
                    open_ &= ~new
                    if not open_.any():
                        break
            got = np.flatnonzero(place >= 0)
            yield pa.RecordBatch.from_arrays([block.column(0).take(pa.array(got)), pa.array(place[got])], ["tuple_id", "place"])

    schema = T.StructType([tuples.schema["tuple_id"], T.StructField("place", T.LongType())])
    return tuples.select("tuple_id", "tokens").mapInArrow(run, schema)


def summed(tuples: DataFrame, patterns: list[list[int]], labels: list[int], weights: list[float], m: int) -> DataFrame:
    """``tuple_id, v_0..``: the weights of all patterns that a row holds, summed by label; rows that hold none have none."""
    shared = tuples.sparkSession.sparkContext.broadcast((Patterns(patterns), np.asarray(labels), np.asarray(weights, float)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, label, weight = shared.value
        for block in _blocks(batches, known.rows()):
            n = block.num_rows
            bits = known.packed(*_lists(block.column(1)), [(np.arange(n), np.arange(n))], n)
            sums, any_ = np.zeros((m, n)), np.zeros(n, bool)
            for at, met in known.held(bits, np.full(bits.shape[1], ~np.uint64(0))):
                flags = np.unpackbits(met.view(np.uint8), axis=1, bitorder="little")[:, :n]
                for i, p in enumerate(at):
                    sums[label[p]] += flags[i] * weight[p]
                any_ |= flags.any(axis=0)
            got = np.flatnonzero(any_)
            yield pa.RecordBatch.from_arrays([block.column(0).take(pa.array(got)), *(pa.array(sums[c, got]) for c in range(m))], ["tuple_id", *(f"v_{c}" for c in range(m))])

    schema = T.StructType([tuples.schema["tuple_id"], *(T.StructField(f"v_{c}", T.DoubleType()) for c in range(m))])
    return tuples.select("tuple_id", "tokens").mapInArrow(run, schema)


def cover_round(tuples: DataFrame, patterns: list[list[int]], labels: list[int], kept: list[bool]) -> DataFrame:
    """``place, first, right``: what rows (tokens, cls) say of ordered rules of which some are kept and the others open.

    A rule is ``first`` if it is right on a row that no rule before it holds, and ``right`` if it is right on a row
    that no kept rule before it holds; rules that are neither have no row.
    """
    shared = tuples.sparkSession.sparkContext.broadcast((Patterns(patterns), labels, kept))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known, labels, kept = shared.value
        ordered = known.ordered()
        flags = np.zeros((2, known.n), bool)
        for block in _blocks(batches, known.rows()):
            n, cls = block.num_rows, block.column(1).to_numpy(zero_copy_only=False)
            bits = known.packed(*_lists(block.column(0)), [(np.arange(n), np.arange(n))], n)
            pack = lambda own: np.packbits(np.pad(own, (0, bits.shape[1] * 64 - n)), bitorder="little").view(np.uint64)  # noqa: E731, B023
            of = {label: pack(cls == label) for label in set(labels)}
            unseen = pack(np.ones(n, bool))
            uncovered = unseen.copy()
            for i, own in enumerate(ordered):
                met = uncovered.copy()
                for j in own:
                    met &= bits[j]
                if kept[i]:
                    uncovered &= ~met
                else:
                    good = met & of[labels[i]]
                    flags[1, i] |= good.any()
                    flags[0, i] |= (good & unseen).any()
                unseen &= ~met
                if not uncovered.any():
                    break
        met = np.flatnonzero(flags.any(axis=0))
        yield pa.RecordBatch.from_arrays([pa.array(met), pa.array(flags[0, met]), pa.array(flags[1, met])], ["place", "first", "right"])

    parts = tuples.select("tokens", "cls").mapInArrow(run, "place long, first boolean, right boolean")
    return parts.groupBy("place").agg(F.bool_or("first").alias("first"), F.bool_or("right").alias("right"))

"""Packing documents into training windows by Karmarkar-Karp multiway differencing.

A document longer than a window fills whole windows first; what is left of it is a *piece* shorter
than a window. Pieces are taken in runs of ``pieces_per_block`` as the partition streams by (so
memory does not grow with the partition), and each run is split into k near-equal windows by
differencing: partial partitions are merged largest spread first, the heavy sets of one with the
light sets of the other. k starts at the least count that can hold the tokens and rises whenever the
heaviest window is over capacity, by as much as its excess over the mean asks for, until none is. The
one bound is the padding: all windows of a partition so far may hold ``max_padding`` of its tokens in
padding. Where that is used up before every window fits, what the last count left over capacity is cut
off and put into the emptiest windows (a cut is allowed anywhere). No shuffle is needed: the same
partition gives the same windows when it is run again.

Defined results: null text counts as empty (one end token); repeated documents are packed
repeatedly; pieces of equal size (ties) are taken in the order of the rows; a very long text is encoded
whole, alone in memory; an empty table gives no rows; further columns are ignored, whatever their
names; a null id stays null.
"""

from __future__ import annotations

import heapq
import math
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame

from . import tokens
from .common import small_batches, text_batches, text_only

CAPACITY = 2048
#: Padding that rising counts may bring, as a share of all tokens.
MAX_PADDING = 0.015
#: Sequence ids are the task's partition times this, plus a running number.
SEQUENCES_PER_PARTITION = 1 << 34

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


def differencing(sizes: list[int], k: int) -> list[list[int]]:
    """Split ``sizes`` into k sets of near-equal sums; gives the indexes of each set.

    A partial partition is a list of its non-empty sets as (sum above its lightest set, members),
    lightest first; it lacks ``k - len`` empty sets when it is short.
    """
    order = [(-s, i, [(s, (i, None, None))]) for i, s in enumerate(sizes)]
    heapq.heapify(order)
    serial = len(sizes)
    while len(order) > 1:
        a, b = heapq.heappop(order)[2], heapq.heappop(order)[2]
        shared = len(a) + len(b) - k
        if shared <= 0:
            merged = a + b
        else:  # the lightest sets of a meet the heaviest of b's lightest, in opposite order
            met = [(x[0] + y[0], (None, x[1], y[1])) for x, y in zip(a[:shared], reversed(b[:shared]))]
            merged = a[shared:] + b[shared:] + met
        merged.sort(key=lambda x: x[0])
        least = merged[0][0] if len(merged) == k else 0
        if least:
            merged = [(s - least, m) for s, m in merged]
        heapq.heappush(order, (-merged[-1][0], serial, merged))
        serial += 1
    found = []
    for _, tree in order[0][2] if order else []:
        members, stack = [], [tree]
        while stack:
            i, left, right = stack.pop()
            if i is not None:
                members.append(i)
            else:
                stack += [left, right]
        found.append(sorted(members))
    return found


def windows(sizes: list[int], capacity: int = CAPACITY, room: float = 0.0) -> list[list[tuple[int, int, int]]]:
    """Windows for pieces no longer than ``capacity``: lists of (piece, from, to) within the piece.

    Pieces are cut only where even ``room`` tokens of padding beyond the least count's do not spare it.
    """
    total = sum(sizes)
    if not total:
        return []
    k = math.ceil(total / capacity)
    most = max(k, int(min(len(sizes), (total + room) / capacity)))
    while True:
        sets = differencing(sizes, k)
        heaviest = max(sum(sizes[i] for i in s) for s in sets)
        if heaviest <= capacity or k >= most:
            break
        mean = capacity - (heaviest - total / k)  # at which the same spread would fit
        k = min(most, max(k + 1, math.ceil(total / mean) if mean > 0 else most))
    filled = [[(i, 0, sizes[i]) for i in s] for s in sets] + [[] for _ in range(k - len(sets))]
    if heaviest <= capacity:
        return [w for w in filled if w]
    loads = [sum(b - a for _, a, b in w) for w in filled]
    excess: list[tuple[int, int, int]] = []
    for w, load in zip(filled, loads):
        over = load - capacity
        while over > 0:
            i, a, b = w.pop()
            cut = min(over, b - a)
            excess.append((i, b - cut, b))
            if cut < b - a:
                w.append((i, a, b - cut))
            over -= cut
    room = [(load - capacity, n) for n, load in enumerate(loads) if load < capacity]
    heapq.heapify(room)
    for i, a, b in excess:
        while a < b:
            free, n = heapq.heappop(room)
            take = min(-free, b - a)
            filled[n].append((i, a, a + take))
            a += take
            if free + take < 0:
                heapq.heappush(room, (free + take, n))
    return [w for w in filled if w]


class _Packer:
    """Collects the pieces of one partition and lays out a block whenever enough are there."""

    def __init__(self, capacity: int, per_block: int, max_padding: float, keep_ids: bool, first: int):
        self.capacity, self.per_block, self.max_padding, self.keep_ids = capacity, per_block, max_padding, keep_ids
        self.sequence, self.rows, self.pieces = first, [], []
        self.tokens = self.padding = 0  # of the partition so far

    def row(self, doc_id, start, ids, doc_tokens, sequence, offset) -> None:
        self.rows.append((doc_id, start, len(ids), zlib.crc32(ids), doc_tokens, sequence, offset) + ((ids,) if self.keep_ids else ()))

    def document(self, doc_id, ids: np.ndarray) -> None:
        whole = len(ids) // self.capacity * self.capacity
        self.tokens += len(ids)
        for a in range(0, whole, self.capacity):
            self.row(doc_id, a, ids[a : a + self.capacity], len(ids), self.sequence, 0)
            self.sequence += 1
        if whole < len(ids):
            self.pieces.append((doc_id, whole, ids[whole:].copy(), len(ids)))
            if len(self.pieces) >= self.per_block:
                self.block()

    def block(self) -> None:
        room = self.max_padding * self.tokens - self.padding
        for window in windows([len(p[2]) for p in self.pieces], self.capacity, room):
            offset = 0
            for i, a, b in window:
                doc_id, start, ids, n = self.pieces[i]
                self.row(doc_id, start + a, ids[a:b], n, self.sequence, offset)
                offset += b - a
            self.padding += self.capacity - offset
            self.sequence += 1
        self.pieces = []

    def take(self) -> list[tuple]:
        rows, self.rows = self.rows, []
        return rows


def pack(
    docs: DataFrame,
    tokenizer: str | None = None,
    end_id: int = 1,
    capacity: int = CAPACITY,
    pieces_per_block: int = 1024,
    max_padding: float = MAX_PADDING,
    keep_ids: bool = False,
) -> DataFrame:
    """One row per piece of a document (columns ``PIECES``); ``keep_ids`` adds the token ids.

    Only the tokens of one block of pieces are in memory at a time.
    """
    path = tokenizer or tokens.default_path()
    small_batches(docs.sparkSession)
    schema = PIECES + (", ids array<int>" if keep_ids else "")
    names = [c.split()[0] for c in schema.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = tokens.encoder(path)
        packer = _Packer(capacity, pieces_per_block, max_padding, keep_ids, TaskContext.get().partitionId() * SEQUENCES_PER_PARTITION)

        def out(rows: list[tuple]) -> pa.RecordBatch:
            columns = list(zip(*rows))
            arrays = [pa.array(c, pa.int64()) for c in columns[:7]]
            if keep_ids:
                ends = np.cumsum([0, *columns[2]])
                arrays.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate(columns[7]).view(np.int32))))
            return pa.RecordBatch.from_arrays(arrays, names)

        for rows, texts in text_batches(batches, tokens.SLICE_BYTES):
            ids, ends = tokens.with_end(*encode(texts), end_id)
            for n, doc_id in enumerate(rows.column("doc_id").to_pylist()):
                packer.document(doc_id, ids[ends[n] : ends[n + 1]])
            if len(packer.rows) >= 1024:
                yield out(packer.take())
        packer.block()
        if rest := packer.take():
            yield out(rest)

    return text_only(docs, "doc_id").mapInArrow(run, schema)

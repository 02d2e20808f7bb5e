"""SimHash near-duplicates through a Gray-order hierarchical index.

A text's fingerprint has a bit set where over half of the XXH64 hashes of its shingles have it. Two
fingerprints link when they differ in at most two bits. Of any three parts of the bits linked
fingerprints agree on one at least, so distinct fingerprints are dealt out by each third of their 64
bits. A group larger than ``HEAVY`` is dealt out again by each third of the bits that it does not share
yet, and so on: after five rounds at most ten bits are left, which no more than 1,024 distinct
fingerprints can differ in, so no group stays larger. Within a task the fingerprints of each group are
sorted by Gray rank (neighbours then share long runs of bits) and indexed: blocks of neighbours are factored into a mask of the bits that all of
them share and the pattern there, blocks of blocks again. Pairs of nodes are compared top down; a
pair whose shared patterns already differ in more than two bits is dropped with all that is below it.
The links that a task finds are shrunk to stars before they leave it.

``similar`` looks further: it uses fingerprints of 256 bits that meet by draws of bits and are compared
by the same index on all words. ``near_copies`` and ``deduplicate`` are for texts that share 0.8 of
their five-word shingles: those fingerprints, and least hashes of the shingles, only bring candidates
together; the shingle sets themselves decide.

Defined results: null and empty texts, and texts without a word, have fingerprint zero and link like
any other; exact copies have equal fingerprints; a null doc_id belongs to its text's component but
never names it unless all ids there are null; rows that repeat an id are rows of their own; of texts
that tie for a group's least id ``deduplicate`` keeps the row of the least hash; a very long text is
hashed whole, a piece of its shingles at a time; an empty table gives no rows; further columns are
ignored by ``near_duplicates`` and kept by ``deduplicate``, whatever their names.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, fresh, materialise, small_batches, small_side, text_batches, text_only
from .features import mixed
from .components import _joined, components, local_forest

SHINGLE = 3
SEED = 42
DISTANCE = 2
HEAVY = 1000
#: Times that a heavy group is dealt out again: 64, 42, 28, 18, 12 and 8 bits, or one more, are not shared.
ROUNDS = 5
#: Rows of a heavy draw that all of its pieces share (expected number).
PIVOTS = 64
FAN = 16
#: Near copies share at least this part of the union of their shingle sets (a fraction).
SHARE = (4, 5)
#: Candidates: so many keys, each of so many least hashes. Sets that share 0.8 have one in common but for 3 in 100,000.
KEYS = 20
KEY_HASHES = 4
#: Candidates (three longs each) that a broadcast may hold when their texts are looked for.
ASKED_ROWS = 1_000_000
#: Similar texts: words of a wide fingerprint, bands of bits drawn from it, and bits that may differ.
#: Distinct shingle sets that share 0.8 of their union differ in 39 of 256 bits on average.
WORDS = 4
BANDS = 32
BAND_BITS = 16
MOST_BITS = 40
PER_DRAW = 64
WIDE_DISTANCE = 44


def shingle_hashes(text: bytes, shingle: int) -> np.ndarray:
    """XXH64 of every shingle of a text in UTF-8, repeats included; fewer words: of all of them."""
    words = text.lower().split()  # bytes: A-Z alone are lowered, white space is ASCII
    if not words:
        return np.zeros(0, np.uint64)
    joined = b" ".join(words)
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    ends = np.cumsum(sizes + 1) - 1
    starts = ends - sizes
    n = max(1, len(words) - shingle + 1)
    last = ends[shingle - 1 :] if len(words) >= shingle else ends[-1:]
    digest = xxhash.xxh64_intdigest
    return np.fromiter([digest(joined[a:b], SEED) for a, b in zip(starts[:n].tolist(), last.tolist())], np.uint64, n)


def majority(hashes: np.ndarray) -> np.uint64:
    """The bits that over half of the hashes have."""
    counts = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        counts += np.unpackbits(part.view(np.uint8).reshape(len(part), 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return np.packbits(2 * counts > len(hashes), bitorder="little").view(np.uint64)[0]


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """The 64-bit fingerprint of a text in UTF-8."""
    hashes = shingle_hashes(text, shingle)
    return int(majority(hashes)) if len(hashes) else 0


def wide_fingerprint(text: bytes, shingle: int) -> np.ndarray:
    """``WORDS`` words over the distinct shingles, each from its own spread of the hashes."""
    return _wide(np.unique(shingle_hashes(text, shingle)))


def _wide(hashes: np.ndarray) -> np.ndarray:
    return np.array([majority(mixed(hashes * np.uint64(2 * w + 1))) for w in range(WORDS)], np.uint64)


@functools.cache
def _orders() -> tuple[np.ndarray, np.ndarray]:
    turn, odd = np.random.default_rng(6).integers(0, 1 << 64, (2, KEYS * KEY_HASHES), np.uint64)
    return turn, odd | np.uint64(1)


def least_keys(hashes: np.ndarray) -> np.ndarray:
    """``KEYS`` keys of a set of hashes, each over the least of the set in ``KEY_HASHES`` random orders; none of an empty set."""
    if not len(hashes):
        return np.zeros(0, np.int64)
    turn, odd = _orders()
    least = np.full(KEYS * KEY_HASHES, ~np.uint64(0))
    for at in range(0, len(hashes), 1 << 12):
        least = np.minimum(least, ((hashes[at : at + (1 << 12), None] ^ turn) * odd).min(axis=0))
    least = least.reshape(KEYS, KEY_HASHES)
    key = np.arange(KEYS, dtype=np.uint64)
    for k in range(KEY_HASHES):
        key = mixed((key ^ least[:, k]) * np.uint64(0x9E3779B97F4A7C15))
    return key.view(np.int64)


def alike(sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs that join what all pairs of sets with ``SHARE`` of their union in common join.

    Exact: a set is compared with every one that is not yet in its group, by lists of the sets that
    hold each of its hashes.
    """
    n = len(sets)
    sizes = np.fromiter(map(len, sets), np.int64, n)
    ends = np.cumsum(sizes)
    _, code = np.unique(np.concatenate(sets), return_inverse=True)
    holders = np.repeat(np.arange(n), sizes)[np.argsort(code, kind="stable")]
    starts = np.append(0, np.cumsum(np.bincount(code)))
    open_, left = np.ones(n, bool), n
    a, b = [], []
    for first in range(n):
        if not open_[first]:
            continue
        open_[first] = False
        left -= 1
        stack = [first]
        while stack and left:
            i = stack.pop()
            own = code[ends[i] - sizes[i] : ends[i]]
            lengths = starts[own + 1] - starts[own]
            at = np.repeat(starts[own] - (np.cumsum(lengths) - lengths), lengths) + np.arange(int(lengths.sum()))
            shared = np.bincount(holders[at], minlength=n)
            near = np.flatnonzero(open_ & (SHARE[1] * shared >= SHARE[0] * (sizes[i] + sizes - shared)))
            open_[near] = False
            left -= len(near)
            stack += near.tolist()
            a.append(np.full(len(near), i))
            b.append(near)
    nothing = [np.zeros(0, np.int64)]
    return np.concatenate(a or nothing), np.concatenate(b or nothing)


def fingerprints(docs: DataFrame, shingle: int = SHINGLE, *also: str) -> DataFrame:
    """``doc_id, fp`` (the fingerprint's bits as a signed long) for every row, and the long columns ``also``."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in text_batches(batches):
            values = np.array([fingerprint(t.as_buffer().to_pybytes(), shingle) for t in texts], np.uint64)
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(values.view(np.int64)), *map(rows.column, also)], ["doc_id", "fp", *also])

    source = text_only(docs.withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id", *also)
    return source.mapInArrow(run, ", ".join(["doc_id long", "fp long", *(f"{c} long" for c in also)]))


def gray_rank(codes: np.ndarray) -> np.ndarray:
    """Place of each code in reflected Gray order."""
    rank = codes.copy()
    for shift in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(shift)
    return rank


def _fold(mask: np.ndarray, pattern: np.ndarray, starts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nodes over runs of nodes (rows of words): the bits that all below share, and their pattern."""
    first = pattern[starts]
    run = np.repeat(np.arange(len(starts)), np.diff(np.append(starts, len(mask))))
    shared = np.bitwise_and.reduceat(mask & ~(pattern ^ first[run]), starts, axis=0)
    return shared, first & shared


def close_pairs(codes: np.ndarray, groups: np.ndarray, distance: int = DISTANCE, most: int = 1 << 20) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Index pairs (i < j) of one group within the distance; rows are sorted by group, then Gray rank.

    Codes are 64-bit words, or rows of several.
    """
    if len(codes) < 2:
        return
    codes = codes.reshape(len(codes), -1)
    levels = [(np.full_like(codes, ~np.uint64(0)), codes, groups)]
    below = []  # of each upper level: where a node's children start, closed by their count
    while True:
        mask, pattern, of = levels[-1]
        head = np.flatnonzero(np.diff(of, prepend=of[0] - 1))
        place = np.arange(len(of)) - np.repeat(head, np.diff(np.append(head, len(of))))
        starts = np.flatnonzero(place % FAN == 0)
        levels.append((*_fold(mask, pattern, starts), of[starts]))
        below.append(np.append(starts, len(of)))
        if len(starts) == len(head):
            break
    stack = [(len(levels) - 1, np.arange(len(levels[-1][0])), np.arange(len(levels[-1][0])))]
    while stack:
        level, left, right = stack.pop()
        mask, pattern, _ = levels[level]
        near = np.bitwise_count((pattern[left] ^ pattern[right]) & mask[left] & mask[right]).sum(axis=1, dtype=np.int64) <= distance
        left, right = left[near], right[near]
        if level == 0:
            apart = left < right
            if apart.any():
                yield left[apart], right[apart]
            continue
        starts = below[level - 1]
        n, m = starts[left + 1] - starts[left], starts[right + 1] - starts[right]
        ends = np.cumsum(n * m)
        at = 0
        while at < len(left):
            to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + most, "right")))
            size = (n * m)[at:to]
            pair = np.repeat(np.arange(at, to), size)
            k = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
            i, j = starts[left[pair]] + k // m[pair], starts[right[pair]] + k % m[pair]
            keep = i <= j
            stack.append((level - 1, i[keep], j[keep]))
            at = to


def _thirds(shared: int) -> list[int]:
    """The masks that share ``shared`` and one third of the other bits, from the lowest."""
    free = [b for b in range(64) if not shared >> b & 1]
    widths = [len(free) // 3 + (i < len(free) % 3) for i in range(3)]
    cuts = [0, widths[0], widths[0] + widths[1], len(free)]
    return [shared | sum(1 << b for b in free[a:z]) for a, z in zip(cuts, cuts[1:])]


def _signed(mask: int) -> int:
    return mask - (1 << 64) if mask >> 63 else mask


def _dealt(distinct: DataFrame) -> DataFrame:
    """``fp, mask, part``: a row for every group that a fingerprint shares with another; mask and part are the bits that the group shares."""
    open_, out, masks = distinct.select("fp"), None, [0]
    within = F.lit(0).cast("long")
    for round_ in range(ROUNDS):
        # the masks of a round are few (3 ** round): a chain of literals, not a table
        choice = None
        for m in masks:
            deals = F.array(*[F.lit(_signed(x)).cast("long") for x in _thirds(m)])
            choice = (F if choice is None else choice).when(within == F.lit(_signed(m)), deals)
        dealt = open_.select("fp", F.explode(choice).alias("mask")).withColumn("part", F.col("fp").bitwiseAND(F.col("mask")))
        sizes = dealt.groupBy("mask", "part").agg(F.count(F.lit(1)).alias("n")).filter("n > 1")
        sizes = materialise(sizes, "groups")
        sized = dealt.join(sizes, ["mask", "part"])
        small = sized.filter(F.col("n") <= HEAVY).select("fp", "mask", "part")
        out = small if out is None else out.unionByName(small)
        if sizes.filter(F.col("n") > HEAVY).isEmpty():
            return out
        open_ = materialise(sized.filter(F.col("n") > HEAVY).select("fp", "mask"), "heavy_groups")
        within, masks = F.col("mask"), [x for m in masks for x in _thirds(m)]
    return out.unionByName(sized.filter(F.col("n") > HEAVY).select("fp", "mask", "part"))  # of at most 1,024 fingerprints


def links(distinct: DataFrame, distance: int = DISTANCE) -> DataFrame:
    """Stars ``a, b`` over all pairs of the distinct fingerprints (column fp) that link."""
    if distance > 2:
        raise ValueError("three parts find at most two differing bits")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if len(b)]  # one shuffle partition of 8-byte codes and keys
        if not held:
            return
        table = pa.Table.from_batches(held)
        codes = table.column("fp").to_numpy().view(np.uint64)
        keys = np.stack([table.column(c).to_numpy() for c in ("mask", "part")])
        order = np.lexsort([gray_rank(codes), *keys])
        codes, keys = codes[order], keys[:, order]
        groups = np.cumsum(np.append(0, (np.diff(keys, axis=1) != 0).any(axis=0)))
        held_a, held_b, held = [], [], 0

        def stars():
            nonlocal held_a, held_b, held
            a, b = local_forest(np.concatenate(held_a), np.concatenate(held_b))
            held_a, held_b, held = [a], [b], len(a)

        for i, j in close_pairs(codes, groups, distance):
            held_a.append(codes[i].view(np.int64))
            held_b.append(codes[j].view(np.int64))
            held += len(i)
            if held > 4 * len(codes) + (1 << 20):
                stars()
        if held:
            stars()
            yield pa.RecordBatch.from_arrays([pa.array(held_a[0]), pa.array(held_b[0])], ["a", "b"])

    dealt = _dealt(distinct).repartition("mask", "part")
    return dealt.mapInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE, distance: int = DISTANCE) -> DataFrame:
    """``doc_id, fingerprint, component_id`` for every row."""
    prints = materialise(fingerprints(docs, shingle), "fingerprints")
    return _components(prints, distance).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def _components(prints: DataFrame, distance: int) -> DataFrame:
    distinct = materialise(prints.groupBy("fp").agg(F.min("doc_id").alias("least")), "distinct_fingerprints")
    roots = components(links(distinct.select("fp"), distance))
    placed = distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "least", F.coalesce("root", "fp").alias("root"))
    placed = materialise(placed, "placed")
    first = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    named = materialise(placed.join(first, "root").select("fp", "root", "component_id"), "named")
    return prints.join(named, "fp")  # both sides are read anew, so a fingerprint of very many rows can be split


def _bands(bits: int | None = None) -> list[np.ndarray]:
    rng = np.random.default_rng(5)
    return [np.sort(rng.permutation(64 * WORDS)[: bits or BAND_BITS]) for _ in range(BANDS)]


def _pieces(met: DataFrame, heavy: DataFrame) -> DataFrame:
    """``fp, code, band, part``: heavy draws dealt out evenly, their pivots to every piece."""
    met = met.join(small_side(heavy), "band", "left")
    parts = F.coalesce(F.ceil(F.col("n") / HEAVY), F.lit(1))
    pivot = F.pmod(F.xxhash64("fp", F.lit(2)), F.coalesce("n", F.lit(1))) < PIVOTS
    every = F.sequence(F.lit(0).cast("long"), parts - 1)
    own = F.array(F.pmod(F.xxhash64("fp", F.lit(1)), parts))
    return met.select("fp", "code", "band", F.explode(F.when((parts > 1) & pivot, every).otherwise(own)).alias("part"))


def _across(met: DataFrame, heavy: DataFrame, roots: DataFrame) -> DataFrame:
    """``fp, code, band, part`` for the pairs of heavy draws that pieces kept apart.

    Rows that already share the group most frequent on their draw need no comparison among themselves.
    The others are dealt into cores, all rows of the draw into stretches, and each core meets each
    stretch in a part of its own: nothing is left out, and no part holds more than some 2 * HEAVY rows.
    """
    placed = met.join(small_side(heavy.select("band")), "band").join(roots, F.col("fp") == roots["node"], "left")
    placed = materialise(placed.select("fp", "code", "band", F.coalesce("root", "fp").alias("root")), "heavy_rows")
    top = placed.groupBy("band", "root").agg(F.count(F.lit(1)).alias("n")).groupBy("band")
    top = top.agg(F.max(F.struct("n", "root")).alias("t"), F.sum("n").alias("n")).filter("n > t.n")
    top = materialise(top.select("band", F.col("t.root").alias("main"), F.ceil((F.col("n") - F.col("t.n")) / HEAVY).alias("cores"), F.ceil(F.col("n") / HEAVY).alias("stretches")), "heavy_tops")
    rows = placed.join(top, "band")
    core, stretch = F.pmod(F.xxhash64("fp", F.lit(3)), F.col("cores")), F.pmod(F.xxhash64("fp", F.lit(4)), F.col("stretches"))
    zero = F.lit(0).cast("long")
    as_core = F.transform(F.sequence(zero, F.col("stretches") - 1), lambda v: core * F.col("stretches") + v)
    as_visitor = F.transform(F.sequence(zero, F.col("cores") - 1), lambda c: c * F.col("stretches") + stretch)
    part = F.when(F.col("root") != F.col("main"), F.array_union(as_core, as_visitor)).otherwise(as_visitor)
    return rows.select("fp", "code", "band", F.explode(part).alias("part"))


def _keyed(docs: DataFrame, *also: str) -> DataFrame:
    """``doc_id, pick, also, text``; pick names the id and text of a row, and rows equal in both are alike."""
    source = text_only(docs.withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id", *also)
    return source.withColumn("text", F.coalesce("text", F.lit(""))).withColumn("pick", F.xxhash64("doc_id", "text"))


def _name(hashes: np.ndarray) -> np.uint64:
    """A 64-bit name of a set of hashes."""
    total = np.array([len(hashes)], np.uint64) + mixed(hashes * np.uint64(0x9E3779B97F4A7C15)).sum(dtype=np.uint64)
    return mixed(total)[0]


def _sets(texts: pa.Array, shingle: int) -> list[np.ndarray]:
    return [np.unique(shingle_hashes(t.as_buffer().to_pybytes(), shingle)) for t in texts]


def _prints(docs: DataFrame, shingle: int, *also: str) -> DataFrame:
    """``doc_id, pick, also, fp, code, keys`` for every row; fp names the set of shingles."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in text_batches(batches):
            sets = _sets(texts, shingle)
            names = np.array([_name(s) for s in sets], np.uint64)
            made = [pa.array([f(s).tobytes() for s in sets], pa.binary()) for f in (_wide, least_keys)]
            yield pa.RecordBatch.from_arrays([*map(rows.column, ("doc_id", "pick", *also)), pa.array(names.view(np.int64)), *made], ["doc_id", "pick", *also, "fp", "code", "keys"])

    made = _keyed(docs, *also).mapInArrow(run, ", ".join(["doc_id long", "pick long", *(f"{c} long" for c in also), "fp long", "code binary", "keys binary"]))
    return materialise(made, "wide_prints")


def _shingle_sets(docs: DataFrame, rows: DataFrame, placed: DataFrame, shingle: int) -> DataFrame:
    """``fp, code, band``: the shingles (code) of one text for every set that ``placed`` (node, root) names, by its root.

    Only texts that are asked for leave the scan; where those are many both sides are shuffled.
    """
    asked = rows.select("fp", "pick").join(placed, F.col("fp") == F.col("node")).groupBy("fp", "root").agg(F.min("pick").alias("asked"))
    asked = materialise(asked, "asked_texts")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for held, texts in text_batches(batches):
            sets = _sets(texts, shingle)
            yield pa.RecordBatch.from_arrays([held.column("fp"), pa.array([s.tobytes() for s in sets], pa.binary()), held.column("root")], ["fp", "code", "band"])

    texts = _keyed(docs).select("pick", "text").join(small_side(asked, ASKED_ROWS), F.col("pick") == F.col("asked")).select("fp", "root", "text")
    return materialise(texts.mapInArrow(run, "fp long, code binary, band long"), "candidate_sets")


def similar(docs: DataFrame, shingle: int = 5, *also: str) -> tuple[DataFrame, DataFrame]:
    """Groups of texts whose wide fingerprints are close: shingle sets that share about 0.8 of their union.

    Gives rows (``doc_id, fp, also``) and (``node, root``), where fp names a distinct set of shingles
    and the second table places those that are linked. Fingerprints meet when they agree on one of
    ``BANDS`` draws of ``BAND_BITS`` bits (pairs at 0.8 do so in nine of ten cases, at 0.9 nearly
    always); those that meet are compared on all bits through the Gray-order index. A draw on which
    more than ``HEAVY`` agree is compared in two rounds: in even pieces that share some pivots, which
    brings copies together, then all pairs that are not of the draw's largest group by then.
    """
    rows = _prints(docs, shingle, *also)
    distinct = materialise(rows.groupBy("fp").agg(F.first("code").alias("code")), "distinct_prints")
    return rows.select("doc_id", "fp", *also), _close(distinct)


def _close(distinct: DataFrame) -> DataFrame:
    """``node, root`` of the distinct wide fingerprints (fp, code) that link.

    Draws widen with the number of fingerprints, so that some ``PER_DRAW`` at most meet by chance.
    """
    width = min(MOST_BITS, max(BAND_BITS, math.ceil(math.log2(max(1, distinct.count() / PER_DRAW)))))
    draws = _bands(width)

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = len(batch)
            raw = np.frombuffer(b"".join(batch.column("code").to_pylist()), np.uint8).reshape(n, 8 * WORDS)
            bits = np.unpackbits(raw, axis=1, bitorder="little")
            weights = 1 << np.arange(width, dtype=np.int64)
            keys = np.concatenate([bits[:, d] @ weights + (i << width) for i, d in enumerate(draws)])
            again = pa.array(np.tile(np.arange(n), BANDS))
            yield pa.RecordBatch.from_arrays([batch.column("fp").take(again), batch.column("code").take(again), pa.array(keys)], ["fp", "code", "band"])

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = [b for b in batches if len(b)]  # one shuffle partition of small rows
        if not held:
            return
        table = pa.Table.from_batches(held)
        fps, band, part = (table.column(c).to_numpy() for c in ("fp", "band", "part"))
        codes = np.frombuffer(b"".join(table.column("code").to_pylist()), np.uint64).reshape(-1, WORDS)
        order = np.lexsort([gray_rank(codes[:, 0]), part, band])
        fps, codes, band, part = fps[order], codes[order], band[order], part[order]
        groups = np.cumsum(np.append(0, (np.diff(band) != 0) | (np.diff(part) != 0)))
        a, b = np.zeros(0, np.int64), np.zeros(0, np.int64)
        held_a, held_b, held = [a], [b], 0
        for i, j in close_pairs(codes, groups, WIDE_DISTANCE):
            held_a.append(fps[i])
            held_b.append(fps[j])
            held += len(i)
            if held > 4 * len(fps) + (1 << 20):
                a, b = local_forest(np.concatenate(held_a), np.concatenate(held_b))
                held_a, held_b, held = [a], [b], len(a)
        a, b = local_forest(np.concatenate(held_a), np.concatenate(held_b))
        yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    met = distinct.select("fp", "code").mapInArrow(meet, "fp long, code binary, band long")
    return _compared(met, search)


def _compared(met: DataFrame, search, in_order: bool = False) -> DataFrame:
    """``node, root`` of what ``search`` links among the rows (fp, code) of each band; heavy bands in two rounds."""

    def found(dealt: DataFrame) -> DataFrame:
        dealt = dealt.repartition("band", "part")
        return (dealt.sortWithinPartitions("band", "part") if in_order else dealt).mapInArrow(search, "a long, b long")

    heavy = materialise(met.groupBy("band").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") > HEAVY), "heavy_bands")
    roots = components(found(_pieces(met, heavy)))
    if not heavy.isEmpty():
        more = found(_across(met, heavy, roots))
        roots = components(roots.select(F.col("node").alias("a"), F.col("root").alias("b")).unionByName(more))
    return roots


def _sharing(distinct: DataFrame) -> DataFrame:
    """Stars ``a, b`` over the distinct sets (fp, keys) that have a key in common."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            held = [np.frombuffer(k, np.int64) for k in batch.column("keys").to_pylist()]
            of = pa.array(np.repeat(np.arange(len(held)), [len(k) for k in held]))
            yield pa.RecordBatch.from_arrays([batch.column("fp").take(of), pa.array(np.concatenate([np.zeros(0, np.int64), *held]))], ["fp", "key"])

    keyed = distinct.select("fp", "keys").mapInArrow(run, "fp long, key long")
    least = keyed.groupBy("key").agg(F.min("fp").alias("b"), F.max("fp").alias("most")).filter("b < most").select("key", "b")
    return _joined(keyed, least, "key", "inner").filter("fp <> b").select(F.col("fp").alias("a"), "b").distinct()


def near_copies(docs: DataFrame, shingle: int = 5, *also: str) -> tuple[DataFrame, DataFrame]:
    """Groups of texts joined by pairs whose shingle sets share ``SHARE`` of their union or more.

    Gives rows and places as ``similar`` does. Candidates are groups joined by close wide fingerprints
    or by a key of least hashes; within each, whatever its size, the sets of all pairs that are not
    joined already are compared.
    """

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, at = {}, None  # sets of one group by name, at most some 2 * HEAVY

        def linked():
            names = np.fromiter(held, np.int64, len(held))
            a, b = alike([np.frombuffer(s, np.uint64) for s in held.values()])
            return pa.RecordBatch.from_arrays([pa.array(names[a]), pa.array(names[b])], ["a", "b"])

        for batch in batches:
            for fp, code, band, part in zip(*(batch.column(c).to_pylist() for c in ("fp", "code", "band", "part"))):
                if (band, part) != at:
                    if len(held) > 1:
                        yield linked()
                    held, at = {}, (band, part)
                held[fp] = code
        if len(held) > 1:
            yield linked()

    rows = _prints(docs, shingle, *also)
    distinct = materialise(rows.groupBy("fp").agg(F.first("code").alias("code"), F.first("keys").alias("keys")), "distinct_prints")
    close = _close(distinct).select(F.col("node").alias("a"), F.col("root").alias("b"))
    roots = components(close.unionByName(_sharing(distinct)))
    placed = materialise(roots.unionByName(roots.select(F.col("root").alias("node"), "root").distinct()), "candidates")
    met = _shingle_sets(docs, rows, placed, shingle)
    out = _compared(met, search, in_order=True)
    discard(distinct, placed, met)
    return rows.select("doc_id", "fp", *also), out


def deduplicate(docs: DataFrame, shingle: int = 5) -> DataFrame:
    """``docs`` with one row of each group of near copies: the one with the least doc_id (nulls last).

    Of rows that share that id the one with the least hash of all its columns stays; of rows equal
    in all columns, one.
    """
    names = docs.columns
    row, own = fresh(docs, "row"), fresh(docs, "own_id")
    keyed = docs.withColumn(row, F.xxhash64(*[F.col(f"`{c}`").cast("string") for c in names])).withColumn(own, F.col("doc_id").cast("long"))
    prints, roots = near_copies(keyed.select(F.col(own).alias("doc_id"), "text", F.col(row).alias("row")), shingle, "row")
    placed = prints.join(roots, prints["fp"] == roots["node"], "left").withColumn("root", F.coalesce("root", "fp"))
    order = F.struct(F.col("doc_id").isNull(), "doc_id", "row")
    kept = placed.groupBy("root").agg(F.min(order).alias("k")).select(F.col("k.doc_id").alias("kept_id"), F.col("k.row").alias("kept_row"))
    kept = materialise(kept, "kept")
    out = keyed.join(kept, keyed[own].eqNullSafe(kept["kept_id"]) & (keyed[row] == kept["kept_row"]), "left_semi")
    if not prints.groupBy("doc_id", "row").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").isEmpty():
        out = out.dropDuplicates([own, row])
    return out.select(*[f"`{c}`" for c in names])

"""Token ids on disk as patched frame-of-reference blocks.

A *segment* holds the ids of a run of documents in ascending ``doc_id`` order. Its ids are cut into
blocks of 128. Each block stores its minimum and the low ``width`` bits of every difference, where
``width`` is the number of bits that ``PATCH_PERCENTILE`` of the block's differences need; larger
ones go to the segment's exception lists (position and high bits). The index of block starts gives
the word where a block's bits begin and its first exception, so any id is read without decoding
what is before it. Document lengths are kept the same way.

Segments are binary values in a Parquet container in the shared folder: Spark's committer keeps
whole files only, so a lost executor leaves nothing behind, and any store that Spark can write works.

Layout of a stream (little-endian): magic ``PFR1``, count, blocks, words, exceptions (4 x uint32);
minimum uint32 per block; width uint8 per block, padded to 8 bytes; word start uint32 and exception
start uint32 per block (one more than blocks); words uint64; exception positions uint8 (in the
block), padded to 8 bytes; exception high bits uint32.

Defined results: null text counts as empty (one end token). Null ids sort first, equal ids by the
first 64 characters of their text, within a task by all of it (ties and repeated rows are all kept, and
may lie in several tasks). A very long text is encoded whole, alone in
memory; its segment ends with it. An empty table gives no segments and no rows. Further columns are
ignored, whatever their names.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import tokens
from .common import scratch_path, small_batches, text_batches, text_only

BLOCK = 128
PATCH_PERCENTILE = 0.9
SEGMENT_IDS = 1 << 20
MAGIC = 0x31524650  # "PFR1"

SEGMENTS = "part long, segment long, first_doc long, n_docs long, start long, n_ids long, doc_ids binary, lengths binary, ids binary"


def _padded(raw: bytes) -> bytes:
    return raw + bytes(-len(raw) % 8)


def _bits(x: np.ndarray) -> np.ndarray:
    """Number of bits that each non-negative value below 2**32 needs."""
    return np.frexp(x.astype(np.float64))[1].astype(np.uint8)


def _pack(low: np.ndarray, width: int) -> np.ndarray:
    """Rows of 128 values of ``width`` bits as rows of ``2 * width`` 64-bit words."""
    out = np.zeros((2 * width, len(low)), np.uint64)
    columns = np.ascontiguousarray(low.T)
    for j in range(BLOCK):
        word, shift = divmod(j * width, 64)
        out[word] |= columns[j] << np.uint64(shift)
        if shift + width > 64:
            out[word + 1] |= columns[j] >> np.uint64(64 - shift)
    return out.T


def _unpack(words: np.ndarray, width: int) -> np.ndarray:
    columns = np.ascontiguousarray(words.T)
    out = np.empty((BLOCK, len(words)), np.uint64)
    mask = np.uint64((1 << width) - 1)
    for j in range(BLOCK):
        word, shift = divmod(j * width, 64)
        x = columns[word] >> np.uint64(shift)
        if shift + width > 64:
            x = x | columns[word + 1] << np.uint64(64 - shift)
        out[j] = x & mask
    return out.T


def encode_stream(values: np.ndarray, percentile: float = PATCH_PERCENTILE) -> bytes:
    """``values`` (below 2**32) as one stream."""
    n = len(values)
    blocks = -(-n // BLOCK)
    grid = np.empty(blocks * BLOCK, np.uint64)
    grid[:n] = values
    grid[n:] = values[-1] if n else 0
    grid = grid.reshape(blocks, BLOCK)
    least = grid.min(axis=1) if blocks else np.zeros(0, np.uint64)
    grid = grid - least[:, None]
    need = _bits(grid)
    at = min(BLOCK - 1, int(percentile * BLOCK))
    width = np.partition(need, at, axis=1)[:, at] if blocks else np.zeros(0, np.uint8)
    over = need > width[:, None]
    starts = np.concatenate([[0], np.cumsum(2 * width.astype(np.int64))]).astype(np.uint32)
    words = np.zeros(int(starts[-1]), np.uint64)
    for w in np.unique(width):
        if w:
            own = np.flatnonzero(width == w)
            low = grid[own] & np.uint64((1 << int(w)) - 1)
            words[starts[own].astype(np.int64)[:, None] + np.arange(2 * int(w))] = _pack(low, int(w))
    block, position = np.nonzero(over)
    high = (grid[block, position] >> width[block].astype(np.uint64)).astype(np.uint32)
    patches = np.concatenate([[0], np.cumsum(over.sum(axis=1))]).astype(np.uint32)
    head = np.array([MAGIC, n, blocks, len(words), len(high), 0], np.uint32)
    return b"".join(
        [head.tobytes(), _padded(least.astype(np.uint32).tobytes()), _padded(width.tobytes()), _padded(starts.tobytes()), _padded(patches.tobytes()), words.tobytes(), _padded(position.astype(np.uint8).tobytes()), high.tobytes()]
    )


class Stream:
    """Reads a stream: all of it, or a range by way of the block starts."""

    def __init__(self, raw: bytes):
        magic, self.n, self.blocks, n_words, n_high, _ = np.frombuffer(raw, np.uint32, 6).tolist()
        if magic != MAGIC:
            raise ValueError("not a PFR1 stream")
        at = 24

        def part(kind, count):
            nonlocal at
            out = np.frombuffer(raw, kind, count, at)
            at += -(-out.nbytes // 8) * 8
            return out

        self.least, self.width = part(np.uint32, self.blocks), part(np.uint8, self.blocks)
        self.starts, self.patches = part(np.uint32, self.blocks + 1), part(np.uint32, self.blocks + 1)
        self.words, self.position = part(np.uint64, n_words), part(np.uint8, n_high)
        self.high = np.frombuffer(raw, np.uint32, n_high, at)

    def read(self, a: int = 0, b: int | None = None) -> np.ndarray:
        """Values from a to b (end exclusive) as uint32."""
        b = self.n if b is None else min(b, self.n)
        if a >= b:
            return np.zeros(0, np.uint32)
        first, last = a // BLOCK, -(-b // BLOCK)
        out = np.zeros((last - first, BLOCK), np.uint64)
        width = self.width[first:last]
        for w in np.unique(width):
            if w:
                own = np.flatnonzero(width == w)
                out[own] = _unpack(self.words[self.starts[first + own].astype(np.int64)[:, None] + np.arange(2 * int(w))], int(w))
        p, q = int(self.patches[first]), int(self.patches[last])
        block = np.repeat(np.arange(last - first), np.diff(self.patches[first : last + 1].astype(np.int64)))
        out[block, self.position[p:q]] |= self.high[p:q].astype(np.uint64) << width[block].astype(np.uint64)
        out += self.least[first:last, None]
        return out.reshape(-1)[a - first * BLOCK : b - first * BLOCK].astype(np.uint32)


def write(docs: DataFrame, path: str, tokenizer: str | None = None, end_id: int = 2, segment_ids: int = SEGMENT_IDS) -> None:
    """Write the ids of all documents, in ascending ``doc_id`` order, as segments below ``path``."""
    tokenizer = tokenizer or tokens.default_path()
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, part = tokens.encoder(tokenizer), TaskContext.get().partitionId()
        names = [c.split()[0] for c in SEGMENTS.split(", ")]
        segment, before, held, held_ids, keys, lengths = 0, 0, 0, [], [], []

        def flush():
            nonlocal segment, before, held, held_ids, keys, lengths
            ids = pa.array(keys, pa.int64())
            row = [part, segment, ids[0].as_py(), len(keys), before, held, ids.is_valid().cast(pa.uint8()).to_numpy(False).tobytes() + ids.fill_null(0).to_numpy().tobytes(), encode_stream(np.array(lengths)), encode_stream(np.concatenate(held_ids))]
            out = pa.RecordBatch.from_arrays([pa.array([x], pa.binary() if isinstance(x, bytes) else pa.int64()) for x in row], names)
            segment, before, held, held_ids, keys, lengths = segment + 1, before + held, 0, [], [], []
            return out

        for rows, texts in text_batches(batches, tokens.SLICE_BYTES):
            ids, ends = tokens.with_end(*encode(texts), end_id)
            held_ids.append(ids)
            held += len(ids)
            keys += rows.column("doc_id").to_pylist()
            lengths += np.diff(ends).tolist()
            if held >= segment_ids:
                yield flush()
        if keys:
            yield flush()

    key = [F.col("doc_id").asc_nulls_first(), F.col("text").asc_nulls_first()]
    ordered = text_only(docs, "doc_id").withColumn("text", F.coalesce("text", F.lit("")))
    ordered = ordered.withColumns({"text_place": F.substring("text", 1, 64), "row_place": F.monotonically_increasing_id()})
    # rows that are equal in both take their place in the input, so many of them are dealt over tasks; which goes first shows nowhere
    ordered = ordered.repartitionByRange(F.col("doc_id").asc_nulls_first(), "text_place", "row_place").sortWithinPartitions(*key).select("doc_id", "text")
    ordered.mapInArrow(run, SEGMENTS).write.option("compression", "none").parquet(path)


def read(spark: SparkSession, path: str, keep_ids: bool = False) -> DataFrame:
    """One row per document from the segments: doc_id, start, n_tokens, ids_crc32 (and ids).

    Starts in the whole file add the ids of all earlier partitions: one number per partition.
    """
    schema = "doc_id long, start long, n_tokens long, ids_crc32 long" + (", ids array<int>" if keep_ids else "")
    segments = spark.read.schema(SEGMENTS).parquet(path)
    totals = segments.groupBy("part").agg(F.sum("n_ids").alias("n")).orderBy("part").collect()  # a row per task that wrote
    base, so_far = {}, 0
    for row in totals:
        base[row["part"]] = so_far
        so_far += row["n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                n = row["n_docs"]
                valid = np.frombuffer(row["doc_ids"], bool, n)
                keys = np.frombuffer(row["doc_ids"], np.int64, n, n)
                ends = np.concatenate([[0], np.cumsum(Stream(row["lengths"]).read(), dtype=np.int64)])
                ids = Stream(row["ids"]).read()
                columns = [
                    pa.array(keys, mask=~valid),
                    pa.array(ends[:-1] + row["start"] + base[row["part"]]),
                    pa.array(np.diff(ends)),
                    pa.array([zlib.crc32(ids[a:b]) for a, b in zip(ends[:-1], ends[1:])], pa.int64()),
                ]
                if keep_ids:
                    columns.append(pa.LargeListArray.from_arrays(pa.array(ends), pa.array(ids.astype(np.int32))).cast(pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(columns, [c.split()[0] for c in schema.split(", ")])

    return segments.mapInArrow(run, schema)


def write_and_read(docs: DataFrame, tokenizer: str | None = None, end_id: int = 2, keep_ids: bool = False) -> DataFrame:
    """Round trip through a new file in the shared folder."""
    path = scratch_path(docs.sparkSession, "token_file")
    write(docs, path, tokenizer, end_id)
    return read(docs.sparkSession, path, keep_ids)

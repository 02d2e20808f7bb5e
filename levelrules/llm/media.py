"""Content-defined chunking of payloads, chunks stored once, payloads rebuilt from ordered lists.

A payload (text in UTF-8, zero bytes up to a positive multiple of 64) is cut where a rolling gear hash
of the last 32 bytes has ``CUT_BITS`` zero bits, between ``LEAST`` and ``MOST`` bytes apart, so equal
passages give equal chunks wherever they stand. Digests of all chunks are compared by Spark joins:
the first content (by digest) that holds a chunk owns it and stores its bytes; others keep its digest
in their ordered list. A row of the store holds a content's ordered list and the bytes of its own chunks,
both as they are read back; the container compresses its pages.

All joins here shuffle both sides at every size: each side grows with the corpus. Only small rows (digests) are shuffled for that decision. Contents all of whose chunks are their own
and occur once go from the scan straight to the store; the rest are joined with their owners' marks. A
bitmap of ``FILTER_BITS`` hashed ids, of fixed size, tells the two apart: an id that merely collides
takes the longer way, with the same result. Reading back joins each list with the chunks it does not
own, checks every chunk's digest and the payload's, and computes the features.

The media form of a payload is what the store holds of it: its list (magic ``CDC1``, number of chunks, digest
and length of each in order) and the chunks that the list names, its own and those that other rows keep.
``media_bytes`` and ``media_sha256`` are of those stored bytes, as they are read.

Defined results: null text counts as empty (64 zero bytes); equal texts get equal values; rows that
repeat a doc_id get their own text's values; of several rows that hold a chunk first (ties) the least digest
of the whole content, then the first place, owns it; a very long text is cut, stored and read whole, alone
in memory; an empty table gives no rows; further columns are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, small_batches, text_batches, text_only

UNIT = 64
CUT_BITS = 11
LEAST = 512
MOST = 8192
LEVEL = 3
FILTER_BITS = 1 << 24
#: Bits in a value of Spark's bitmap functions.
BITMAP_BITS = 32768
MAGIC = b"CDC1"


def _gear() -> np.ndarray:
    """A 32-bit number for each byte value, by a fixed rule."""
    x = np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return (x >> np.uint64(32)).astype(np.uint32)


GEAR = _gear()


def payload_of(text: bytes) -> bytes:
    return text + bytes(max(UNIT, -(-len(text) // UNIT) * UNIT) - len(text))


def cuts(payload: bytes) -> list[int]:
    """Ends of the chunks. The gear hash at a byte sums the numbers of the last 32 bytes, each shifted
    left by its distance; doubling the span five times gives it for all bytes at once."""
    h = GEAR[np.frombuffer(payload, np.uint8)]
    for span in (1, 2, 4, 8, 16):
        if len(h) > span:
            earlier = h[:-span] << np.uint32(span)
            h = h.copy()
            h[span:] += earlier
    marks = np.flatnonzero((h >> np.uint32(32 - CUT_BITS)) == 0) + 1
    ends, at, n = [], 0, len(payload)
    while n - at > LEAST:
        k = int(np.searchsorted(marks, at + LEAST))
        end = min(int(marks[k]) if k < len(marks) else n, at + MOST, n)
        ends.append(end)
        at = end
    if at < n:
        ends.append(n)
    return ends


def chunks(payload: bytes) -> list[bytes]:
    ends = cuts(payload)
    return [payload[a:b] for a, b in zip([0, *ends], ends)]


def listed(parts: list[bytes]) -> bytes:
    """The ordered list of a payload's chunks, as it is stored."""
    return MAGIC + len(parts).to_bytes(4, "little") + b"".join(hashlib.sha256(p).digest() + len(p).to_bytes(4, "little") for p in parts)


def entries(stored: bytes) -> tuple[list[bytes], list[int]]:
    """Digests and lengths of a stored list."""
    n = int.from_bytes(stored[4:8], "little")
    if stored[:4] != MAGIC or len(stored) != 8 + 36 * n:
        raise ValueError("not a list of chunks")
    places = range(8, len(stored), 36)
    return [stored[a : a + 32] for a in places], [int.from_bytes(stored[a + 32 : a + 36], "little") for a in places]


def features(payload: bytes, n_chunks: int) -> str:
    """Of the 8-bit samples: mean, deviation, entropy, share of zero, number of chunks."""
    counts = np.bincount(np.frombuffer(payload, np.uint8), minlength=256)
    share = counts / counts.sum()
    values = np.arange(256)
    mean = float((share * values).sum())
    deviation = float(np.sqrt((share * (values - mean) ** 2).sum()))
    some = share[share > 0]
    return f"mean={mean:.4f};sd={deviation:.4f};entropy={-float((some * np.log2(some)).sum()):.4f};zero={share[0]:.4f};chunks={n_chunks}"


def manifests(docs: DataFrame) -> DataFrame:
    """``doc_id, n_bytes, content, digests``: the payload's digest and its ordered chunk digests."""
    small_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows, texts in text_batches(batches):
            sizes, contents, lists = [], [], []
            for t in texts:
                raw = t.as_buffer().to_pybytes()
                payload = payload_of(raw)
                sizes.append(len(raw))
                contents.append(hashlib.sha256(payload).digest())
                lists.append([hashlib.sha256(c).digest() for c in chunks(payload)])
            yield pa.RecordBatch.from_arrays([rows.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(contents, pa.binary()), pa.array(lists, pa.list_(pa.binary()))], ["doc_id", "n_bytes", "content", "digests"])

    return text_only(docs.withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id").mapInArrow(run, "doc_id long, n_bytes long, content binary, digests array<binary>")


def _marks(lists: DataFrame) -> DataFrame:
    """``content, keeper, owned, lent``: for contents that share a chunk or have copies, the document that
    stores it, the places of the chunks it owns, and of those that others need."""
    contents = lists.groupBy("content").agg(F.min("doc_id").alias("keeper"), F.count(F.lit(1)).alias("copies"), F.first("digests").alias("digests"))
    contents = materialise(contents, "contents")
    places = contents.select("content", F.posexplode("digests").alias("place", "digest"))
    # a chunk may stand in a content twice: the first place of the least content owns it
    shared = places.groupBy("digest").agg(F.min(F.struct("content", "place")).alias("o"), F.count(F.lit(1)).alias("n")).filter("n > 1")
    shared = materialise(shared.select("digest", F.col("o.content").alias("owner"), F.col("o.place").alias("owner_place")), "shared_chunks")
    met = places.join(shared.hint("merge"), "digest").select("content", "place", ((F.col("owner") == F.col("content")) & (F.col("owner_place") == F.col("place"))).alias("own"))
    states = met.groupBy("content").agg(F.collect_list(F.when(~F.col("own"), F.col("place"))).alias("foreign"), F.collect_list(F.when(F.col("own"), F.col("place"))).alias("lent"))  # places of one content
    empty = F.array().cast("array<int>")
    return (
        contents.select("content", "keeper", "copies")
        .join(states.hint("merge"), "content", "left")
        .filter("copies > 1 or foreign is not null")
        .select("content", "keeper", F.coalesce("foreign", empty).alias("foreign"), F.coalesce("lent", empty).alias("lent"))
    )


STORE = "content binary, payload_bytes long, list binary, foreign array<int>, lent array<int>, own binary"


def _stored(texts: pa.Array, rows: list[int], foreign: list[list[int]], lent: list[list[int]]) -> pa.RecordBatch:
    columns: list[list] = [[] for _ in range(6)]
    for i, others, wanted in zip(rows, foreign, lent):
        payload = payload_of(texts[i].as_buffer().to_pybytes())
        parts = chunks(payload)
        skip = set(others)
        own = b"".join(p for k, p in enumerate(parts) if k not in skip)
        for c, value in zip(columns, (hashlib.sha256(payload).digest(), len(payload), listed(parts), sorted(others), sorted(wanted), own)):
            c.append(value)
    ints = pa.list_(pa.int32())
    types = (pa.binary(), pa.int64(), pa.binary(), ints, ints, pa.binary())
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types)], [c.split()[0] for c in STORE.split(", ")])


def store(docs: DataFrame, lists: DataFrame) -> DataFrame:
    """The chunk store: a row of layout ``STORE`` per distinct content, each chunk's bytes once."""
    spark = docs.sparkSession
    marks = materialise(_marks(lists), "chunk_marks")
    repeated = not lists.groupBy("doc_id", "content").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").isEmpty()
    held = lists.select("doc_id", "content").join(marks.hint("merge"), "content").select("doc_id", (F.col("doc_id").eqNullSafe(F.col("keeper"))).alias("keeps"), "content", "foreign", "lent")
    held = materialise(held.distinct() if repeated else held, "chunk_keepers")
    bit = F.pmod(F.xxhash64("doc_id"), F.lit(FILTER_BITS))
    # buckets count from 1 and hold value v at bit v - 1; of a fixed size: FILTER_BITS / BITMAP_BITS rows of 4 KB at most
    maps = held.groupBy(F.bitmap_bucket_number(bit + 1).alias("b")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(bit + 1)).alias("m")).collect()
    bits = np.zeros((FILTER_BITS // BITMAP_BITS + 2) * BITMAP_BITS // 8, np.uint8)
    for row in maps:
        at = (row["b"] - 1) * BITMAP_BITS // 8
        bits[at : at + len(row["m"])] = np.frombuffer(row["m"], np.uint8)
    spread = spark.sparkContext.broadcast(zlib.compress(bits.tobytes(), 1))

    keyed = text_only(docs.withColumn("doc_id", F.col("doc_id").cast("long")), "doc_id").withColumn("_bit", bit)

    def routed(inside: bool):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            mask = np.frombuffer(zlib.decompress(spread.value), np.uint8)
            squeeze = zstandard.ZstdCompressor(level=LEVEL)
            for rows, texts in text_batches(batches):
                at = rows.column("_bit").to_numpy()
                hit = (mask[at // 8] >> (at % 8).astype(np.uint8)) & 1 == 1
                own = np.flatnonzero(hit == inside).tolist()
                if inside:
                    raw = [texts[i].as_buffer().to_pybytes() for i in own]
                    contents = [hashlib.sha256(payload_of(t)).digest() for t in raw]
                    yield pa.RecordBatch.from_arrays([rows.column("doc_id").take(pa.array(own, pa.int64())), pa.array(contents, pa.binary()), pa.array(map(squeeze.compress, raw), pa.binary())], ["doc_id", "content", "z"])
                else:
                    yield _stored(texts, own, [[]] * len(own), [[]] * len(own))

        return run

    def joined(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        expand = zstandard.ZstdDecompressor()
        for batch in batches:
            texts = pa.array([expand.decompress(z) for z in batch.column("z").to_pylist()], pa.large_binary())
            foreign, lent = (batch.column(c).to_pylist() for c in ("foreign", "lent"))
            yield _stored(texts, list(range(len(batch))), [f or [] for f in foreign], [l or [] for l in lent])

    plain = keyed.mapInArrow(routed(False), STORE)
    far = keyed.mapInArrow(routed(True), "doc_id long, content binary, z binary")
    # one document keeps a content; others that hold it are dropped, ids that only collided are kept
    marked = far.join(held.hint("merge"), far["doc_id"].eqNullSafe(held["doc_id"]) & (far["content"] == held["content"]), "left").filter("keeps or keeps is null").select(far["content"], "z", "foreign", "lent")
    if repeated:
        marked = marked.dropDuplicates(["content"])
    marked = marked.drop("content")
    return materialise(plain.unionByName(marked.mapInArrow(joined, STORE)), "chunk_store")


def _own_parts(row: dict, lengths: list[int]) -> dict[int, bytes]:
    skip = set(row["foreign"])
    parts, at = {}, 0
    for k, n in enumerate(lengths):
        if k not in skip:
            parts[k] = row["own"][at : at + n]
            at += n
    return parts


def read(stored: DataFrame, keep_payload: bool = False) -> DataFrame:
    """Every distinct content rebuilt and verified, with its features."""
    schema = "content binary, payload_bytes long, payload_sha256 binary, tail_crc32 long, media_bytes long, media_sha256 binary, feature string" + (", payload binary" if keep_payload else "")
    names = [c.split()[0] for c in schema.split(", ")]
    types = [pa.binary(), pa.int64(), pa.binary(), pa.int64(), pa.int64(), pa.binary(), pa.string()] + [pa.binary()] * keep_payload

    def lend(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = {}
            for row in batch.to_pylist():
                digests, lengths = entries(row["list"])
                parts = _own_parts(row, lengths)
                found |= {digests[k]: parts[k] for k in row["lent"]}
            yield pa.RecordBatch.from_arrays([pa.array(found.keys(), pa.binary()), pa.array(found.values(), pa.binary())], ["digest", "part"])

    def rebuild(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for row in batch.to_pylist():
                digests, lengths = entries(row["list"])
                parts = _own_parts(row, lengths) | {x["place"]: x["part"] for x in row.get("borrowed") or []}
                ordered = [parts[k] for k in range(len(digests))]
                if any(hashlib.sha256(p).digest() != d for p, d in zip(ordered, digests)):
                    raise ValueError("a chunk is damaged")
                payload = b"".join(ordered)
                digest = hashlib.sha256(payload)
                if digest.digest() != row["content"]:
                    raise ValueError("a payload differs from what was stored")
                media = hashlib.sha256(row["list"])
                media.update(payload)
                rows.append((row["content"], len(payload), digest.digest(), zlib.crc32(payload[-UNIT:]), len(row["list"]) + len(payload), media.digest(), features(payload, len(ordered))) + ((payload,) if keep_payload else ()))
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], t) for j, t in enumerate(types)], names)

    whole = stored.filter(F.size("foreign") == 0).mapInArrow(rebuild, schema)
    lacking = stored.filter(F.size("foreign") > 0)
    lent = stored.filter(F.size("lent") > 0).mapInArrow(lend, "digest binary, part binary")
    digest = F.expr("substring(list, 9 + 36 * place, 32)")
    needs = lacking.select("content", "list", F.explode("foreign").alias("place")).select("content", "place", digest.alias("digest"))
    borrowed = needs.join(lent.hint("merge"), "digest").groupBy("content").agg(F.collect_list(F.struct("place", "part")).alias("borrowed"))  # parts of one content
    return whole.unionByName(lacking.join(borrowed.hint("merge"), "content", "left").mapInArrow(rebuild, schema))


def store_and_read(docs: DataFrame) -> DataFrame:
    """``doc_id, n_bytes, payload_bytes, payload_sha256, tail_crc32, media_bytes, media_sha256, feature``."""
    lists = materialise(manifests(docs), "manifests")
    found = materialise(read(store(docs, lists)), "media_features")
    return lists.select("doc_id", "n_bytes", "content").join(found.hint("merge"), "content").select("doc_id", "n_bytes", "payload_bytes", F.lower(F.hex("payload_sha256")).alias("payload_sha256"), "tail_crc32", "media_bytes", F.lower(F.hex("media_sha256")).alias("media_sha256"), "feature")

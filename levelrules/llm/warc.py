"""Content-addressed WARC archive.

Record headers and payloads are kept apart: ``headers`` has one row per page with the exact header
block of its WARC/1.1 record, ``payloads`` holds the bytes of each distinct payload once, compressed,
under its SHA-256. Records come back by a join on the digest; every payload that is read is checked
against it, and its length against the header. Of records with equal payloads of at least
``REVISIT_FROM`` bytes the one with the smallest page_id is a response and the others revisit it.

Pages reach the payload store by a shuffle of compressed bytes after a map-side choice of one copy per
digest, so a payload that a third of the pages share moves once per task.

Defined results: null html counts as empty; rows that repeat the smallest page_id of a payload are all
responses; null page ids are never the one referred to unless no other exists; an empty table gives
no rows; further columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import materialise, scratch_path, small_batches

REVISIT_FROM = 100
CRLF = "\r\n"
DATE = "2024-01-01T00:00:00Z"
REVISIT_PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
LEVEL = 3


def _digested(pages: DataFrame) -> DataFrame:
    payload = F.coalesce(F.col("html").cast("string"), F.lit("")).cast("binary")
    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), payload.alias("payload"), F.sha2(payload, 256).alias("digest"), F.octet_length(payload).cast("long").alias("n_bytes"))


def headers(pages: DataFrame) -> DataFrame:
    """``page_id, digest, header``: the header block of each page's record."""
    narrow = _digested(pages).drop("payload")
    shared = narrow.filter(F.col("n_bytes") >= REVISIT_FROM).groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("copies")).filter("copies > 1").drop("copies")
    linked = narrow.join(materialise(shared, "warc_shared"), "digest", "left")
    revisit = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    name = lambda c: F.concat(F.lit("<urn:page:"), F.coalesce(c.cast("string"), F.lit("none")), F.lit(">"))
    lines = [
        F.lit("WARC/1.1"),
        F.concat(F.lit("WARC-Type: "), F.when(revisit, "revisit").otherwise("response")),
        F.concat(F.lit("WARC-Record-ID: "), name(F.col("page_id"))),
        F.lit(f"WARC-Date: {DATE}"),
        F.concat(F.lit("WARC-Target-URI: "), F.regexp_replace("url", "[\\r\\n]", "%20")),
        F.concat(F.lit("WARC-Payload-Digest: sha256:"), F.col("digest")),
        F.when(revisit, F.concat(F.lit("WARC-Refers-To: "), name(F.col("first")))),
        F.when(revisit, F.lit(f"WARC-Profile: {REVISIT_PROFILE}")),
        F.concat(F.lit("X-Payload-Length: "), F.col("n_bytes").cast("string")),
        F.concat(F.lit("Content-Length: "), F.when(revisit, F.lit("0")).otherwise(F.col("n_bytes").cast("string"))),
    ]
    return linked.select("page_id", "digest", F.concat(F.concat_ws(CRLF, *lines), F.lit(CRLF * 2)).alias("header"))


def payloads(pages: DataFrame) -> DataFrame:
    """``digest, n_bytes, packed``: each distinct payload once, zstandard-compressed."""
    small_batches(pages.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        squeeze = zstandard.ZstdCompressor(level=LEVEL)
        for batch in batches:
            seen: dict[str, tuple[int, bytes]] = {}
            for digest, n, payload in zip(batch.column("digest").to_pylist(), batch.column("n_bytes").to_pylist(), batch.column("payload")):
                if digest not in seen:
                    seen[digest] = (n, squeeze.compress(payload.as_buffer()))
            yield pa.RecordBatch.from_arrays([pa.array(seen.keys(), pa.string()), pa.array([n for n, _ in seen.values()], pa.int64()), pa.array([z for _, z in seen.values()], pa.binary())], ["digest", "n_bytes", "packed"])

    packed = _digested(pages).select("digest", "n_bytes", "payload").mapInArrow(run, "digest string, n_bytes long, packed binary")
    return packed.groupBy("digest").agg(F.first("n_bytes").alias("n_bytes"), F.first("packed").alias("packed"))


def write(pages: DataFrame, path: str) -> None:
    """Write ``headers`` and ``payloads`` as Parquet below ``path``."""
    headers(pages).write.option("compression", "zstd").parquet(f"{path}/headers")
    payloads(pages).write.option("compression", "none").parquet(f"{path}/payloads")


def _fields(header: str) -> dict[str, str]:
    lines = header.split(CRLF)
    if lines[0] != "WARC/1.1" or lines[-2:] != ["", ""]:
        raise ValueError("not a WARC/1.1 header block")
    return dict(line.split(": ", 1) for line in lines[1:-2])


def _page(name: str) -> int | None:
    value = name.removeprefix("<urn:page:").removesuffix(">")
    return None if value == "none" else int(value)


def read(spark: SparkSession, path: str, keep_record: bool = False) -> DataFrame:
    """Every record from the archive: its fields, and with ``keep_record`` its exact bytes."""
    schema = "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long" + (", record binary" if keep_record else "")
    names = [c.split()[0] for c in schema.split(", ")]
    head, store = spark.read.parquet(f"{path}/headers"), spark.read.parquet(f"{path}/payloads")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        expand = zstandard.ZstdDecompressor()
        for batch in batches:
            rows, last = [], (None, b"")
            for header, digest, n, packed in zip(batch.column("header").to_pylist(), batch.column("digest").to_pylist(), batch.column("n_bytes").to_pylist(), batch.column("packed")):
                if last[0] != digest:
                    payload = expand.decompress(packed.as_buffer(), max_output_size=max(1, n))
                    if hashlib.sha256(payload).hexdigest() != digest:
                        raise ValueError(f"payload {digest} is damaged")
                    last = (digest, payload)
                fields, payload = _fields(header), last[1]
                if int(fields["X-Payload-Length"]) != len(payload):
                    raise ValueError(f"length of payload {digest} differs from its header")
                response = fields["WARC-Type"] == "response"
                row = (_page(fields["WARC-Record-ID"]), len(payload), fields["WARC-Payload-Digest"].removeprefix("sha256:"), fields["WARC-Type"], _page(fields["WARC-Refers-To"]) if not response else None)
                rows.append(row + ((header.encode() + (payload if response else b"") + (CRLF * 2).encode(),) if keep_record else ()))
            types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64()] + [pa.binary()] * keep_record
            yield pa.RecordBatch.from_arrays([pa.array([r[j] for r in rows], t) for j, t in enumerate(types)], names)

    return head.join(store, "digest").select("header", "digest", "n_bytes", "packed").mapInArrow(run, schema)


def archive(pages: DataFrame, keep_record: bool = False) -> DataFrame:
    """Write the archive to a new path in the shared folder and read it back."""
    path = scratch_path(pages.sparkSession, "warc")
    write(pages, path)
    return read(pages.sparkSession, path, keep_record)

"""Helpers that every corpus operator shares: reading tables, scratch tables, Arrow batches."""

from __future__ import annotations

import atexit
import ctypes
import shutil
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Rows an Arrow batch may hold; texts can be long, so this stays small.
ROWS_PER_BATCH = 1024
#: Bytes that a batch may hold before it is closed: a longer text is a batch of its own.
BYTES_PER_BATCH = 16 << 20
#: Bytes of text that the numpy kernels look at in one go.
SLICE_BYTES = 2 << 20
#: The same for kernels that hold several wide arrays of all places in the texts.
FEATURE_BYTES = 1 << 20

#: Narrow rows that a broadcast may hold.
BROADCAST_ROWS = 100_000

_local_scratch: list[str] = []


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """Table ``table`` below ``sf_dir``, by Spark's reader (any store that Spark can read)."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def small_batches(spark: SparkSession) -> None:
    """Lower the session's rows and bytes per Arrow batch so that a batch of long texts stays small."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key, "10000")) <= ROWS_PER_BATCH:
        spark.conf.set(key, str(ROWS_PER_BATCH))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(BYTES_PER_BATCH))


def scratch_path(spark: SparkSession, name: str) -> str:
    """A new path in the folder that the cluster shares; a temporary one only where none is set."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="levelrules_")
        spark.sparkContext.setCheckpointDir(base)
        _local_scratch.append(base)
    return f"{base}/{name}_{uuid.uuid4().hex[:12]}"


@atexit.register
def _drop_local_scratch() -> None:
    for path in _local_scratch:
        shutil.rmtree(path, ignore_errors=True)


def materialise(df: DataFrame, name: str, codec: str = "zstd") -> DataFrame:
    """Write ``df`` as Parquet in the shared folder and read it back: lineage ends here."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.option("compression", codec).parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def discard(*tables: DataFrame) -> None:
    """Remove tables that ``materialise`` wrote and nobody reads any more."""
    for table in tables:
        path = getattr(table, "_written_at", None)
        if path:
            spark = table.sparkSession
            at = spark._jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


def small_side(table: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """A written table of narrow rows as the side of a join: broadcast if it counts ``most`` rows at most, else joined by shuffle."""
    return F.broadcast(table) if table.count() <= most else table.hint("merge")


def texts_of(column: pa.Array) -> pa.Array:
    """The column as large strings without nulls (null: empty)."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.cast(pa.large_string()).fill_null("")


def slices(column: pa.Array, most: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Cut rows into runs of about ``most`` bytes; a longer text is a run of its own."""
    ends = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1]
    at = 0
    while at < len(column):
        to = int(np.searchsorted(ends, ends[at] + most, "right")) - 1
        to = min(len(column), max(to, at + 1))
        yield at, to
        at = to


def text_batches(batches: Iterable[pa.RecordBatch], most: int = SLICE_BYTES) -> Iterator[tuple[pa.RecordBatch, pa.Array]]:
    """Cut incoming batches by bytes of their column ``text``; gives the rows and their texts."""
    for batch in batches:
        texts = texts_of(batch.column("text"))
        for a, b in slices(texts, most):
            yield batch.slice(a, b - a), texts.slice(a, b - a)
    give_back()


def give_back() -> None:
    """Return freed memory to the system: workers outlive tasks, and an executor has several."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass


def utf8(texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of all texts end to end, and the offsets of each."""
    offsets = np.frombuffer(texts.buffers()[1], np.int64)[texts.offset : texts.offset + len(texts) + 1]
    data = texts.buffers()[2]
    raw = np.frombuffer(data, np.uint8) if data is not None and data.size else np.zeros(0, np.uint8)
    return raw[offsets[0] : offsets[-1]], offsets - offsets[0]


def text_only(docs: DataFrame, *others: str) -> DataFrame:
    """``text`` as a string and the named columns; whatever else the table holds is not read."""
    return docs.select(*[F.col(c) for c in others], F.col("text").cast("string").alias("text"))


def fold(doc_id: str, parts: int):
    """crc32 of the id written as text, modulo ``parts``."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % parts


def fresh(df: DataFrame, name: str) -> str:
    """A column name that ``df`` does not have."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name += "_"
    return name

"""Tables in and out: Parquet by Spark's readers, and tables written in the shared folder."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

_local: list[str] = []


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Parquet table ``name``; Catalyst prunes its columns and pushes filters into the scan."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_as(spark: SparkSession, path: str, kind: str, schema: T.StructType | str, **options) -> DataFrame:
    """CSV, JSON or ORC with a declared schema (none is inferred)."""
    return spark.read.format(kind).schema(schema).options(**options).load(path)


def views(spark: SparkSession, sf_dir: str, names: list[str]) -> None:
    """Register tables for SQL."""
    for name in names:
        load(spark, sf_dir, name).createOrReplaceTempView(name)


def scratch(spark: SparkSession, name: str) -> str:
    """A new path in the folder that the cluster shares; a temporary one where none is set (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not base:
        if not spark.sparkContext.master.startswith("local["):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="levelrules_")
        spark.sparkContext.setCheckpointDir(base)
        _local.append(base)
    return f"{base}/{name}_{uuid.uuid4().hex[:12]}"


@atexit.register
def _drop() -> None:
    for path in _local:
        shutil.rmtree(path, ignore_errors=True)


def written(df: DataFrame, name: str) -> DataFrame:
    """Write and read back: lineage ends, and lost executors cost no earlier level."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._written_at = path
    return out


def _files(spark: SparkSession, path: str):
    """The file system of a path, by the JVM: any store that Spark reads."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    return at.getFileSystem(spark._jsc.hadoopConfiguration()), at


def exists(spark: SparkSession, path: str) -> bool:
    files, at = _files(spark, path)
    return files.exists(at)


def discard(*tables: DataFrame | None) -> None:
    """Remove tables that ``written`` made and nobody reads any more; others are left alone."""
    for table in tables:
        path = getattr(table, "_written_at", None)
        if path:
            files, at = _files(table.sparkSession, path)
            files.delete(at, True)


def listing(spark: SparkSession, folder: str) -> tuple:
    """Name, length and time of every table file below a folder: another value once a table has changed."""
    files, at = _files(spark, folder)
    found, walk = [], files.listFiles(at, True)
    while walk.hasNext():
        status = walk.next()
        found.append((status.getPath().toString(), status.getLen(), status.getModificationTime()))
    return tuple(sorted(found))


#: Narrow rows that a broadcast may hold.
BROADCAST_ROWS = 500_000


def side(table: DataFrame, most: int = BROADCAST_ROWS) -> DataFrame:
    """One side of a join: broadcast if it counts ``most`` narrow rows at most, else left to a shuffle."""
    return F.broadcast(table) if table.count() <= most else table


def numbered(df: DataFrame, order: list, name: str, most: int = BROADCAST_ROWS) -> DataFrame:
    """``df`` with its rows numbered from 1 in a global order.

    A few rows are numbered by one window. More are sorted over all tasks and written; a row's number is its
    place in its partition and the sizes of the partitions before (a number per partition goes to the driver).
    """
    if df.count() <= most:
        return df.withColumn(name, F.row_number().over(Window.orderBy(*order)).cast("long"))
    place = F.monotonically_increasing_id()  # partition in the upper bits, place in it in the lower 33
    rows = written(df.orderBy(*order).withColumn(name, place), "numbered")
    part, at = F.shiftright(name, 33), F.col(name).bitwiseAND(F.lit((1 << 33) - 1))
    starts, so_far = [], 0
    for row in rows.groupBy(part.alias("p")).agg(F.count(F.lit(1)).alias("n")).orderBy("p").collect():
        starts.append((row["p"], so_far))
        so_far += row["n"]
    first = df.sparkSession.createDataFrame(starts, "_part long, _first long")
    return rows.withColumn("_part", part).join(F.broadcast(first), "_part").withColumn(name, F.col("_first") + at + 1).drop("_part", "_first")


def save(df: DataFrame, path: str, by: str | None = None) -> None:
    writer = df.write.mode("overwrite")
    (writer.partitionBy(by) if by else writer).parquet(path)


def save_table(df: DataFrame, name: str, buckets: int = 0, by: str | None = None) -> None:
    """A catalog table; with ``buckets`` it is dealt and sorted by ``by``, so joins on it need no exchange."""
    writer = df.write.mode("overwrite").format("parquet")
    (writer.bucketBy(buckets, by).sortBy(by) if buckets else writer).saveAsTable(name)

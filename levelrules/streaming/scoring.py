"""Structured Streaming around the rules: scoring, running counts, sessions, dedup, drift."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import classify, terms
from ..sources.tables import scratch


def event_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The events table as a stream of files; its schema is declared, its time in UTC."""
    schema = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"
    stream = spark.readStream.schema(schema).option("recursiveFileLookup", "true").option("pathGlobFilter", "*.parquet").parquet(f"{sf_dir}/events.parquet")
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def window_counts(stream: DataFrame, size: str, slide: str | None = None, watermark: str = "1 hour") -> DataFrame:
    """Counts per class and window; state is open windows times classes."""
    return stream.withWatermark("ts", watermark).groupBy(F.window("ts", size, slide), "event_type").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("value"), 4).alias("total"))


def session_counts(stream: DataFrame, gap: str, watermark: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("n"))


def dedup(stream: DataFrame, keys: list[str], watermark: str = "1 hour") -> DataFrame:
    return stream.withWatermark("ts", watermark).dropDuplicatesWithinWatermark(keys)


def term_counts(stream: DataFrame, attributes: list[str]) -> DataFrame:
    """Running counters of every term and class of a stream of tuples; state is distinct terms times classes."""
    return terms.long_terms(stream, attributes).groupBy("attr", "value", "cls").agg(F.count(F.lit(1)).alias("n"))


def scored_batches(tokenised: DataFrame, rules: DataFrame, default: int, name: str, extra: list[str] | None = None) -> DataFrame:
    """Score a stream batch by batch as tables are scored, and read the sink back.

    Rules meet tuples by the token that anchors them, so no row carries the model. A batch that is run again
    overwrites its own folder, so each tuple is scored once in the sink.
    """
    spark, rules = tokenised.sparkSession, classify.ranked(rules)  # collected and ordered once, not by each batch
    out, check = scratch(spark, f"scored_{name}"), scratch(spark, f"progress_{name}")

    def one(batch: DataFrame, n: int) -> None:
        scored = classify.score(batch, rules, default).drop("pattern")
        if extra:
            scored = scored.join(batch.select("tuple_id", *extra), "tuple_id")
        scored.write.mode("overwrite").parquet(f"{out}/batch={n}")

    tokenised.writeStream.option("checkpointLocation", check).trigger(availableNow=True).foreachBatch(one).start().awaitTermination()
    return spark.read.parquet(out).drop("batch")


def late_dropped(first: DataFrame, later: DataFrame, counted, name: str) -> DataFrame:
    """Windows of a stream whose second part arrives after the first has moved the watermark: what is too late is not counted.

    ``counted`` makes the windowed stream of the arriving rows. The two parts are two runs over one progress.
    """
    spark = first.sparkSession
    source, out, check = scratch(spark, f"source_{name}"), scratch(spark, f"sink_{name}"), scratch(spark, f"progress_{name}")
    for part in (first, later):
        part.write.mode("append").parquet(source)
        stream = counted(spark.readStream.schema(first.schema).parquet(source))
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", check).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)


def drift(scored: DataFrame, at: str, size: str, watermark: str = "1 hour") -> DataFrame:
    """Coverage and hits of scored tuples (``at``, cls, pred, conf) per window of time: a fall shows that the rules age."""
    rows = scored.withWatermark(at, watermark).groupBy(F.window(at, size))
    return rows.agg(F.count(F.lit(1)).alias("tuples"), F.count("conf").alias("covered"), F.count(F.when(F.col("pred") == F.col("cls"), 1)).alias("hits"))


def drained(stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """Run over all that is there and read the sink back."""
    spark = stream.sparkSession
    out, check = scratch(spark, f"sink_{name}"), scratch(spark, f"progress_{name}")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", check).trigger(availableNow=True).start()
    else:
        query = stream.writeStream.outputMode(mode).option("checkpointLocation", check).trigger(availableNow=True).foreachBatch(lambda df, n: df.write.mode("overwrite").parquet(out)).start()
    query.awaitTermination()
    return spark.read.schema(stream.schema).parquet(out)

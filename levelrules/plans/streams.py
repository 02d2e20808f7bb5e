"""Streaming queries; each equals the batch answer over the same rows."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import classify, terms
from ..sources.profiles import PROFILES
from ..sources.tables import load, scratch
from ..streaming import scoring
from . import rules


def tumbling(spark, d):
    counts = scoring.drained(scoring.window_counts(scoring.event_stream(spark, d), "1 day"), "tumbling", "complete")
    return counts.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def sliding(spark, d):
    counts = scoring.drained(scoring.window_counts(scoring.event_stream(spark, d), "2 days", "1 day"), "sliding", "complete")
    return counts.groupBy("event_type").agg(F.sum("n").alias("n"))


def dedup(spark, d):
    rows = scoring.drained(scoring.dedup(scoring.event_stream(spark, d), ["event_id"]), "dedup")
    return rows.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


def session(spark, d):
    """Sessions of a user end after thirty minutes without an event."""
    counts = scoring.drained(scoring.session_counts(scoring.event_stream(spark, d), "30 minutes"), "session", "complete")
    return counts.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.sum("n").alias("events"))


def _scored(spark, d, extra=None):
    """Hold-out orders as they arrive, with the day of the order, scored by the mined rules."""
    df, classes, r = rules.mined(spark, d, "order", rules.MAJORITY)
    held = terms.tokenise(terms.ordinals(df.filter("not is_train"), classes), r.dictionary, list(PROFILES["order"].attributes))
    made = load(spark, d, "orders").select(F.col("o_orderkey").alias("tuple_id"), F.col("o_orderdate").cast("timestamp").alias("ts"))
    rows = held.join(made, "tuple_id")
    path = scratch(spark, "arriving")
    rows.write.parquet(path)
    default = classify.default_class(terms.ordinals(df.filter("is_train"), classes))
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 4).parquet(path)
    return classes, scoring.scored_batches(stream, r.rules, default, "orders", extra)


def score(spark, d):
    classes, out = _scored(spark, d)
    return out.select("tuple_id", rules._named(classes, "pred"), F.round("conf", 6).alias("conf"))


def drift(spark, d):
    """Orders, covered orders and hits per day of order, from the stream of scored ones."""
    _, scored = _scored(spark, d, ["ts"])
    path = scratch(spark, "scored_again")
    scored.write.parquet(path)
    out = scoring.drained(scoring.drift(spark.readStream.schema(scored.schema).parquet(path), "ts", "1 day", "3650 days"), "drift", "complete")
    return out.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "tuples", "covered", "hits")


def late(spark, d):
    """Events of odd id arrive after all others: of them only those of a day that is still open count, and days that end are told once."""
    events = load(spark, d, "events").select("event_id", F.col("ts").cast("timestamp").alias("ts"), "event_type", "value")
    even = F.col("event_id") % 2 == 0
    counts = scoring.late_dropped(events.filter(even), events.filter(~even), lambda stream: scoring.window_counts(stream, "1 day"), "late")
    return counts.select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "event_type", "n")


def term_counts(spark, d):
    """Counters of the terms of events as they arrive, by type."""
    e = scoring.event_stream(spark, d)
    stream = e.select(F.col("event_id").alias("tuple_id"), F.col("user_id").cast("string").alias("user"), F.hour("ts").cast("string").alias("hour"), F.get_json_object("props", "$.k").alias("k"), F.col("event_type").alias("cls"))
    return scoring.drained(scoring.term_counts(stream, ["user", "hour", "k"]), "terms", "complete")


SQL = {
    "stream_late": """WITH w AS (SELECT max(ts) FILTER (event_id % 2 = 0) - INTERVAL 1 HOUR AS first_mark, max(ts) - INTERVAL 1 HOUR AS mark FROM events),
      e AS (SELECT *, date_trunc('day', ts) + INTERVAL 1 DAY AS ends FROM events)
      SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM e, w WHERE (event_id % 2 = 0 OR ends > first_mark) AND ends <= mark GROUP BY 1, 2""",
    "stream_term_counts": f"SELECT attr, value, cls, count(*) AS n FROM (UNPIVOT (SELECT user, hour, k, cls FROM ({PROFILES['event'].duck}) p) ON user, hour, k INTO NAME attr VALUE value) GROUP BY ALL",
    "stream_session": """SELECT user_id, count(*) FILTER (fresh) AS sessions, count(*) AS events FROM (SELECT user_id, coalesce(ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE, true) AS fresh FROM events) GROUP BY user_id""",
    "stream_score": rules.SCORED + " SELECT tuple_id, pred, round(conf, 6) AS conf FROM sc",
    "stream_drift": rules.SCORED + " SELECT strftime(o_orderdate, '%Y-%m-%d') AS day, count(*) AS tuples, count(conf) AS covered, count(*) FILTER (pred = cls) AS hits FROM sc JOIN orders ON o_orderkey = tuple_id GROUP BY 1",
    "stream_tumbling": "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_sliding": "SELECT event_type, 2 * count(*) AS n FROM events GROUP BY event_type",
    "stream_dedup": "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY event_type",
}


def queries() -> dict:
    return {"stream_tumbling": tumbling, "stream_sliding": sliding, "stream_dedup": dedup, "stream_session": session, "stream_score": score, "stream_drift": drift, "stream_late": late, "stream_term_counts": term_counts}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)

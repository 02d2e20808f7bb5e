"""Scoring tuples by covering rules, default class, evaluation and gain charts.

Defined results: a tuple that no rule covers, one without tokens too, gets the default class; no rules give
the default to all; a null class is never hit; rules of equal confidence go by support, fewer terms, token
order; tuples that repeat an id are taken for one where rules are chosen and counted each where they are
scored; charts of no covered tuple have no rows.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import numbered, side, written
from . import blocks, terms

BROADCAST_RULES = 200_000


def default_class(train: DataFrame) -> int:
    """Ordinal of the most frequent class, the first of equal ones (tuples with an ordinal ``cls``)."""
    row = train.groupBy("cls").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "cls").first()
    return row["cls"] if row else 0


def matches(tuples: DataFrame, rules: DataFrame) -> DataFrame:
    """(tuple, rule) pairs where the rule covers: met by the rule's rarest token, then tested."""
    keyed = rules.withColumn("anchor", F.element_at("pattern", -1))
    keyed = side(keyed, BROADCAST_RULES)
    rows = tuples.withColumn("anchor", F.explode("tokens"))
    return rows.join(keyed, "anchor").filter(F.size(F.array_except("pattern", "tokens")) == 0)


def rank():
    """Order of preference: confidence, support, fewer terms, first in token order."""
    return F.struct(F.col("conf"), F.col("supp"), (-F.size("pattern")).alias("short"), F.transform("pattern", lambda t: -t).alias("first"), F.col("label"), F.col("pattern"))


@dataclass
class Ranked:
    """Rules in order of preference; their rows too while they are few enough to travel to every task."""

    rules: DataFrame
    order: Column
    rows: list | None


def ranked(rules: DataFrame | Ranked, policy: str = "confidence") -> Ranked:
    """``rules`` (pattern, conf, supp, label) as they are preferred, for any number of tables to be scored by."""
    if isinstance(rules, Ranked):
        return rules
    rules = rules.select("pattern", "conf", "supp", "label")
    order = F.struct(F.col("supp").alias("by"), rank().alias("r")) if policy == "max_support" else F.struct(F.lit(0).alias("by"), rank().alias("r"))
    rows = rules.orderBy(order.desc()).collect() if rules.count() <= BROADCAST_RULES else None
    return Ranked(rules, order, rows)


def best(tuples: DataFrame, rules: DataFrame | Ranked, policy: str = "confidence", m: int = 2) -> DataFrame:
    """``tuple_id, pred, conf, pattern`` of covered tuples.

    Up to ``BROADCAST_RULES`` rules are held against blocks of tuples by bit rows; more meet them by a join.
    """
    rules = ranked(rules, policy)
    patterns = [r["pattern"] for r in rules.rows] if rules.rows is not None else None
    if policy == "vote":
        if patterns is not None:
            per = blocks.summed(tuples, patterns, [r["label"] for r in rules.rows], [r["conf"] for r in rules.rows], m)
            votes = per.groupBy("tuple_id").agg(*[F.round(F.sum(f"v_{i}"), 6).alias(f"v_{i}") for i in range(m)])
        else:
            met = matches(tuples.select("tuple_id", "tokens"), rules.rules)
            votes = met.groupBy("tuple_id").agg(*[F.round(F.sum(F.when(F.col("label") == i, F.col("conf")).otherwise(0.0)), 6).alias(f"v_{i}") for i in range(m)])
        top, total = F.greatest(*[F.col(f"v_{i}") for i in range(m)]), sum((F.col(f"v_{i}") for i in range(m)), F.lit(0.0))
        return votes.select("tuple_id", F.coalesce(*[F.when(F.col(f"v_{i}") == top, F.lit(i)) for i in range(m)]).alias("pred"), (top / total).alias("conf"), F.lit(None).cast("array<int>").alias("pattern"))
    if patterns is not None:
        named = tuples.sparkSession.createDataFrame([(i, r["label"], r["conf"], r["pattern"]) for i, r in enumerate(rules.rows)], "place long, pred int, conf double, pattern array<int>")
        found = blocks.first(tuples, patterns).groupBy("tuple_id").agg(F.min("place").alias("place"))
        return found.join(F.broadcast(named), "place").select("tuple_id", "pred", "conf", "pattern")
    found = matches(tuples.select("tuple_id", "tokens"), rules.rules).groupBy("tuple_id").agg(F.max(rules.order).alias("b"))
    return found.select("tuple_id", F.col("b.r.label").alias("pred"), F.col("b.r.conf").alias("conf"), F.col("b.r.pattern").alias("pattern"))


def score(tuples: DataFrame, rules: DataFrame | Ranked, default: int, fallback: DataFrame | None = None, policy: str = "confidence", m: int = 2, keep: tuple[str, ...] = ()) -> DataFrame:
    """Every tuple with predicted class, confidence, pattern and origin (rule, weak, default), and the columns in ``keep``."""
    found = best(tuples, rules, policy, m).withColumn("origin", F.lit("rule"))
    if fallback is not None:
        rest = tuples.join(found, "tuple_id", "left_anti")
        found = found.unionByName(best(rest, fallback, policy, m).withColumn("origin", F.lit("weak")))
    out = tuples.select("tuple_id", "cls", *keep).join(found, "tuple_id", "left")
    return out.withColumns({"pred": F.coalesce("pred", F.lit(default)), "origin": F.coalesce("origin", F.lit("default"))})


def merged(tuples: DataFrame) -> DataFrame:
    """Equal tuples of a class as one with an id of its own and a ``weight``, written: for counts of what is scored."""
    return written(terms.weighted(tuples).withColumn("tuple_id", F.monotonically_increasing_id()), "merged")


def errors(scored: DataFrame, pred: Column) -> DataFrame:
    """One row, ``tuples, errors``, of rows (cls, weight) by what is predicted for them."""
    total = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long")
    return scored.agg(total(F.col("weight")).alias("tuples"), total(F.when(pred != F.col("cls"), F.col("weight"))).alias("errors"))


def coverage(scored: DataFrame) -> DataFrame:
    """One row: tuples, covered by good rules, hits among covered and others, errors, accuracy."""
    hit, rule = F.col("pred") == F.col("cls"), F.col("origin") == "rule"
    n = lambda c: F.count(F.when(c, 1))
    out = scored.agg(F.count(F.lit(1)).alias("tuples"), n(rule).alias("covered"), n(rule & hit).alias("covered_hits"), n(~rule & hit).alias("other_hits"), n(~hit).alias("errors"))
    return out.withColumn("accuracy", F.round(1 - F.col("errors") / F.nullif("tuples", F.lit(0)), 6))


def confusion(scored: DataFrame) -> DataFrame:
    return scored.groupBy("cls", "pred").agg(F.count(F.lit(1)).alias("n"))


def improvement(accuracy, base):
    return F.round((accuracy - base) / base, 6)


def quantile_chart(scored: DataFrame, buckets: int = 10) -> DataFrame:
    """Covered tuples in bands of confidence of about equal size; equal confidences share a band.

    Works on one row per distinct confidence: few, whatever the number of tuples.
    """
    total = scored.count()
    hit = F.count(F.when(F.col("pred") == F.col("cls"), 1))
    by = scored.filter("origin = 'rule'").groupBy("conf").agg(F.count(F.lit(1)).alias("n"), hit.alias("hits"))
    before = F.coalesce(F.sum("n").over(Window.orderBy(F.desc("conf")).rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    banded = by.withColumn("covered", F.sum("n").over(Window.partitionBy())).withColumn("band", F.floor(before * buckets / F.col("covered")).cast("int"))
    return _chart(banded, total, "band", F.desc("conf_lo"))


def ntile_chart(scored: DataFrame, buckets: int = 10) -> DataFrame:
    """Bands of exactly equal size, those of one tuple more first; rows are numbered over all tasks."""
    total = scored.count()
    rows = scored.filter("origin = 'rule'").select("tuple_id", "conf", (F.col("pred") == F.col("cls")).cast("int").alias("hits"), F.lit(1).alias("n"))
    rows = numbered(rows, [F.desc("conf"), "tuple_id"], "at")
    covered = rows.count()
    size, more = divmod(covered, buckets)
    long = more * (size + 1)
    place = F.col("at") - 1
    band = F.when(place < long, F.floor(place / (size + 1))).otherwise(more + F.floor((place - long) / max(size, 1))) + 1
    return _chart(rows.withColumns({"band": band, "covered": F.lit(covered)}), total, "band", F.col("band"))


def approximate_chart(scored: DataFrame, buckets: int = 10, accuracy: int = 10_000) -> DataFrame:
    """Bands between approximate percentiles of the confidence: one sketch, no order of rows."""
    held = scored.filter("origin = 'rule'")
    marks = held.agg(F.percentile_approx("conf", [1 - k / buckets for k in range(1, buckets)], accuracy)).first()[0] or []
    return fixed_chart(scored, sorted(set(marks), reverse=True))


def fixed_chart(scored: DataFrame, cuts: list[float]) -> DataFrame:
    """Bands between given confidences, lower end included."""
    total = scored.count()
    hit = F.count(F.when(F.col("pred") == F.col("cls"), 1))
    by = scored.filter("origin = 'rule'").groupBy("conf").agg(F.count(F.lit(1)).alias("n"), hit.alias("hits"))
    band = sum((F.when(F.col("conf") < c, 1).otherwise(0) for c in cuts), F.lit(0))
    return _chart(by.withColumn("covered", F.sum("n").over(Window.partitionBy())).withColumn("band", band), total, "band", F.desc("conf_lo"))


def _chart(rows: DataFrame, total: int, band: str, order) -> DataFrame:
    out = rows.groupBy(band).agg(F.min("conf").alias("conf_lo"), F.max("conf").alias("conf_hi"), F.sum("n").cast("long").alias("size"), F.sum("hits").cast("long").alias("hits"), F.max("covered").alias("covered"))
    out = out.withColumn("rank", F.row_number().over(Window.orderBy(order)))
    share = lambda a, b: F.round(100 * a / b, 4)
    return out.select("rank", "conf_lo", "conf_hi", "size", "hits", share(F.col("hits"), F.col("size")).alias("accuracy"), share(F.col("size"), F.lit(total)).alias("pct_pop"), share(F.col("size"), F.col("covered")).alias("pct_covered"))


def leaf_chart(scored: DataFrame) -> DataFrame:
    """A band per leaf confidence, for trees (all tuples are covered)."""
    total = scored.count()
    hit = F.count(F.when(F.col("pred") == F.col("cls"), 1))
    by = scored.groupBy("leaf").agg(F.first("conf").alias("conf"), F.count(F.lit(1)).alias("n"), hit.alias("hits")).withColumn("covered", F.lit(total))
    return _chart(by, total, "leaf", F.struct((-F.col("conf_lo")).alias("c"), F.col("leaf")))


def cumulative(chart: DataFrame) -> DataFrame:
    """Running sizes, hits, accuracy of the best j bands (pooled, and the plain mean of bands)."""
    w = Window.orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    out = chart.select("rank", F.sum("size").over(w).alias("cum_size"), F.sum("hits").over(w).alias("cum_hits"), F.round(F.avg("accuracy").over(w), 4).alias("plain_accuracy"))
    return out.withColumn("pooled_accuracy", F.round(100 * F.col("cum_hits") / F.col("cum_size"), 4))

"""Gain-ratio decision tree: multiway splits on one attribute at a time, pessimistic pruning.

A tree is a table: ``node, parent, depth, attr, value`` (the test that leads to the node; null at the root),
a counter per class, ``n, errors, label`` and ``split``, the attribute that the node is split by (null: a
leaf). A node's number is a hash of its parent, attribute and value, so a row finds its child without a
lookup and any value may be part of a test. Each depth is one aggregation over the rows of open nodes;
tables of nodes are broadcast up to a counted size and joined by shuffle beyond it, never collected.

Defined results: a missing value is a value of its own; a value that the tree does not know stops at the
node above; of attributes with equal ratio and gain the first in name splits, of equal classes the first is
the label; repeated tuples count each; an empty relation gives a root of no rows; attributes may have any
name but ``tuple_id`` and ``cls``.
"""

from __future__ import annotations

import math
from statistics import NormalDist

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import measures
from ..sources.tables import discard, side, written
from . import classify, terms

ROOT = 0
DIGITS = 9
#: What a leaf may be estimated worse than the subtree that it replaces.
SLACK = 0.1


def split_scores(counted: DataFrame, m: int, min_rows: int = 2) -> DataFrame:
    """``node, attr, gain, split_info, ratio, branches`` from ``node, attr, value, n_0..``."""
    ns = [F.col(c) for c in terms.class_columns(m)]
    rows = counted.withColumn("n", measures.support(ns)).withColumn("h", measures._information(ns) / math.log(2) * F.col("n"))
    sums = [F.sum(c).alias(c) for c in terms.class_columns(m)]
    by = rows.groupBy("node", "attr").agg(*sums, F.sum("n").alias("total"), F.sum("h").alias("within"), F.sum(F.col("n") * F.log2("n")).alias("nlog"), F.count(F.when(F.col("n") >= min_rows, 1)).alias("large"), F.count(F.lit(1)).alias("branches"))
    gain = measures._information(ns) / math.log(2) - F.col("within") / F.col("total")
    info = F.log2("total") - F.col("nlog") / F.col("total")
    by = by.withColumns({"gain": F.round(gain, DIGITS) + 0.0, "split_info": F.round(info, DIGITS) + 0.0})  # no zero below zero
    return by.select("node", "attr", "gain", "split_info", F.round(F.try_divide("gain", "split_info"), DIGITS).alias("ratio"), "branches", "large")


def choose(scores: DataFrame) -> DataFrame:
    """``node, split``: the best ratio among the attributes of at least average gain that split the node at all."""
    able = scores.filter("large >= 2 and gain > 0 and split_info > 0")
    able = able.withColumn("mean", F.avg("gain").over(Window.partitionBy("node"))).filter(F.col("gain") >= F.col("mean") - 1e-9)  # a row per attribute of the node
    return able.groupBy("node").agg(F.min_by("attr", F.struct(-F.col("ratio"), -F.col("gain"), F.col("attr"))).alias("split"))


def placed(rows: DataFrame, attributes: list[str]) -> DataFrame:
    """``tuple_id, cls, v0.., node``: every row at the root, its attributes by place."""
    return rows.select("tuple_id", "cls", *[F.coalesce(F.col(f"`{a}`").cast("string"), F.lit(terms.MISSING)).alias(f"v{i}") for i, a in enumerate(attributes)], F.lit(ROOT).cast("long").alias("node"))


def merged(rows: DataFrame) -> DataFrame:
    """Equal placed rows of a class as one row with a ``weight`` instead of an id: counters do not change."""
    return rows.groupBy(*[c for c in rows.columns if c != "tuple_id"]).agg(F.count(F.lit(1)).alias("weight"))


def counted_tests(rows: DataFrame, attributes: list[str], m: int) -> DataFrame:
    """``node, attr, value, n_0..`` of the rows, or merged rows, where they stand."""
    weight = ["weight"] if "weight" in rows.columns else []
    tests = F.array(*[F.struct(F.lit(a).alias("attr"), F.col(f"v{i}").alias("value")) for i, a in enumerate(attributes)])
    return rows.select("node", "cls", *weight, F.inline(tests)).groupBy("node", "attr", "value").agg(*terms.counters(m, *weight))


def child(node: Column, attr: Column, value: Column) -> Column:
    return F.xxhash64(node, attr, value)


def step(rows: DataFrame, chosen: DataFrame, attributes: list[str]) -> DataFrame:
    """Rows of split nodes at the child of their value; the others go."""
    values = F.array(*[F.col(f"v{i}") for i in range(len(attributes))])
    own = F.element_at(values, F.array_position(F.array(*[F.lit(a) for a in attributes]), F.col("split")).cast("int"))
    return rows.join(side(chosen), "node").withColumn("node", child(F.col("node"), F.col("split"), own)).drop("split")


def _described(nodes: DataFrame, m: int) -> DataFrame:
    ns = [F.col(c) for c in terms.class_columns(m)]
    return nodes.withColumns({"n": measures.support(ns), "errors": measures.support(ns) - F.greatest(*ns) if m > 1 else F.lit(0).cast("long"), "label": measures.label(ns)})


def grow(train: DataFrame, attributes: list[str], m: int, min_rows: int = 2, max_depth: int | None = None, merge: bool = False) -> DataFrame:
    """The tree of ``train`` (tuple_id, attributes, ordinal cls). Grows until no node splits; ``max_depth`` ends it earlier.

    With ``merge`` equal rows of a class are counted once with their weight: one shuffle of the rows before the first depth.
    """
    columns = terms.class_columns(m)
    rows = placed(train, attributes)
    rows = written(merged(rows), "tree_rows") if merge else rows
    root = rows.agg(*[F.coalesce(c, F.lit(0).cast("long")).alias(n) for c, n in zip(terms.counters(m, "weight" if merge else None), columns)])
    level = root.select(F.lit(ROOT).cast("long").alias("node"), F.lit(None).cast("long").alias("parent"), F.lit(None).cast("string").alias("attr"), F.lit(None).cast("string").alias("value"), *columns)
    level = written(_described(level, m), "tree_level")
    scratch, found, depth = [level], None, 0
    while True:
        chosen = None
        if max_depth is None or depth < max_depth:
            counted = written(counted_tests(rows, attributes, m), "tree_counts")
            chosen = written(choose(split_scores(counted, m, min_rows)), "tree_splits")
            scratch.append(chosen)
            chosen = None if chosen.isEmpty() else side(chosen)
        own = level.join(chosen, "node", "left") if chosen is not None else level.withColumn("split", F.lit(None).cast("string"))
        own = own.withColumn("depth", F.lit(depth))
        found = own if found is None else found.unionByName(own)
        if chosen is None:
            break
        # a row per test of a split node
        children = counted.join(chosen, "node").filter(F.col("attr") == F.col("split"))
        level = written(_described(children.select(child(F.col("node"), F.col("attr"), F.col("value")).alias("node"), F.col("node").alias("parent"), "attr", "value", *columns), m), "tree_level")
        open_ = level.filter((F.col("errors") > 0) & (F.col("n") >= 2 * min_rows)).select("node")
        before, rows = rows, written(step(rows, chosen, attributes).join(side(open_), "node", "left_semi"), "tree_rows")
        discard(before, counted)
        scratch.append(level)
        depth += 1
    out = written(found, "tree")
    discard(*scratch, rows)
    return out


def upper_errors(errors: Column, n: Column, cf: float = 0.25) -> Column:
    """Pessimistic number of errors: upper end of the binomial interval at level ``cf``."""
    z = NormalDist().inv_cdf(1 - cf)
    f = errors / n
    some = n * (f + z * z / (2 * n) + z * F.sqrt(F.greatest(F.lit(0.0), f / n - f * f / n + z * z / (4 * n * n)))) / (1 + z * z / n)
    return F.when(n == 0, F.lit(0.0)).when(errors == 0, n * (1 - F.pow(F.lit(cf), 1 / n))).otherwise(some)


def prune(nodes: DataFrame, cf: float = 0.25) -> DataFrame:
    """The tree with subtrees that are not estimated better than a leaf replaced by one: up the depths to settle, down to keep what is reached."""
    depth = nodes.agg(F.max("depth")).first()[0]
    own = upper_errors(F.col("errors"), F.col("n"), cf)
    below, settled = None, []
    for d in range(depth, -1, -1):
        level = nodes.filter(F.col("depth") == d).withColumn("own", own)
        level = level.join(side(below), F.col("node") == F.col("above"), "left").drop("above") if below is not None else level.withColumn("below", F.lit(None).cast("double"))
        leaf = F.col("split").isNull() | (F.col("own") <= F.col("below") + SLACK)
        level = written(level.withColumns({"split": F.when(~leaf, F.col("split")), "estimate": F.when(leaf, F.col("own")).otherwise(F.col("below"))}).drop("own", "below"), "tree_settled")
        settled.append(level)
        below = level.groupBy(F.col("parent").alias("above")).agg(F.sum("estimate").alias("below"))
    out = reached = settled[-1]
    for level in settled[-2::-1]:
        inner = reached.filter("split is not null").select(F.col("node").alias("parent"))
        reached = level.join(side(inner), "parent", "left_semi").select(*out.columns)
        out = out.unionByName(reached)
    out = written(out.select(*nodes.columns), "tree")
    discard(*settled)
    return out


def predict(rows: DataFrame, nodes: DataFrame, attributes: list[str]) -> DataFrame:
    """``tuple_id, cls, leaf, pred, conf``: values that the tree does not know stop at the node above. A join per depth."""
    return ended(placed(rows, attributes), nodes, attributes).select("tuple_id", "cls", "end.*")


def tested(rows: DataFrame, nodes: DataFrame, attributes: list[str]) -> DataFrame:
    """One row, ``tuples, errors``, of placed rows that are merged."""
    return classify.errors(ended(rows, nodes, attributes), F.col("end.pred"))


def ended(rows: DataFrame, nodes: DataFrame, attributes: list[str]) -> DataFrame:
    """Placed ``rows`` with the node where each ends, its class and confidence as ``end``."""
    depth = nodes.agg(F.max("depth")).first()[0]
    values = F.array(*[F.col(f"v{i}") for i in range(len(attributes))])
    names = F.array(*[F.lit(a) for a in attributes])
    most = F.greatest(*[F.col(c) for c in nodes.columns if c.startswith("n_")]) if sum(c.startswith("n_") for c in nodes.columns) > 1 else F.col("n")
    known = nodes.select(F.col("node").alias("at"), "split", "depth", F.struct(F.col("node").alias("leaf"), F.col("label").alias("pred"), F.when(F.col("n") > 0, F.round(most / F.col("n"), DIGITS)).otherwise(0.0).alias("conf")).alias("end"))
    at = rows.withColumn("end", F.lit(None).cast("struct<leaf:bigint,pred:int,conf:double>"))
    for d in range(depth + 1):
        level = side(known.filter(F.col("depth") == d).select("at", "split", F.col("end").alias("here")))
        met = at.join(level, F.col("node") == F.col("at"), "left")
        own = F.element_at(values, F.array_position(names, F.col("split")).cast("int"))
        # a row that found no node here has ended above; one at a leaf waits at no node
        at = met.withColumns({"end": F.coalesce("here", "end"), "node": F.when(F.col("split").isNotNull(), child(F.col("node"), F.col("split"), own))}).drop("at", "split", "here")
    return at

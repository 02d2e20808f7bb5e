"""Connected components of links by alternating large-star and small-star rounds.

Links are pairs of long ids. In a round every node first points its larger neighbours at the least
of its neighbourhood, then its smaller ones; links shrink to stars around the least node of each
component. Minima are combined before the shuffle and joins run on exchanged sides that adaptive
execution may split, so a node with very many links does not land in one task. Each round is written
to the shared folder: nothing is collected but a count and a checksum. A graph of no more than
``TASK_LINKS`` links is settled by one task, which holds them as two arrays.
"""

from __future__ import annotations

import pyarrow as pa
import numpy as np
from collections.abc import Iterator
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialise

MAX_ROUNDS = 60
#: Links that one task settles by itself (two longs each).
TASK_LINKS = 500_000
SALTS = 8


def local_forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Links of a task as stars: each node but the least of its component, and that least node."""
    nodes, flat = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = flat[: len(a)], flat[len(a) :]
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[u], root[v])
        new = root.copy()
        np.minimum.at(new, root[u], low)
        np.minimum.at(new, root[v], low)
        new = np.minimum(new, new[new])
        new = new[new]
        if (new == root).all():
            break
        root = new
    own = np.flatnonzero(root != np.arange(len(nodes)))
    return nodes[own], nodes[root[own]]


def _forests(links: DataFrame) -> DataFrame:
    """Shrink the links that each task holds to stars; batches are bounded, so is the memory."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            a, b = local_forest(batch.column(0).to_numpy(), batch.column(1).to_numpy())
            yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    return links.select("a", "b").mapInArrow(run, "a long, b long")


def _joined(rows: DataFrame, least: DataFrame, key: str, how: str) -> DataFrame:
    """Join with the one row that ``least`` has for a key, dealt by a salt as well: a key of very many rows is split."""
    salts = F.array(*[F.lit(i) for i in range(SALTS)])
    dealt = rows.withColumn("_salt", F.pmod(F.xxhash64(*rows.columns), F.lit(SALTS)).cast("int"))
    return dealt.join(least.withColumn("_salt", F.explode(salts)), [key, "_salt"], how).drop("_salt")


def _large_star(links: DataFrame) -> DataFrame:
    both = links.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(links.select(F.col("b").alias("u"), F.col("a").alias("v")))
    least = both.groupBy("u").agg(F.min("v").alias("m")).filter("m < u")  # a node that is least itself keeps its links
    moved = _joined(both.filter("v > u"), least, "u", "left").select(F.col("v").alias("a"), F.coalesce("m", "u").alias("b"))
    return moved.distinct()


def _small_star(links: DataFrame) -> DataFrame:
    least = links.groupBy("a").agg(F.min("b").alias("m"))
    moved = _joined(links, least, "a", "inner").filter("b > m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def components(links: DataFrame) -> DataFrame:
    """``node, root`` for every node of the links (columns a, b) but the roots themselves.

    The root is the least id of the component. No links give no rows; a link of a node with itself
    is ignored; nulls are not links.
    """
    links = links.filter("a is not null and b is not null and a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
    links = materialise(_forests(links).distinct(), "links")
    if links.count() <= TASK_LINKS:

        def settle(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [(batch.column(0).to_numpy(), batch.column(1).to_numpy()) for batch in batches]  # at most TASK_LINKS
            if held:
                a, b = local_forest(*(np.concatenate(side) for side in zip(*held)))
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["node", "root"])

        out = materialise(links.select("a", "b").coalesce(1).mapInArrow(settle, "node long, root long"), "components")
        discard(links)
        return out
    before = None
    for _ in range(MAX_ROUNDS):
        n, total = links.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if not n or (n, total) == before:
            break
        before = (n, total)
        last, links = links, materialise(_small_star(_large_star(links)), "links")
        discard(last)
    else:
        raise RuntimeError("components did not settle")
    return links.select(F.col("a").alias("node"), F.col("b").alias("root"))

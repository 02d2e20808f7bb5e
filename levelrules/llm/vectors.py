"""Near-duplicate vectors through a forest of random-projection trees.

Equal vectors are compared once. ``TREES`` trees split space by random directions; each node takes,
of a few directions and places near the middle, the cut with the fewest rows close to it, and rows
within ``SPILL`` of the cut go to both sides. The trees are fitted on at most ``SAMPLE`` vectors (the
smallest hashes); every vector is then routed through all of them and compared with the others of its
leaves in double precision. A pair that shares several leaves counts in the first one alone, so
counts need no list of pairs; links leave a task as stars. A leaf of more than ``BLOCK`` rows is dealt
out as pairs of blocks, each a group of its own.

Defined results: vectors that are null, zero, or hold null or non-finite components, and rows with a
null vec_id, link with nothing (component_id is their vec_id). Vectors of different lengths do not
link. Rows that repeat a vec_id get the result of their own vector; copies link with each other. An
empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from collections.abc import Iterator
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialise, small_batches
from .components import components, local_forest

THRESHOLD = 0.9
TREES = 4
SPILL = 0.03
LEAF = 400
SAMPLE = 20_000
LEAST_SAMPLE = 24
BLOCK = 1024
TRIES = 4
PLACES = np.linspace(0.3, 0.7, 17)
LEAVES_PER_TREE = 1 << 20


@dataclass
class Tree:
    """Inner nodes as (direction, cut, left, right); a child below zero is leaf ``-child - 1``."""

    nodes: list = field(default_factory=list)
    leaves: int = 0

    def grow(self, x: np.ndarray, rng: np.random.Generator, most: int) -> int:
        if len(x) > most:
            best = None
            for _ in range(TRIES):
                direction = rng.standard_normal(x.shape[1])
                direction /= np.linalg.norm(direction)
                p = np.sort(x @ direction)
                cuts = np.quantile(p, PLACES)
                near = np.searchsorted(p, cuts + SPILL, "right") - np.searchsorted(p, cuts - SPILL, "left")
                if best is None or near.min() < best[0]:
                    best = (near.min(), direction, cuts[near.argmin()])
            _, direction, cut = best
            p = x @ direction
            left, right = p <= cut + SPILL, p >= cut - SPILL
            if max(left.sum(), right.sum()) < 0.9 * len(x):
                at = len(self.nodes)
                self.nodes.append(None)
                self.nodes[at] = (direction, cut, self.grow(x[left], rng, most), self.grow(x[right], rng, most))
                return at
        self.leaves += 1
        return -self.leaves

    def route(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(row, leaf) of every leaf that each row reaches."""
        rows, leaves = [], []
        stack = [(0 if self.nodes else -1, np.arange(len(x)))]
        while stack:
            node, own = stack.pop()
            if not len(own):
                continue
            if node < 0:
                rows.append(own)
                leaves.append(np.full(len(own), -node - 1))
                continue
            direction, cut, left, right = self.nodes[node]
            p = x[own] @ direction
            stack += [(left, own[p <= cut + SPILL]), (right, own[p >= cut - SPILL])]
        if not rows:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        return np.concatenate(rows), np.concatenate(leaves)


def _matrix(column: pa.Array, width: int) -> np.ndarray:
    """Unit rows in double precision, shorter vectors filled with zeros."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    ends = np.asarray(column.offsets).astype(np.int64)
    sizes = np.diff(ends)
    flat = column.flatten().to_numpy().astype(np.float64)
    if (sizes == width).all():
        x = flat.reshape(-1, width)
    else:
        x = np.zeros((len(sizes), width))
        of = np.repeat(np.arange(len(sizes)), sizes)
        x[of, np.arange(len(flat)) - np.repeat(ends[:-1] - ends[0], sizes)] = flat
    x = x / np.abs(x).max(axis=1, keepdims=True)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _routes(forest: list[Tree], x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(row, leaf) over all trees by row; leaves are numbered across trees in order."""
    rows, leaves = zip(*(t.route(x) for t in forest))
    row = np.concatenate(rows)
    leaf = np.concatenate([l + n * LEAVES_PER_TREE for n, l in enumerate(leaves)])
    order = np.lexsort([leaf, row])
    return row[order], leaf[order]


def fit(vectors: DataFrame, width: int, total: int, trees: int = TREES, seed: int = 11) -> list[Tree]:
    """A forest from at most ``SAMPLE`` rows of ``vectors`` (column v)."""
    rows = vectors.orderBy(F.xxhash64("v"), "v").limit(SAMPLE).select("v").toArrow().column("v").combine_chunks()
    x = _matrix(rows, width)
    most = max(LEAST_SAMPLE, int(LEAF * len(x) / max(1, total)))
    forest = []
    for n in range(trees):
        tree = Tree()
        tree.grow(x, np.random.default_rng([seed, n]), most)
        forest.append(tree)
    return forest


def _compare(table: pa.Table, width: int, threshold: float) -> pa.Table:
    """Links of one leaf, or of two blocks of a leaf, that no earlier leaf has: counts and stars."""
    x = _matrix(table.column("v"), width)
    block, node = table.column("block").to_numpy(), table.column("node").to_numpy()
    size, copies = table.column("size").to_numpy(), table.column("copies").to_numpy()
    leaf, i, j = table.column("leaf")[0].as_py(), table.column("i")[0].as_py(), table.column("j")[0].as_py()
    a, b = np.flatnonzero(block == i), np.flatnonzero(block == j)
    linked = (x[a] @ x[b].T >= threshold) & (size[a][:, None] == size[b])
    if i == j:
        np.fill_diagonal(linked, False)
    if linked.any():
        routes = table.column("leaves").combine_chunks()
        of = np.repeat(np.arange(len(x)), np.diff(np.asarray(routes.offsets)))
        ids = routes.flatten().to_numpy()
        earlier = ids < leaf
        names, column = np.unique(ids[earlier], return_inverse=True)
        there = np.zeros((len(x), len(names)), np.float32)
        there[of[earlier], column] = 1
        linked &= ~(there[a] @ there[b].T > 0)
    counts = np.zeros(len(x), np.int64)
    counts[a] += linked @ copies[b]
    if i != j:
        counts[b] += linked.T @ copies[a]
    p, q = np.nonzero(linked)
    other, root = local_forest(node[a[p]], node[b[q]]) if len(p) else (node[:0], node[:0])
    own = np.flatnonzero(counts)
    return pa.table({"node": np.concatenate([node[own], other]), "links": np.concatenate([counts[own], np.zeros(len(other), np.int64)]), "root": pa.array(np.concatenate([node[own], root]))})


def links(distinct: DataFrame, width: int, total: int, threshold: float = THRESHOLD, trees: int = TREES) -> DataFrame:
    """``node, links, root``: partial counts of links (weighted by copies) and stars (root <> node)."""
    spark = distinct.sparkSession
    forest = spark.sparkContext.broadcast(fit(distinct, width, total, trees))  # at most SAMPLE / LEAST_SAMPLE splits a tree, and spill

    def sizes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            _, leaf = _routes(forest.value, _matrix(batch.column("v"), width))
            names, n = np.unique(leaf, return_counts=True)
            yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(n)], ["leaf", "n"])

    # a row per leaf that needs blocks: no more than the forest has leaves
    large = {r["leaf"]: r["n"] for r in distinct.select("v").mapInArrow(sizes, "leaf long, n long").groupBy("leaf").agg(F.sum("n").alias("n")).filter(F.col("n") > BLOCK).collect()}
    blocks = {leaf: -(-n // BLOCK) for leaf, n in large.items()}

    def deal(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            row, leaf = _routes(forest.value, _matrix(batch.column("v"), width))
            ends = np.searchsorted(row, np.arange(len(batch) + 1))
            routes = pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(leaf))
            many = np.array([blocks.get(l, 1) for l in leaf.tolist()], np.int64)
            node = batch.column("node").to_numpy()
            block = (node[row] * 0x9E3779B1 >> 7) % many
            again = np.repeat(np.arange(len(row)), many)
            other = np.arange(len(again)) - np.repeat(np.cumsum(many) - many, many)
            low, high = np.minimum(block[again], other), np.maximum(block[again], other)
            out = batch.take(pa.array(row[again]))
            sizes = np.diff(np.asarray(batch.column("v").offsets))[row[again]].astype(np.int64)
            yield pa.RecordBatch.from_arrays(
                [pa.array(leaf[again]), pa.array(low), pa.array(high), pa.array(block[again]), out.column("node"), out.column("copies"), pa.array(sizes), out.column("v"), routes.take(pa.array(row[again]))],
                ["leaf", "i", "j", "block", "node", "copies", "size", "v", "leaves"],
            )

    dealt = distinct.select("node", "copies", "v").mapInArrow(deal, "leaf long, i long, j long, block long, node long, copies long, size long, v array<float>, leaves array<long>")
    return dealt.groupBy("leaf", "i", "j").applyInArrow(lambda table: _compare(table, width, threshold), "node long, links long, root long")


def near_duplicates(embeddings: DataFrame, threshold: float = THRESHOLD, trees: int = TREES) -> DataFrame:
    """``vec_id, n_links, component_id, kept`` for every row."""
    spark = embeddings.sparkSession
    small_batches(spark)
    v = F.transform(F.col("embedding").cast("array<float>"), lambda e: F.when(e == 0, F.lit(0.0)).otherwise(e).cast("float"))
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), v.alias("v"))
    sound = F.forall("v", lambda e: e.isNotNull() & ~F.isnan(e) & (F.abs(e) < F.lit(float("inf")))) & F.exists("v", lambda e: e != 0)
    ok = F.coalesce(F.col("vec_id").isNotNull() & sound, F.lit(False))
    good = rows.filter(ok)
    distinct = good.groupBy("v").agg(F.min("vec_id").alias("least"), F.count(F.lit(1)).alias("copies")).withColumn("node", F.monotonically_increasing_id())
    distinct = materialise(distinct, "vectors")
    width, total = distinct.agg(F.max(F.size("v")), F.count(F.lit(1))).first()
    lone = rows.filter(~ok).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.col("vec_id").isNotNull().alias("kept"))
    if not total:
        return lone
    found = materialise(links(distinct, width, total, threshold, trees), "vector_links")
    counts = found.groupBy("node").agg(F.sum("links").alias("links"))
    roots = components(found.filter("node <> root").select(F.col("node").alias("a"), F.col("root").alias("b")))
    placed = distinct.join(roots, "node", "left").join(counts, "node", "left")
    placed = materialise(placed.select("v", "least", F.coalesce("root", "node").alias("root"), (F.coalesce("links", F.lit(0)) + F.col("copies") - 1).alias("n_links")), "placed_vectors")
    first = placed.groupBy("root").agg(F.min("least").alias("component_id"))
    named = materialise(placed.join(first, "root").select("v", "n_links", "component_id"), "named_vectors")
    linked = good.join(named, "v").select("vec_id", "n_links", "component_id", (F.col("vec_id") == F.col("component_id")).alias("kept"))
    return linked.unionByName(lone)

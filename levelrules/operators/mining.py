"""Level-wise search for classification rules.

Level k counts the patterns of k terms that occur and whose sub-patterns are all alive, then in turn:
cuts those below the support, harvests the confident ones (which grow no further), cuts those whose
optimistic specialisation stays below the confidence, and cuts refinements that a term hardly changes.
The loop ends when fewer than two patterns are alive. Each level is one scan of the tokenised tuples,
from which terms that no candidate holds and tuples that are too short have gone; its table is written in
the shared folder, so lineage never spans more than one level and a lost executor repeats one level at
most. Tables of a run below a given path are read again when the run is repeated there.

Defined results: see ``terms`` for nulls and names; an empty relation has no rules; a relation of one class
has counters of one column and no entropy to speak of, so it is refused; repeated tuples count each; among
equal supports tokens follow attribute and value, so results do not depend on the order of rows.
"""

from __future__ import annotations

import itertools
import math
import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass, replace

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import measures
from ..sources.tables import BROADCAST_ROWS, discard, exists, side, written
from . import blocks, terms

#: Candidate patterns that are broadcast; more are joined by shuffle.
BROADCAST_PATTERNS = 200_000


@dataclass(frozen=True)
class Options:
    min_supp: float = 0.005  # below 1: a share of the tuples
    min_conf: float = 0.75
    min_dep_ratio: float = 1.0  # 1: the dependency cut is off
    kind: str | Callable[[list[Column]], Column] = "entropy"  # or majority, entropy_nats, a function of the counters
    use_cub: bool = True
    stop_at_confident: bool = True
    equivalence: str = "off"  # off, rarer, literal
    retire_scope: str = "all"  # all, frontier
    dependency: str = "support"  # support, distribution
    max_gap: float = 0.01  # for dependency by distribution
    max_len: int | None = None  # a guard; without it the loop runs until nothing is alive
    counting: str = "auto"  # auto, blocks, frontier, anchor, explode, bitmap, trie
    weighted: bool = True
    direction: str = "desc"  # of the supports that number the tokens


@dataclass
class Result:
    dictionary: DataFrame
    rules: DataFrame  # pattern, len, n_0.., supp, conf, label
    weak: DataFrame  # frequent, not confident
    dependencies: DataFrame  # level, pattern, term, fwd, bwd, equivalent
    log: list[dict]
    min_supp: int
    m: int


def _ns(m: int, prefix: str = "") -> list[Column]:
    return [F.col(prefix + c) for c in terms.class_columns(m)]


def candidates(alive: DataFrame, k: int) -> DataFrame:
    """Patterns of k >= 3 tokens all of whose sub-patterns are alive: joined on all but the last token."""
    left = alive.select(F.slice("pattern", 1, k - 2).alias("head"), F.element_at("pattern", -1).alias("a"))
    right = left.select("head", F.col("a").alias("b"))
    grown = left.join(right, "head").filter("a < b").select(F.concat("head", F.array("a", "b")).alias("pattern"))
    return all_parts_alive(grown, alive, k)


def leave_one_out(pattern: Column, place: Column) -> Column:
    return F.filter(pattern, lambda x, i: i != place)


def all_parts_alive(patterns: DataFrame, alive: DataFrame, k: int) -> DataFrame:
    """Keeps patterns whose k sub-patterns of k - 1 tokens are all alive."""
    parts = patterns.select("pattern", F.posexplode("pattern").alias("i", "t"))
    parts = parts.select("pattern", leave_one_out(F.col("pattern"), F.col("i")).alias("part"))
    found = parts.join(alive.select(F.col("pattern").alias("part")), "part", "left_semi").groupBy("pattern").agg(F.count(F.lit(1)).alias("n"))
    return found.filter(F.col("n") == k).select("pattern")


def _pairs(tokens: Column) -> Column:
    """All pairs of an ascending array."""
    return F.flatten(F.transform(tokens, lambda a, i: F.transform(F.slice(tokens, i + 2, F.size(tokens)), lambda b: F.struct(a.alias("a"), b.alias("b")))))


def count_pairs(tuples: DataFrame, m: int) -> DataFrame:
    """Counters of all pairs of tokens that occur together."""
    rows = tuples.select("cls", "weight", F.explode(_pairs(F.col("tokens"))).alias("p"))
    counted = rows.groupBy("p.a", "p.b").agg(*terms.counters(m, "weight"))
    return counted.select(F.array("a", "b").alias("pattern"), *terms.class_columns(m))


def count_anchored(tuples: DataFrame, patterns: DataFrame, m: int, k: int) -> DataFrame:
    """Counters of given patterns: tuples meet a pattern by its last two tokens, then the others are tested."""
    rows = tuples.select("tokens", "cls", "weight", F.explode(_pairs(F.col("tokens"))).alias("p")).select("tokens", "cls", "weight", "p.a", "p.b")
    keyed = patterns.select("pattern", F.element_at("pattern", -2).alias("a"), F.element_at("pattern", -1).alias("b"), F.slice("pattern", 1, k - 2).alias("rest"))
    met = rows.join(side(keyed, BROADCAST_PATTERNS), ["a", "b"]).filter(F.size(F.array_except("rest", "tokens")) == 0)
    return met.groupBy("pattern").agg(*terms.counters(m, "weight"))


def first_frontier(tuples: DataFrame, alive: DataFrame) -> DataFrame:
    """``pattern, rest, cls, weight``: the alive pairs of each tuple, with the tokens behind them."""
    rows = tuples.select("tokens", "cls", "weight", F.explode(_pairs(F.col("tokens"))).alias("p"))
    rows = rows.select(F.array("p.a", "p.b").alias("pattern"), F.expr("slice(tokens, array_position(tokens, p.b) + 1, size(tokens))").alias("rest"), "cls", "weight")
    return rows.join(side(alive.select("pattern"), BROADCAST_PATTERNS), "pattern", "left_semi")


def extended(front: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    """The next frontier: each pattern that a tuple holds, grown by one of the tuple's later tokens into a wanted one."""
    grown = patterns.select(F.slice("pattern", 1, k - 1).alias("head"), F.element_at("pattern", -1).alias("last"))
    met = front.filter(F.size("rest") > 0).join(side(grown, BROADCAST_PATTERNS), F.col("pattern") == F.col("head")).filter(F.array_contains("rest", F.col("last")))
    rest = F.expr("slice(rest, array_position(rest, last) + 1, size(rest))")
    return met.select(F.concat("pattern", F.array("last")).alias("pattern"), rest.alias("rest"), "cls", "weight")


def count_trie(tuples: DataFrame, patterns: DataFrame, m: int, k: int) -> DataFrame:
    """Counters by walking each tuple through a tree of the patterns, in Arrow batches; too many patterns are counted by anchors."""
    if patterns.count() > BROADCAST_PATTERNS:
        return count_anchored(tuples, patterns, m, k)
    listed = [row["pattern"] for row in patterns.collect()]  # at most BROADCAST_PATTERNS
    tree: dict = {}
    for i, pattern in enumerate(listed):
        node = tree
        for token in pattern[:-1]:
            node = node.setdefault(token, {})
        node[pattern[-1]] = i
    shared = tuples.sparkSession.sparkContext.broadcast((tree, len(listed)))
    columns = terms.class_columns(m)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tree, n = shared.value
        sums = np.zeros((n, m), np.int64)

        def walk(node, tokens, at, left, cls, weight):
            for j in range(at, len(tokens) - left + 1):
                child = node.get(tokens[j])
                if child is not None:
                    if left == 1:
                        sums[child, cls] += weight
                    else:
                        walk(child, tokens, j + 1, left - 1, cls, weight)

        for batch in batches:
            for tokens, cls, weight in zip(*(batch.column(c).to_pylist() for c in ("tokens", "cls", "weight"))):
                walk(tree, tokens, 0, k, cls, weight)
        met = np.flatnonzero(sums.any(axis=1))
        yield pa.RecordBatch.from_arrays([pa.array(met), *(pa.array(sums[met, c]) for c in range(m))], ["i", *columns])

    parts = tuples.select("tokens", "cls", "weight").mapInArrow(run, "i long, " + ", ".join(f"{c} long" for c in columns))
    names = tuples.sparkSession.createDataFrame(list(enumerate(listed)), "i long, pattern array<int>")
    return parts.groupBy("i").agg(*[F.sum(c).alias(c) for c in columns]).join(names, "i").drop("i")


def trimmed(tuples: DataFrame, patterns: DataFrame, k: int, size: int) -> DataFrame:
    """Tuples without tokens that no pattern holds; those with fewer than k go, equal ones become one. Tokens are below ``size``."""
    live = patterns.select(F.explode("pattern").alias("token")).distinct()
    if size <= BROADCAST_ROWS:
        flags = [False] * size
        for row in live.collect():  # at most BROADCAST_ROWS tokens
            flags[row["token"]] = True
        one = tuples.sparkSession.createDataFrame([(flags,)], "live array<boolean>")
        kept = tuples.crossJoin(F.broadcast(one)).withColumn("tokens", F.filter("tokens", lambda t: F.get(F.col("live"), t))).drop("live")
    else:
        rows = tuples.withColumn("row", F.monotonically_increasing_id()).select("row", "cls", "weight", F.explode("tokens").alias("token"))
        kept = rows.join(live, "token", "left_semi").groupBy("row").agg(F.first("cls").alias("cls"), F.first("weight").alias("weight"), F.array_sort(F.collect_list("token")).alias("tokens")).drop("row")  # tokens of one tuple
    return kept.filter(F.size("tokens") >= k).groupBy("tokens", "cls").agg(F.sum("weight").alias("weight"))


def count_exploded(tuples: DataFrame, patterns: DataFrame, m: int, k: int) -> DataFrame:
    """Counters by writing out all k-subsets of a tuple's tokens: for short tuples."""
    subsets = F.transform(F.col("tokens"), lambda t: F.array(t))
    for _ in range(k - 1):
        subsets = F.flatten(F.transform(subsets, lambda s: F.transform(F.filter("tokens", lambda t: t > F.element_at(s, -1)), lambda t: F.concat(s, F.array(t)))))
    rows = tuples.select("cls", "weight", F.explode(subsets).alias("pattern")).join(patterns, "pattern", "left_semi")
    return rows.groupBy("pattern").agg(*terms.counters(m, "weight"))


def count_bitmaps(index: DataFrame, patterns: DataFrame, m: int, k: int) -> DataFrame:
    """Counters by AND of the tokens' bitmaps and then a class's, block by block; a block that lacks one has none.

    Classes are not join keys of the patterns: their few bitmaps of a block meet what is left of it.
    """
    tokens = index.filter("token >= 0")
    wanted = patterns.select("pattern", F.explode("pattern").alias("token"))
    met = wanted.join(tokens, "token").groupBy("pattern", "block").agg(F.bitmap_and_agg("bits").alias("bits"), F.count(F.lit(1)).alias("n")).filter(F.col("n") == k).drop("n")
    classes = index.filter("token < 0").select("block", (-1 - F.col("token")).alias("cls"), F.col("bits").alias("own"))
    both = met.join(classes, "block").select("pattern", "block", "cls", F.explode(F.array("bits", "own")).alias("bits"))
    hits = both.groupBy("pattern", "block", "cls").agg(F.bitmap_count(F.bitmap_and_agg("bits")).alias("weight"))
    return hits.groupBy("pattern").agg(*terms.counters(m, "weight")).filter(" + ".join(terms.class_columns(m)) + " > 0")


def measured(counted: DataFrame, m: int, min_supp: int, kind) -> DataFrame:
    ns = _ns(m)
    out = counted.withColumn("supp", measures.support(ns)).withColumn("len", F.size("pattern"))
    return out.withColumns({"conf": measures.confidence(ns, kind), "bound": measures.conf_upper_bound(ns, min_supp, kind), "label": measures.label(ns)})


def dependencies(level: DataFrame, before: DataFrame, dictionary: DataFrame, m: int, options: Options) -> DataFrame:
    """``pattern, term, rest, fwd, bwd``: refinements by a term that the rest makes irrelevant."""
    parts = level.select("pattern", *[F.col(c).alias(f"p_{c}") for c in terms.class_columns(m)], F.col("supp").alias("both"), F.posexplode("pattern").alias("i", "term"))
    parts = parts.withColumn("rest", leave_one_out(F.col("pattern"), F.col("i")))
    rest = before.select(F.col("pattern").alias("rest"), F.col("supp").alias("rest_supp"), *terms.class_columns(m))
    single = dictionary.select(F.col("token").alias("term"), F.col("supp").alias("term_supp"))
    seen = parts.join(rest, "rest").join(side(single), "term")
    seen = seen.withColumns({"fwd": F.col("both") / F.col("rest_supp"), "bwd": F.col("both") / F.col("term_supp"), "gap": measures.tv_gap(_ns(m, "p_"), _ns(m))})
    test = F.col("fwd") > options.min_dep_ratio if options.dependency == "support" else F.col("gap") <= options.max_gap
    return seen.filter(test).select("pattern", "term", "rest", "fwd", "bwd", "gap")


def retired_terms(found: DataFrame, options: Options) -> DataFrame:
    """Terms that say the same as a pattern; by default only the rarest term of the two sides retires."""
    same = found.filter(F.col("bwd") > options.min_dep_ratio)
    if options.equivalence == "rarer":
        same = same.filter(F.col("term") == F.element_at("pattern", -1))
    return same.select("term").distinct()


def without(rules: DataFrame, retired: DataFrame) -> DataFrame:
    """Rules that mention none of the retired terms."""
    hit = rules.select("pattern", F.explode("pattern").alias("term")).join(side(retired), "term", "left_semi").select("pattern").distinct()
    return rules.join(hit, "pattern", "left_anti")


def threshold(min_supp: float, n: int) -> int:
    return math.ceil(round(min_supp * n, 6)) if min_supp < 1 else int(min_supp)


class _Tables:
    """Tables of a run: new scratch tables that go when it is over, or tables below a path that a repeated run reads."""

    def __init__(self, spark: SparkSession, path: str | None, key: str):
        self.spark, self.path, self.scratch = spark, path, []
        if path and not exists(spark, f"{path}/run/_SUCCESS"):
            spark.createDataFrame([(key,)], "key string").write.mode("overwrite").parquet(f"{path}/run")
        elif path and spark.read.parquet(f"{path}/run").first()["key"] != key:
            raise ValueError(f"{path} holds the tables of another run")

    def put(self, df: DataFrame, name: str) -> DataFrame:
        if self.path is None:
            out = written(df, name)
            self.scratch.append(out)
            return out
        at = f"{self.path}/{name}"
        if not exists(self.spark, f"{at}/_SUCCESS"):
            df.write.mode("overwrite").parquet(at)
        return self.spark.read.schema(df.schema).parquet(at)

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """A table of the result: it stays."""
        return written(df, name) if self.path is None else self.put(df, name)

    def close(self) -> None:
        discard(*self.scratch)


def mine(train: DataFrame, attributes: list[str], classes: list[str], options: Options = Options(), missing: str = "skip", path: str | None = None) -> Result:
    """Rules of ``train`` (tuple_id, attributes, cls); with ``path`` a run that was cut off goes on where it was."""
    m, spark = len(classes), train.sparkSession
    if m < 2:
        raise ValueError("rules tell at least two classes apart")
    train = terms.ordinals(train, classes)
    n = train.count()
    min_supp = max(1, threshold(options.min_supp, n))
    tables = _Tables(spark, path, repr((n, attributes, classes, options, missing)))
    columns = terms.class_columns(m)
    counted = tables.put(terms.count_terms(train, attributes, m, missing), "terms")
    dictionary = tables.keep(terms.order_terms(counted, min_supp, options.direction), "dictionary")
    size = dictionary.count()
    tuples = terms.tokenise(train, dictionary, attributes, missing=missing)
    tuples = terms.weighted(tuples) if options.weighted else tuples.select("tokens", "cls", F.lit(1).cast("long").alias("weight"))
    tuples = tables.put(tuples, "tuples")
    index = tables.put(terms.bit_index(tuples.select("tokens", "cls", F.explode(F.sequence(F.lit(1), F.col("weight").cast("int"))))), "bits") if options.counting == "bitmap" else None

    rules, weak, deps, log = [], [], [], []
    created, alive, front, k = counted.count(), None, None, 1
    level = measured(dictionary.select(F.array("token").alias("pattern"), *columns), m, min_supp, options.kind)
    while True:
        began = time.time()
        if k > 1:
            wanted = alive if k == 2 else tables.put(candidates(alive, k), f"candidates_{k}")
            if options.counting == "bitmap" and k > 2:
                raw = count_bitmaps(index, wanted, m, k)
            elif (listed := _listed(wanted, k, options.counting)) is not None:
                raw, front = blocks.count(tuples, listed, m), None
            else:
                tuples = tables.put(trimmed(tuples, wanted, k, size), f"tuples_{k}")
                if k == 2:
                    raw = count_pairs(tuples, m)
                elif ahead := _goes_ahead(tuples, alive, front, k, options.counting):
                    front = first_frontier(tuples, alive) if k == 3 else front.join(side(alive.select("pattern"), BROADCAST_PATTERNS), "pattern", "left_semi")
                    front = tables.put(extended(front, wanted, k), f"front_{k}")
                    raw = front.groupBy("pattern").agg(*terms.counters(m, "weight"))
                else:
                    raw = {"explode": count_exploded, "trie": count_trie}.get(options.counting, count_anchored)(tuples, wanted, m, k)
                if k > 2 and options.counting in ("auto", "frontier") and not ahead:
                    front = None
            level = tables.put(measured(raw, m, min_supp, options.kind), f"level_{k}")
            created = level.count()
        frequent = level.filter(F.col("supp") >= min_supp)
        good = F.col("conf") >= options.min_conf
        harvest = frequent.filter(good)
        rest = frequent.filter(~good) if options.stop_at_confident else frequent
        open_ = rest.filter(F.col("bound") >= options.min_conf) if options.use_cub else rest
        cut = None
        if k > 1 and (options.min_dep_ratio < 1 or options.dependency == "distribution"):
            found = tables.keep(dependencies(open_, alive, dictionary, m, options).withColumn("level", F.lit(k)), f"dependencies_{k}")
            deps.append(found)
            cut = found.select("pattern").distinct()
        survivors = open_.join(cut, "pattern", "left_anti") if cut is not None else open_
        retired = None
        if cut is not None and options.equivalence != "off":
            retired = tables.put(retired_terms(deps[-1], options), f"retired_{k}")
            survivors = without(survivors, retired)
        alive = tables.put(survivors, f"alive_{k}")
        stage = frequent.agg(F.count(F.lit(1)).alias("f"), F.count(F.when(good, 1)).alias("h"), F.count(F.when(~good & (F.col("bound") < options.min_conf), 1)).alias("c")).first()
        td = cut.count() if cut is not None else 0
        left = alive.count()
        cub = stage["c"] if options.use_cub else 0
        gone = stage["f"] - (stage["h"] if options.stop_at_confident else 0) - cub - td - left
        held = created * (4 * k + 8 * m)  # a pattern's tokens and counters
        log.append({"level": k, "created": created, "ms": created - stage["f"], "harvested": stage["h"], "cub": cub, "td": td, "retired": gone, "alive": left, "bytes": held, "seconds": time.time() - began})
        rules.append(harvest)
        weak.append(frequent.filter(~good))
        if retired is not None and options.retire_scope == "all":
            rules = [without(r, retired) for r in rules]
            weak = [without(r, retired) for r in weak]
        k += 1
        if left < 2 or k > min(options.max_len or k, len(attributes)):
            break

    def union(parts: list[DataFrame]) -> DataFrame:
        out = parts[0]
        for p in parts[1:]:
            out = out.unionByName(p)
        return out

    empty = spark.createDataFrame([], "pattern array<int>, term int, rest array<int>, fwd double, bwd double, gap double, level int")
    result = Result(dictionary, tables.keep(union(rules), "rules"), tables.keep(union(weak), "weak"), union(deps) if deps else empty, log, min_supp, m)
    tables.close()
    return result


def _listed(wanted: DataFrame, k: int, counting: str) -> list[list[int]] | None:
    """The patterns of level k if they are counted by bit rows: on demand and by default, up to ``BLOCK_PATTERNS`` of them."""
    if counting not in ("auto", "blocks"):
        return None
    n = wanted.count()
    if (n * (n - 1) // 2 if k == 2 else n) > blocks.BLOCK_PATTERNS:
        return None
    patterns = wanted.select("pattern").toArrow()["pattern"].to_pylist()  # at most BLOCK_PATTERNS
    return [list(p) for p in itertools.combinations(sorted(p[0] for p in patterns), 2)] if k == 2 else patterns


def _goes_ahead(tuples: DataFrame, alive: DataFrame, front: DataFrame | None, k: int, counting: str) -> bool:
    """Whether level k is counted from the frontier: always on demand, else while its rows (the alive patterns'
    support at most) are no more than the pairs that anchors would write out."""
    if counting not in ("auto", "frontier") or (front is None and k > 3):
        return False
    if counting == "frontier":
        return True
    pairs = tuples.agg(F.sum(F.size("tokens").cast("long") * (F.size("tokens") - 1) / 2)).first()[0] or 0
    return (alive.agg(F.sum("supp")).first()[0] or 0) <= pairs


def ablated(options: Options, **change) -> Options:
    return replace(options, **change)

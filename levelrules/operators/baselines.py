"""Rule learners that the miner is compared with; internals follow the general literature.

Each runs until its own criterion ends it. Tuples are (tuple_id, tokens, ordinal cls). Defined results: tuples
without tokens are covered by no rule but an empty one; equal scores go to the shorter pattern, then to the
one first in token order; repeated tuples count each; an empty relation has no rules.
"""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import discard, numbered, side, written
from . import blocks, classify, mining, terms


def frequent_sets(train: DataFrame, attributes: list[str], classes: list[str], min_supp: float, max_len: int | None = None) -> mining.Result:
    """All frequent patterns: the level-wise search with the support cut alone (``weak`` of the result)."""
    return mining.mine(train, attributes, classes, mining.Options(min_supp=min_supp, min_conf=2.0, use_cub=False, kind="majority", max_len=max_len))


def class_rules(found: mining.Result, min_share: float) -> DataFrame:
    """Class-consequent rules in order of share, support, fewer terms, tokens."""
    rules = found.weak.filter(F.col("conf") >= min_share)
    return numbered(rules, [F.desc("conf"), F.desc("supp"), "len", "pattern"], "place")


def cover_classifier(rules: DataFrame, tuples: DataFrame, m: int = 2) -> tuple[DataFrame, int]:
    """Rules of the sequential cover, cut to the prefix of least error, and the class of the rest.

    The cover keeps a rule if it is right on some tuple that no kept rule before it covers. All rules are
    settled side by side: one that is right on a tuple whose earlier rules are all dropped is kept; one
    that has no right tuple left before a kept rule is dropped. The first open rule settles in every
    round, and in practice most do, so rounds are few; each is two aggregations over the open matches.
    """
    rules = written(rules, "ordered_rules")
    tuples = written(terms.weighted(tuples), "cover_tuples")
    listed = _listed(rules)
    kept = written(rules.join(_kept_by_join(rules, tuples) if listed is None else _kept_by_blocks(listed, tuples), "place", "left_semi"), "ordered_rules")
    found = best_prefix(kept, tuples, m)
    discard(tuples)
    return found


def _listed(rules: DataFrame) -> list | None:
    """Rules (pattern, label, place) in order, while they are few enough to travel to every task."""
    if rules.count() > classify.BROADCAST_RULES:
        return None
    return rules.select("pattern", "label", "place").orderBy("place").collect()


def _kept_by_blocks(rules: list, tuples: DataFrame) -> DataFrame:
    """``place`` of the cover's rules: a round is one pass over the tuples, whose rows never meet rules one by one."""
    kept: set[int] = set()
    while True:
        got = blocks.cover_round(tuples, [r["pattern"] for r in rules], [r["label"] for r in rules], [r["place"] in kept for r in rules]).collect()  # rules at most
        seen = {rules[row["place"]]["place"]: row["first"] for row in got}
        new = {place for place, first in seen.items() if first}
        if not new and all(r["place"] in kept or r["place"] in seen for r in rules):
            break
        rules = [r for r in rules if r["place"] in kept or r["place"] in seen]  # an open rule that is right on nothing left goes
        kept |= new
    return tuples.sparkSession.createDataFrame([(p,) for p in sorted(kept)], "place long")


def _kept_by_join(rules: DataFrame, tuples: DataFrame) -> DataFrame:
    """The same where rules are too many to travel: tuples meet them by a join."""
    numbered_ = written(tuples.withColumn("tuple_id", F.monotonically_increasing_id()), "cover_tuples")
    met = classify.matches(numbered_.select("tuple_id", "cls", "tokens"), rules.select("pattern", "label", "place"))
    open_ = written(met.select("tuple_id", "place", (F.col("label") == F.col("cls")).alias("right")), "cover_open")
    kept = rules.select("place").limit(0)
    while True:
        first = open_.groupBy("tuple_id").agg(F.min(F.struct("place", "right")).alias("f"))
        new = written(first.filter("f.right").select("f.place").distinct(), "cover_kept")
        if new.isEmpty():
            break  # no open rule is right anywhere
        kept = kept.unionByName(new)
        # a tuple ends at its first kept rule; what lies behind it does not count
        ends = open_.join(side(new), "place").groupBy("tuple_id").agg(F.min("place").alias("end"))
        left = open_.join(ends, "tuple_id", "left").filter("end is null or place < end")
        alive = left.filter("right").select("place").distinct().join(new, "place", "left_anti")
        open_ = written(left.join(side(alive), "place").select("tuple_id", "place", "right"), "cover_open")
    return kept


def _first_rule(tuples: DataFrame, rules: DataFrame, key: list[str]) -> DataFrame:
    """``key`` as a struct, ``place``, ``label``: the first rule of each covered row (key, tokens)."""
    rows = tuples.select(F.struct(*key).alias("tuple_id"), "tokens")
    listed = _listed(rules)
    if listed is None:
        rows = rows.withColumn("row", F.monotonically_increasing_id())
        met = classify.matches(rows, rules.select("pattern", "label", "place")).groupBy("row").agg(F.first("tuple_id").alias("key"), F.min(F.struct("place", "label")).alias("f"))
        return met.select("key", "f.place", "f.label")
    named = rules.sparkSession.createDataFrame([(i, r["place"], r["label"]) for i, r in enumerate(listed)], "at long, place long, label int")
    found = blocks.first(rows, [r["pattern"] for r in listed]).select(F.col("tuple_id").alias("key"), F.col("place").alias("at"))
    return found.join(F.broadcast(named), "at").select("key", "place", "label")


def best_prefix(rules: DataFrame, tuples: DataFrame, m: int) -> tuple[DataFrame, int]:
    """Rules up to the one after which cover and default err least on ``tuples`` (tokens, cls, weight), and that default."""
    columns = terms.class_columns(m)
    totals = tuples.agg(*terms.counters(m, "weight")).first()
    first = _first_rule(tuples, rules, ["cls", "weight"]).select("place", "label", "key.cls", "key.weight")
    per = first.groupBy("place").agg(*terms.counters(m, "weight"), F.sum(F.when(F.col("label") != F.col("cls"), F.col("weight")).otherwise(0)).alias("wrong"))
    so_far = Window.orderBy("place").rowsBetween(Window.unboundedPreceding, 0)  # kept rules alone: a row for each
    left = [F.lit(totals[c] or 0) - F.sum(c).over(so_far) for c in columns]
    rated = per.select("place", F.sum("wrong").over(so_far).alias("wrong"), *[x.alias(c) for c, x in zip(columns, left)])
    rest = sum((F.col(c) for c in columns), F.lit(0)) - F.greatest(*columns)
    best = rated.withColumn("errors", F.col("wrong") + rest).orderBy("errors", "place").first()
    most = max(range(m), key=lambda i: (totals[columns[i]] or 0, -i))
    if best is None or best["errors"] >= sum(totals[c] or 0 for c in columns) - (totals[columns[most]] or 0):
        return rules.limit(0), most
    return rules.filter(F.col("place") <= best["place"]), max(range(m), key=lambda i: (best[columns[i]], -i))


def _covers(pattern: list[int]):
    """Whether a tuple holds all tokens of a pattern."""
    return F.size(F.array_except(F.array(*map(F.lit, pattern)).cast("array<int>"), "tokens")) == 0


def _laplace(counts: list, m: int):
    return (F.greatest(*counts) + 1) / (sum(counts[1:], counts[0]) + m)


def beam_cover(tuples: DataFrame, m: int, beam: int = 5, min_cover: int = 20, alpha: float = 6.63) -> list[tuple[list[int], int, list[int]]]:
    """Ordered rules (pattern, label, counts): the best pattern by Laplace accuracy that a beam finds, then its tuples go.

    A pattern counts from ``min_cover`` tuples and a likelihood ratio of ``alpha`` against the class shares at
    hand on. A search ends when no pattern of the beam can be specialised into a better one; the learner, when
    no pattern is significant or fewer than ``min_cover`` tuples are left. All patterns of a beam are scored by
    one aggregation.
    """
    columns, found = terms.class_columns(m), []
    ns = [F.col(c) for c in columns]
    rest = written(terms.weighted(tuples), "uncovered")
    while True:
        base = [x or 0 for x in rest.agg(*terms.counters(m, "weight")).first()]
        if sum(base) < min_cover:
            break
        stars, best = [[]], None
        while stars:
            held = F.filter(F.array(*[F.struct(F.array(*map(F.lit, p)).cast("array<int>").alias("p")) for p in stars]), lambda x: F.size(F.array_except(x["p"], F.col("tokens"))) == 0)
            met = rest.select("cls", "weight", "tokens", F.explode(held).alias("h")).select("cls", "weight", "h.p", F.explode(F.array_except("tokens", F.col("h.p"))).alias("token"))
            grown = met.groupBy("p", "token").agg(*terms.counters(m, "weight"))
            # a pattern that grows out of several has the same counters from each
            grown = grown.groupBy(F.array_sort(F.concat("p", F.array("token"))).alias("pattern")).agg(*[F.first(c).alias(c) for c in columns])
            total = sum(ns[1:], ns[0])
            grown = grown.filter(total >= min_cover).withColumn("laplace", F.round(_laplace(ns, m), 12))
            shares = [max(b, 1e-9) / sum(base) for b in base]
            ratio = sum((F.when(c > 0, 2 * c * F.ln(c / total / q)).otherwise(0.0) for c, q in zip(ns, shares)), F.lit(0.0))
            order = [F.desc("laplace"), F.size("pattern"), "pattern"]
            top = grown.orderBy(*order).limit(beam).withColumn("kind", F.lit(0)).unionByName(grown.filter(ratio >= alpha).orderBy(*order).limit(1).withColumn("kind", F.lit(1)))
            top = [(r["laplace"], list(r["pattern"]), [r[c] for c in columns], r["kind"]) for r in top.collect()]  # beam + 1 rows
            for laplace, pattern, counts, kind in top:
                if kind and (best is None or (-laplace, len(pattern), pattern) < (-best[0], len(best[1]), best[1])):
                    best = (laplace, pattern, counts)
            # only a pattern whose largest class alone would do better than the best so far is worth specialising
            able = lambda c: sum(c) > max(c) and (best is None or (max(c) + 1) / (max(c) + m) > best[0])
            stars = [p for _, p, c, kind in sorted(top, key=lambda x: (-x[0], x[1])) if not kind and able(c)]
        if best is None:
            break
        found.append((best[1], best[2].index(max(best[2])), best[2]))
        before, rest = rest, written(rest.filter(~_covers(best[1])), "uncovered")
        discard(before)
    discard(rest)
    return found


def _subset_bits(n: int, k: int, p: float) -> float:
    """Bits to tell which k of n things are meant, each expected with probability p."""
    out = 0.0
    if k:
        out -= k * math.log2(max(p, 1e-12))
    if n - k:
        out -= (n - k) * math.log2(max(1 - p, 1e-12))
    return out


def rule_bits(length: int, tests: int) -> float:
    """Description length of a rule of ``length`` out of ``tests`` possible tests; half, since tests are redundant."""
    if not length:
        return 0.0
    return 0.5 * (math.log2(length) + 2 * math.log2(max(1.0, math.log2(length + 1))) + _subset_bits(max(tests, length), length, length / max(tests, length)))


def exception_bits(covered: int, uncovered: int, wrong: int, missed: int) -> float:
    """Description length of the errors of a rule set: the wrong ones among the covered, the missed among the others."""
    errors = wrong + missed
    total = math.log2(covered + uncovered + 1)
    if covered > uncovered:
        share = errors / (2 * covered) if covered else 0.0
        return total + _subset_bits(covered, wrong, share) + (_subset_bits(uncovered, missed, missed / uncovered) if uncovered else 0.0)
    share = errors / (2 * uncovered) if uncovered else 0.0
    return total + (_subset_bits(covered, wrong, wrong / covered) if covered else 0.0) + _subset_bits(uncovered, missed, share)


class _Grower:
    """Counting for the growing and pruning learner over tuples of one target class and the rest."""

    def __init__(self, tuples: DataFrame, target: int, tests: int):
        self.tuples, self.target, self.tests = tuples, target, tests
        self.size = {bool(r["y"]): r["n"] for r in self._split(tuples).groupBy("y").agg(F.sum("weight").alias("n")).collect()}

    def _split(self, rows: DataFrame) -> DataFrame:
        return rows.withColumn("y", F.col("cls") == self.target)

    def outside(self, rules: list[list[int]]) -> DataFrame:
        rows = self._split(self.tuples)
        return rows.filter(~reduce(lambda a, b: a | b, map(_covers, rules))) if rules else rows

    def grow(self, rows: DataFrame, pattern: list[int]) -> list[int]:
        """Add the test of most information gain until only the target is covered or none gains."""
        own = sorted(pattern)
        while True:
            held = rows.filter(_covers(own)) if own else rows
            sums = [F.coalesce(F.sum(F.when(F.col("y") == y, F.col("weight"))), F.lit(0)).alias(n) for y, n in ((True, "p"), (False, "n"))]
            both = held.agg(*sums).first()
            if not both["p"] or not both["n"]:
                return own
            before = math.log2(both["p"] / (both["p"] + both["n"]))
            tests = held.select("y", "weight", F.explode(F.array_except("tokens", F.array(*map(F.lit, own)).cast("array<int>"))).alias("token"))
            gain = F.round(F.col("p") * (F.log2(F.col("p") / (F.col("p") + F.col("n"))) - before), 9)
            top = tests.groupBy("token").agg(*sums).filter("p > 0").withColumn("gain", gain).orderBy(F.desc("gain"), "token").first()
            if top is None or top["gain"] <= 0:
                return own
            own = [*own, top["token"]]

    def cut(self, rows: DataFrame, pattern: list[int], worth) -> list[int]:
        """The leading tests of a grown pattern that are worth most on other rows, the fewest of equal ones."""
        tests = [F.coalesce(F.sum(F.when(_covers(pattern[:k]) & (F.col("y") == y), F.col("weight"))), F.lit(0)).alias(f"{n}{k}") for k in range(1, len(pattern) + 1) for y, n in ((True, "p"), (False, "n"))]
        both = [F.coalesce(F.sum(F.when(F.col("y") == y, F.col("weight"))), F.lit(0)).alias(n) for y, n in ((True, "p"), (False, "n"))]
        row = rows.agg(*tests, *both).first()
        return pattern[: -max((round(worth(row[f"p{k}"], row[f"n{k}"], row["p"], row["n"]), 12), -k) for k in range(1, len(pattern) + 1))[1]]

    def bits(self, rules: list[list[int]]) -> float:
        """Description length of a rule set and its errors."""
        rows = self._split(self.tuples)
        hit = reduce(lambda a, b: a | b, map(_covers, rules)) if rules else F.lit(False)
        sums = {(r["y"], r["h"]): r["n"] for r in rows.groupBy("y", hit.alias("h")).agg(F.sum("weight").alias("n")).collect()}
        at = lambda y, h: sums.get((y, h), 0)
        covered = at(True, True) + at(False, True)
        return sum(rule_bits(len(r), self.tests) for r in rules) + exception_bits(covered, at(True, False) + at(False, False), at(False, True), at(True, False))


def _parted(rows: DataFrame, turn: int) -> tuple[DataFrame, DataFrame]:
    """Two thirds to grow on and one to cut on, dealt by a hash of the tuple's content and the turn."""
    part = F.pmod(F.xxhash64("tokens", "cls", F.lit(turn)), F.lit(3))
    return rows.filter(part < 2), rows.filter(part == 2)


def _rules_for(grower: _Grower, rules: list[list[int]], budget: float, turn: int) -> list[list[int]]:
    """Rules added until the description is ``budget`` bits longer than its shortest, or a rule errs on half of what it is cut on."""
    rules, least = list(rules), grower.bits(rules)
    while True:
        grow, check = _parted(grower.outside(rules), turn + len(rules))
        pattern = grower.grow(grow, [])
        if not pattern:
            return rules
        worth = lambda p, n, _p, _n: (p - n) / (p + n) if p + n else -1.0
        pattern = grower.cut(check, pattern, worth)
        row = check.filter(_covers(pattern)).agg(F.sum(F.when(F.col("y"), F.col("weight"))).alias("p"), F.sum("weight").alias("all")).first()
        if not row["all"] or 2 * (row["p"] or 0) <= row["all"] or sorted(pattern) in rules:
            return rules
        rules.append(sorted(pattern))
        bits = grower.bits(rules)
        if bits > least + budget:
            return rules[:-1]
        least = min(least, bits)


def _improved(grower: _Grower, rules: list[list[int]], turn: int) -> list[list[int]]:
    """Each rule against one grown afresh and one grown on from it: the variant of the shortest description stays."""
    rules = list(rules)
    for i, rule in enumerate(rules):
        grow, check = _parted(grower.outside(rules[:i]), turn + i)
        worth = lambda p, n, P, N: (p + N - n) / (P + N) if P + N else 0.0
        variants = [rule]
        for start in ([], rule):
            grown = grower.grow(grow, start)
            if grown:
                cut = sorted(grower.cut(check, grown, worth))
                if cut not in variants:
                    variants.append(cut)
        others = lambda v: [*rules[:i], v, *rules[i + 1 :]]  # noqa: E731, B023
        rules[i] = min(variants, key=lambda v: (round(grower.bits(others(v)), 9), len(v), v))
    return list(map(list, dict.fromkeys(map(tuple, rules))))


def grow_prune(tuples: DataFrame, m: int, rounds: int = 2, budget: float = 64.0) -> list[tuple[list[int], int, list[int]]]:
    """Ordered rules, rarest class first: grown by information gain on two thirds, cut back on the other third.

    Rules are added until the description length of the set is ``budget`` bits over its least, then gone over
    ``rounds`` times (replaced, revised, completed); rules that only lengthen the description go.
    """
    columns, found = terms.class_columns(m), []
    rest = written(terms.weighted(tuples), "uncovered")
    tests = rest.select(F.explode("tokens").alias("t")).distinct().count()
    sizes = rest.agg(*terms.counters(m, "weight")).first()
    for target in sorted(range(m), key=lambda i: sizes[columns[i]] or 0)[:-1]:
        grower = _Grower(rest, target, tests)
        if not grower.size.get(True):
            continue
        rules = _rules_for(grower, [], budget, 0)
        for r in range(rounds if rules else 0):
            rules = _rules_for(grower, _improved(grower, rules, 1000 * (r + 1)), budget, 1000 * (r + 1) + 500)
        for rule in reversed(list(rules)):
            fewer = [x for x in rules if x != rule]
            if grower.bits(fewer) < grower.bits(rules):
                rules = fewer
        for rule in rules:
            counts = rest.filter(_covers(rule)).agg(*terms.counters(m, "weight")).first()
            found.append((rule, target, [counts[c] or 0 for c in columns]))
            before, rest = rest, written(rest.filter(~_covers(rule)), "uncovered")
            discard(before)
    discard(rest)
    return found


def ordered_rules(spark, found: list[tuple[list[int], int, list[int]]]) -> DataFrame:
    """A learner's list as a table: place, pattern, label, supp, share."""
    rows = [(i + 1, p, label, sum(c), max(c) / max(1, sum(c))) for i, (p, label, c) in enumerate(found)]
    return spark.createDataFrame(rows, "place int, pattern array<int>, label int, supp long, share double")


def first_match(tuples: DataFrame, rules: DataFrame, default: int) -> DataFrame:
    """``tuple_id, cls, pred``: the first rule in order that covers, else the default."""
    met = _first_rule(tuples, rules, ["tuple_id"]).groupBy("key.tuple_id").agg(F.min(F.struct("place", "label")).alias("f"))
    return tuples.select("tuple_id", "cls").join(met, "tuple_id", "left").select("tuple_id", "cls", F.coalesce("f.label", F.lit(default)).alias("pred"))

"""Queries of the miner: terms, levels, cuts, rules, scoring, charts, comparisons."""

from __future__ import annotations

from concurrent.futures import ThreadPoolExecutor

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import measures
from ..operators import baselines, classify, mining, terms, tree
from ..sources.profiles import INTERACTION, PROFILES, Profile, massaged, toy, toy_profile
from ..sources.tables import listing, load, written
from . import oracle

ORDER = PROFILES["order"]
APP = mining.Options(min_supp=0.005, min_conf=0.75)
CUTS = mining.Options(min_supp=0.01, min_conf=0.75, min_dep_ratio=0.9, equivalence="rarer")
FREQUENT = mining.Options(min_supp=0.02, min_conf=2.0, use_cub=False, kind="majority")  # the support cut alone
#: Levels that the SQL spells out; those behind the last that grows are empty.
DEPTH = 7


def class_names(profile: Profile, df: DataFrame) -> list[str]:
    """Declared classes, or those of the relation (few)."""
    return list(profile.classes) or sorted(r["cls"] for r in df.select("cls").distinct().collect())


def prepared(spark: SparkSession, sf_dir: str, name: str = "order") -> tuple[Profile, DataFrame, list[str]]:
    profile = PROFILES[name]
    df = profile.build(spark, sf_dir)
    return profile, df, class_names(profile, df)


_runs: dict[tuple, tuple] = {}
_relations: dict[tuple, DataFrame] = {}


def related(spark: SparkSession, sf_dir: str, name: str = "order") -> tuple[DataFrame, list[str]]:
    """A relation and its classes, written once for the queries of any run while the tables stay as they are."""
    key = (spark, sf_dir, listing(spark, sf_dir), name)
    if key not in _relations:
        _relations[key] = written(PROFILES[name].build(spark, sf_dir), f"profile_{name}")
    return _relations[key], class_names(PROFILES[name], _relations[key])


def mined(spark: SparkSession, sf_dir: str, name: str = "order", options: mining.Options = APP):
    """A run and its relation, held for the queries that look at it while the tables stay as they are."""
    key = (spark, sf_dir, listing(spark, sf_dir), name, options)
    if key not in _runs:
        df, classes = related(spark, sf_dir, name)
        _runs[key] = df, classes, mining.mine(df.filter("is_train"), list(PROFILES[name].attributes), classes, options)
    return _runs[key]


def forget() -> None:
    """Drop the runs that are held: the next query mines anew."""
    _runs.clear()
    _relations.clear()


def term_support(spark, sf_dir):
    profile, df, classes = prepared(spark, sf_dir)
    return terms.count_terms(terms.ordinals(df.filter("is_train"), classes), list(profile.attributes), 2)


def term_order(spark, sf_dir):
    _, _, r = mined(spark, sf_dir)
    return r.dictionary.select(F.col("token").cast("long").alias("token"), "attr", "value", "supp")


def tokenised_sizes(spark, sf_dir):
    df, classes, r = mined(spark, sf_dir)
    tuples = terms.tokenise(terms.ordinals(df.filter("is_train"), classes), r.dictionary, list(ORDER.attributes))
    return tuples.groupBy(F.size("tokens").cast("long").alias("tokens")).agg(F.count(F.lit(1)).alias("tuples"))


def tuple_dedup(spark, sf_dir):
    df, classes, r = mined(spark, sf_dir)
    tuples = terms.weighted(terms.tokenise(terms.ordinals(df.filter("is_train"), classes), r.dictionary, list(ORDER.attributes)))
    return tuples.groupBy("weight").agg(F.count(F.lit(1)).alias("distinct_tuples"))


def bit_index_counts(spark, sf_dir):
    df, classes, r = mined(spark, sf_dir)
    tuples = terms.tokenise(terms.ordinals(df.filter("is_train"), classes), r.dictionary, list(ORDER.attributes))
    index = terms.bit_index(tuples).filter("token >= 0")
    return index.groupBy(F.col("token").cast("long").alias("token")).agg(F.sum(F.bitmap_count("bits")).alias("supp"))


def _attribute_scores(spark, sf_dir):
    """The scores of each attribute to nine digits, as they are compared, with its missing tuples."""
    profile, df, classes = prepared(spark, sf_dir)
    train = terms.ordinals(df.filter("is_train"), classes)
    counted = terms.long_terms(train, list(profile.attributes), "value").groupBy("attr", "value").agg(*terms.counters(2)).withColumn("node", F.lit(0).cast("long"))
    n = F.count(F.lit(1))
    gaps = train.agg(F.array(*[F.struct(F.lit(a).alias("attr"), F.count(F.when(F.col(a).isNull(), 1)).alias("n_missing"), F.round(F.count(F.when(F.col(a).isNull(), 1)) / n, 6).alias("missing_share")) for a in profile.attributes]).alias("g")).select(F.inline("g"))
    return tree.split_scores(counted, 2).join(F.broadcast(gaps), "attr")  # a row per attribute


def _attributes_shown(scores: DataFrame) -> DataFrame:
    return scores.select("attr", F.col("branches").alias("n_values"), "n_missing", "missing_share", F.round("gain", 6).alias("gain"), F.round("ratio", 6).alias("gain_ratio"))


def attribute_profile(spark, sf_dir):
    """Values, missing tuples and single-attribute information gain of each attribute."""
    return _attributes_shown(_attribute_scores(spark, sf_dir))


def _level(k: int, kind: str = "entropy"):
    def run(spark, sf_dir):
        """Frequent patterns of k terms with all counters (every other cut off)."""
        _, _, r = mined(spark, sf_dir, "order", mining.Options(min_supp=0.005, min_conf=2.0, use_cub=False, kind=kind, max_len=k))
        found = terms.with_text(r.weak.filter(F.col("len") == k), r.dictionary)
        return found.select("pattern_text", "n_0", "n_1", "supp", "conf")

    return run


def _level_sql(k: int) -> str:
    return oracle.base(ORDER, 0.005, levels=k) + f"\nSELECT {oracle.texts(k)} AS pattern_text, n_0, n_1, supp, {oracle.confidence(['n_0', 'n_1'])} AS conf FROM f{k}"


def _rules(options: mining.Options):
    def run(spark, sf_dir):
        df, classes, r = mined(spark, sf_dir, "order", options)
        found = terms.with_text(r.rules, r.dictionary)
        label = F.element_at(F.array(*[F.lit(c) for c in classes]), F.col("label") + 1)
        return found.select("pattern_text", F.col("len").cast("long").alias("len"), "n_0", "n_1", "supp", "conf", label.alias("label"))

    return run


def _chained(options: mining.Options, profile: Profile = ORDER) -> str:
    return oracle.chain(profile, options, DEPTH) + oracle.rules(profile, options, DEPTH)


def _rules_sql(options: mining.Options) -> str:
    return _chained(options) + "\nSELECT pattern_text, CAST(len AS BIGINT) AS len, n_0, n_1, supp, conf, CASE WHEN n_0 >= n_1 THEN 'Multiple' ELSE 'Single' END AS label FROM r"


MAJORITY = mining.ablated(APP, kind="majority")


#: The application run with the dependency cut.
DEPENDENT = mining.ablated(APP, min_dep_ratio=0.9, equivalence="rarer")
#: Confident rules keep growing: all confident patterns instead of the least ones.
ALL = mining.Options(min_supp=0.02, min_conf=0.75, use_cub=False, stop_at_confident=False)


def all_confident_rules(spark, sf_dir):
    _, _, r = mined(spark, sf_dir, "order", ALL)
    return terms.with_text(r.rules, r.dictionary).select("pattern_text", "supp", "conf")


def confidence_curve(spark, sf_dir):
    """The confidence over the gap between two classes' shares: orders done and not, by customer, gaps in whole hundredths."""
    by = load(spark, sf_dir, "orders").groupBy("o_custkey").agg(F.count(F.lit(1)).alias("n"), F.count(F.when(F.col("o_orderstatus") == "F", 1)).alias("a"))
    gap = F.floor((200 * F.abs(2 * F.col("a") - F.col("n")) + F.col("n")) / (2 * F.col("n")))  # rounded in whole numbers
    seen = by.groupBy(gap.alias("i")).agg(F.count(F.lit(1)).alias("customers"))
    return seen.select(F.round(F.col("i") / 100, 2).alias("delta"), F.round(measures.confidence_of_gap(F.col("i") / 100), 6).alias("confidence"), "customers")


CURVE_SQL = """
SELECT round(i / 100.0, 2) AS delta, round(1 - (CASE WHEN i < 100 THEN -((1 - i / 100.0) / 2) * ln((1 - i / 100.0) / 2) ELSE 0 END
  - ((1 + i / 100.0) / 2) * ln((1 + i / 100.0) / 2)) / ln(2), 6) AS confidence, customers FROM (
  SELECT (200 * abs(2 * a - n) + n) // (2 * n) AS i, count(*) AS customers FROM (SELECT count(*) AS n, count(*) FILTER (o_orderstatus = 'F') AS a FROM orders GROUP BY o_custkey) GROUP BY i)
"""


def cub_example(spark, sf_dir):
    """Confidence and bound, step by step, of the orders done (a) and not (b) of each month with a support of 100."""
    month = F.year("o_orderdate") * 100 + F.month("o_orderdate")
    done = F.col("o_orderstatus") == "F"
    df = load(spark, sf_dir, "orders").groupBy(month.cast("long").alias("month")).agg(F.count(F.when(done, 1)).alias("a"), F.count(F.when(~done, 1)).alias("b"))
    n = [F.col("a"), F.col("b")]
    out = df.filter("a + b >= 100").withColumns({"confidence": F.round(measures.confidence(n), 6), "bound": F.round(measures.conf_upper_bound(n, 100), 6)})
    return out.withColumn("kept", F.col("bound") >= 0.75)


CUB_EXAMPLE_SQL = f"""
WITH s AS (SELECT 100 AS ms), e AS (SELECT CAST(year(o_orderdate) * 100 + month(o_orderdate) AS BIGINT) AS month, count(*) FILTER (o_orderstatus = 'F') AS a, count(*) FILTER (o_orderstatus <> 'F') AS b FROM orders GROUP BY 1)
SELECT month, a, b, round({oracle.confidence(['a', 'b'])}, 6) AS confidence, round({oracle.bound('a', 'b')}, 6) AS bound, {oracle.bound('a', 'b')} >= 0.75 AS kept FROM e WHERE a + b >= 100
"""


def _cub_level(k: int):
    def run(spark, sf_dir):
        _, _, r = mined(spark, sf_dir, "order", mining.Options(min_supp=0.005, min_conf=2.0, use_cub=False, max_len=k))
        found = terms.with_text(r.weak.filter(F.col("len") == k), r.dictionary)
        return found.select("pattern_text", F.round("bound", 6).alias("bound"), (F.col("bound") >= 0.75).alias("kept"))

    return run


def _cub_sql(k: int) -> str:
    b = oracle.bound("n_0", "n_1")
    return oracle.base(ORDER, 0.005, levels=k) + f"\nSELECT {oracle.texts(k)} AS pattern_text, round({b}, 6) AS bound, {b} >= 0.75 AS kept FROM f{k}"


def cub_lossless(spark, sf_dir):
    """Rules that only one of the two runs has, with the bound and without."""
    _, _, on = mined(spark, sf_dir)
    _, _, off = mined(spark, sf_dir, "order", mining.ablated(APP, use_cub=False))
    a, b = on.rules.select("pattern", "n_0", "n_1"), off.rules.select("pattern", "n_0", "n_1")
    only = a.exceptAll(b).select(F.lit("on").alias("only_in")).unionByName(b.exceptAll(a).select(F.lit("off").alias("only_in")))
    sides = spark.createDataFrame([("on",), ("off",)], "only_in string")
    return sides.join(only.groupBy("only_in").agg(F.count(F.lit(1)).alias("n")), "only_in", "left").select("only_in", F.coalesce("n", F.lit(0)).cast("long").alias("n"))


def dependency_pairs(spark, sf_dir):
    """Pairs (x, y) where y hardly narrows x: support ratio over 0.9, and whether it holds the other way too."""
    _, _, r = mined(spark, sf_dir, "redundant", mining.Options(min_supp=0.005, min_conf=2.0, use_cub=False, max_len=2))
    alive = r.weak.filter("len = 1")
    found = mining.dependencies(r.weak.filter("len = 2"), alive, r.dictionary, 2, mining.Options(min_dep_ratio=0.9))
    term = lambda c, n: r.dictionary.select(F.col("token").alias(c), F.concat("attr", F.lit("="), "value").alias(n))
    found = found.withColumn("given", F.element_at("rest", 1)).join(F.broadcast(term("given", "given_term")), "given").join(F.broadcast(term("term", "irrelevant_term")), "term")
    return found.select("given_term", "irrelevant_term", F.round("fwd", 6).alias("fwd"), F.round("bwd", 6).alias("bwd"), (F.col("bwd") > 0.9).alias("equivalent"))


DEPENDENCY_SQL = (
    oracle.base(PROFILES["redundant"], 0.005, levels=2)
    + """,
v AS (SELECT a1 AS g, a2 AS y, supp FROM f2 UNION ALL SELECT a2, a1, supp FROM f2)
SELECT dg.attr || '=' || dg.value AS given_term, dy.attr || '=' || dy.value AS irrelevant_term, round(v.supp * 1.0 / dg.supp, 6) AS fwd,
  round(v.supp * 1.0 / dy.supp, 6) AS bwd, v.supp * 1.0 / dy.supp > 0.9 AS equivalent
FROM v JOIN d dg ON dg.token = g JOIN d dy ON dy.token = y WHERE v.supp * 1.0 / dg.supp > 0.9
"""
)


def conditional_gap(spark, sf_dir):
    """Largest total-variation gap between a pair's classes and those of either term."""
    _, _, r = mined(spark, sf_dir, "order", mining.Options(min_supp=0.005, min_conf=2.0, use_cub=False, max_len=2))
    found = mining.dependencies(r.weak.filter("len = 2"), r.weak.filter("len = 1"), r.dictionary, 2, mining.Options(dependency="distribution", max_gap=1.0))
    return terms.with_text(found.groupBy("pattern").agg(F.round(F.max("gap"), 6).alias("gap")), r.dictionary).select("pattern_text", "gap")


GAP_SQL = (
    oracle.base(ORDER, 0.005, levels=2)
    + f"""
SELECT {oracle.texts(2)} AS pattern_text, round(round(greatest(abs(q.n_0 * 1.0 / q.supp - x.n_0 * 1.0 / x.supp) + abs(q.n_1 * 1.0 / q.supp - x.n_1 * 1.0 / x.supp),
  abs(q.n_0 * 1.0 / q.supp - y.n_0 * 1.0 / y.supp) + abs(q.n_1 * 1.0 / q.supp - y.n_1 * 1.0 / y.supp)) / 2, 9), 6) AS gap
FROM f2 q JOIN d x ON x.token = a1 JOIN d y ON y.token = a2
"""
)


def _prune_counts(name: str):
    def run(spark, sf_dir):
        """Patterns created and cut per level, until nothing is alive."""
        _, _, r = mined(spark, sf_dir, name, CUTS)
        rows = [(x["level"], x["created"], x["ms"], x["harvested"], x["cub"], x["td"], x["retired"], x["alive"]) for x in r.log]
        return spark.createDataFrame(rows, "level int, created long, ms long, harvested long, cub long, td long, retired long, alive long")

    return run


def _toy_rules(which: str):
    def run(spark, sf_dir):
        r = mining.mine(toy(spark, which), ["temp", "humid"], ["no", "yes"], TOY_OPTIONS)
        return terms.with_text(r.rules, r.dictionary).select("pattern_text", F.col("n_0").alias("n_no"), F.col("n_1").alias("n_yes"), "supp", "conf")

    return run


TOY_OPTIONS = mining.Options(min_supp=2)


def _toy_sql(which: str) -> str:
    return _chained(TOY_OPTIONS, toy_profile(which)) + "\nSELECT pattern_text, n_0 AS n_no, n_1 AS n_yes, supp, conf FROM r"


def toy_subsumed_predict(spark, sf_dir):
    train = toy(spark, "subsumed")
    r = mining.mine(train, ["temp", "humid"], ["no", "yes"], mining.Options(min_supp=2))
    case = spark.createDataFrame([(0, "cool", "high", 0)], "tuple_id long, temp string, humid string, cls int")
    tuples = terms.tokenise(case, r.dictionary, ["temp", "humid"])
    scored = classify.score(tuples, r.rules, 0)
    return scored.select(F.lit("cool").alias("temp"), F.lit("high").alias("humid"), F.when(F.col("pred") == 0, "no").otherwise("yes").alias("pred"), F.col("conf"))


def _holdout(spark, sf_dir, options=MAJORITY, fallback: bool = False, policy: str = "confidence"):
    df, classes, r = mined(spark, sf_dir, "order", options)
    held = terms.tokenise(terms.ordinals(df.filter("not is_train"), classes), r.dictionary, list(ORDER.attributes))
    default = classify.default_class(terms.ordinals(df.filter("is_train"), classes))
    return classes, classify.score(held, r.rules, default, r.weak if fallback else None, policy)


def _named(classes: list[str], c: str):
    return F.element_at(F.array(*[F.lit(x) for x in classes]), F.col(c) + 1).alias(c)


def order_scored(spark, sf_dir):
    classes, scored = _holdout(spark, sf_dir)
    return scored.select("tuple_id", _named(classes, "cls"), _named(classes, "pred"), F.round("conf", 6).alias("conf"), "origin")


SCORED = _chained(MAJORITY) + oracle.scored()


def order_coverage(spark, sf_dir):
    return classify.coverage(_holdout(spark, sf_dir)[1])


COVERAGE_SQL = SCORED + """
SELECT count(*) AS tuples, count(*) FILTER (origin = 'rule') AS covered, count(*) FILTER (origin = 'rule' AND pred = cls) AS covered_hits,
  count(*) FILTER (origin <> 'rule' AND pred = cls) AS other_hits, count(*) FILTER (pred <> cls) AS errors,
  round(1 - count(*) FILTER (pred <> cls) * 1.0 / count(*), 6) AS accuracy FROM sc
"""


def order_confusion(spark, sf_dir):
    classes, scored = _holdout(spark, sf_dir)
    return classify.confusion(scored).select(_named(classes, "cls"), _named(classes, "pred"), "n")


def fallback_scored(spark, sf_dir):
    classes, scored = _holdout(spark, sf_dir, fallback=True)
    return scored.groupBy("origin").agg(F.count(F.lit(1)).alias("tuples"), F.count(F.when(F.col("pred") == F.col("cls"), 1)).alias("hits"))


def vote_scored(spark, sf_dir):
    classes, scored = _holdout(spark, sf_dir, policy="vote")
    return classify.coverage(scored)


FALLBACK_SQL = SCORED + oracle.rules(ORDER, MAJORITY, DEPTH, keep="conf < {c}", name="weak") + f""",
{oracle.met("weak", "faint")},
low AS ({oracle.best("faint")}),
mixed AS (SELECT sc.cls, CASE WHEN origin = 'rule' THEN pred WHEN low.tuple_id IS NULL THEN pred WHEN n_0 >= n_1 THEN 'Multiple' ELSE 'Single' END AS pred,
  CASE WHEN origin = 'default' AND low.tuple_id IS NOT NULL THEN 'weak' ELSE origin END AS origin FROM sc LEFT JOIN low ON low.tuple_id = sc.place)
SELECT origin, count(*) AS tuples, count(*) FILTER (pred = cls) AS hits FROM mixed GROUP BY origin
"""

COUNTED = """SELECT count(*) AS tuples, count(*) FILTER (ruled) AS covered, count(*) FILTER (ruled AND pred = cls) AS covered_hits,
  count(*) FILTER (NOT ruled AND pred = cls) AS other_hits, count(*) FILTER (pred <> cls) AS errors, round(1 - count(*) FILTER (pred <> cls) * 1.0 / count(*), 6) AS accuracy"""
VOTE_SQL = SCORED + f""",
votes AS (SELECT tuple_id, round(sum(CASE WHEN n_0 >= n_1 THEN conf ELSE 0 END), 6) AS v_0, round(sum(CASE WHEN n_0 >= n_1 THEN 0 ELSE conf END), 6) AS v_1 FROM met GROUP BY tuple_id),
vs AS (SELECT h.cls, CASE WHEN v.tuple_id IS NULL THEN {oracle.MAJORITY_CLASS} WHEN v_0 >= v_1 THEN 'Multiple' ELSE 'Single' END AS pred, v.tuple_id IS NOT NULL AS ruled FROM h LEFT JOIN votes v ON v.tuple_id = h.tuple_id)
{COUNTED} FROM vs
"""
WIDEST_SQL = SCORED + f""",
wide AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY tuple_id ORDER BY supp DESC, conf DESC, len, pat) AS place FROM met) WHERE place = 1),
ws AS (SELECT h.cls, CASE WHEN w.tuple_id IS NULL THEN {oracle.MAJORITY_CLASS} WHEN n_0 >= n_1 THEN 'Multiple' ELSE 'Single' END AS pred, w.tuple_id IS NOT NULL AS ruled FROM h LEFT JOIN wide w ON w.tuple_id = h.tuple_id)
{COUNTED} FROM ws
"""


def max_support_scored(spark, sf_dir):
    """The covering rule of largest support decides."""
    _, scored = _holdout(spark, sf_dir, policy="max_support")
    return classify.coverage(scored)


def default_class(spark, sf_dir):
    _, df, _ = prepared(spark, sf_dir)
    return df.filter("is_train").groupBy("cls").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "cls").limit(1)


DEFAULT_SQL = f"SELECT cls, count(*) AS n FROM ({ORDER.duck}) p WHERE is_train GROUP BY cls ORDER BY n DESC, cls LIMIT 1"


def gain_chart(spark, sf_dir):
    return classify.quantile_chart(_holdout(spark, sf_dir)[1])


CHART_TAIL = """,
ch AS (SELECT row_number() OVER (ORDER BY max(conf) DESC) AS rank, min(conf) AS conf_lo, max(conf) AS conf_hi, CAST(sum(n) AS BIGINT) AS size, CAST(sum(hits) AS BIGINT) AS hits FROM banded GROUP BY band)
SELECT CAST(rank AS INTEGER) AS rank, conf_lo, conf_hi, size, hits, round(100.0 * hits / size, 4) AS accuracy, round(100.0 * size / (SELECT count(*) FROM sc), 4) AS pct_pop,
  round(100.0 * size / (SELECT sum(n) FROM by_conf), 4) AS pct_covered FROM ch
"""
BY_CONF = ",\nby_conf AS (SELECT conf, count(*) AS n, count(*) FILTER (pred = cls) AS hits FROM sc WHERE origin = 'rule' GROUP BY conf)"
GAIN_SQL = SCORED + BY_CONF + """,
banded AS (SELECT *, CAST(floor(coalesce(sum(n) OVER (ORDER BY conf DESC ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * 10 / (sum(n) OVER ())) AS INTEGER) AS band FROM by_conf)""" + CHART_TAIL

FIXED_CUTS = [0.95, 0.9, 0.85, 0.8]


def gain_chart_fixed(spark, sf_dir):
    return classify.fixed_chart(_holdout(spark, sf_dir)[1], FIXED_CUTS)


FIXED_SQL = SCORED + BY_CONF + ",\nbanded AS (SELECT *, " + " + ".join(f"(CASE WHEN conf < {c} THEN 1 ELSE 0 END)" for c in FIXED_CUTS) + " AS band FROM by_conf)" + CHART_TAIL


def gain_chart_approximate(spark, sf_dir):
    return classify.approximate_chart(_holdout(spark, sf_dir)[1])


def gain_chart_ntile(spark, sf_dir):
    return classify.ntile_chart(_holdout(spark, sf_dir)[1])


NTILE_SQL = SCORED + BY_CONF + """,
banded AS (SELECT conf, 1 AS n, CASE WHEN pred = cls THEN 1 ELSE 0 END AS hits, ntile(10) OVER (ORDER BY conf DESC, tuple_id) AS band FROM sc WHERE origin = 'rule'),
ch AS (SELECT band AS rank, min(conf) AS conf_lo, max(conf) AS conf_hi, count(*) AS size, CAST(sum(hits) AS BIGINT) AS hits FROM banded GROUP BY band)
SELECT CAST(rank AS INTEGER) AS rank, conf_lo, conf_hi, size, hits, round(100.0 * hits / size, 4) AS accuracy, round(100.0 * size / (SELECT count(*) FROM sc), 4) AS pct_pop,
  round(100.0 * size / (SELECT sum(n) FROM by_conf), 4) AS pct_covered FROM ch
"""


def gain_cumulative(spark, sf_dir):
    return classify.cumulative(gain_chart(spark, sf_dir))


CUMULATIVE_SQL = f"""
SELECT rank, CAST(sum(size) OVER w AS BIGINT) AS cum_size, CAST(sum(hits) OVER w AS BIGINT) AS cum_hits, round(avg(accuracy) OVER w, 4) AS plain_accuracy,
  round(100.0 * sum(hits) OVER w / sum(size) OVER w, 4) AS pooled_accuracy FROM ({GAIN_SQL}) g WINDOW w AS (ORDER BY rank ROWS UNBOUNDED PRECEDING)
"""


def _tree(spark, sf_dir, profile: Profile):
    df, classes = related(spark, sf_dir)  # profiles of orders differ in their attributes alone
    rows = terms.ordinals(df, classes)
    train, held = rows.filter("is_train"), rows.filter("not is_train")
    full = tree.grow(train, list(profile.attributes), len(classes), merge=profile is not ORDER)  # with its many-valued ones hardly a row is equal
    return rows, train, held, full, tree.prune(full)


def tree_root_split(spark, sf_dir):
    """The attributes that gain anything at all: seen before the gain is rounded to be shown."""
    return _attributes_shown(_attribute_scores(spark, sf_dir).filter("gain > 0"))


def tree_depth2(spark, sf_dir):
    """Scores of every attribute in each child of the root, of the relation without many-valued attributes."""
    profile = massaged(ORDER)
    df = profile.build(spark, sf_dir)
    classes, attributes = class_names(profile, df), list(profile.attributes)
    train = terms.ordinals(df.filter("is_train"), classes)
    rows = written(tree.placed(train, attributes), "tree_rows")

    def scores(at):
        return tree.split_scores(tree.counted_tests(at, attributes, len(classes)), len(classes))

    root = written(tree.choose(scores(rows)), "tree_splits")
    name = tree.counted_tests(rows, attributes, len(classes)).join(F.broadcast(root), "node").filter("attr = split")
    name = name.select(tree.child(F.col("node"), F.col("attr"), F.col("value")).alias("node"), F.concat("attr", F.lit("="), "value").alias("test"))
    return scores(tree.step(rows, root, attributes)).join(F.broadcast(name), "node").select("test", "attr", "gain", "split_info", "ratio", "branches")  # a row per value of one attribute


def _depth2_sql() -> str:
    profile = massaged(ORDER)
    columns = ", ".join(f"coalesce({a}, '{terms.MISSING}') AS {a}" for a in profile.attributes)
    scored = """
v{0} AS (SELECT node, attr, value, sum(n) AS n, -sum(n * log2(n)) AS part FROM c{0} GROUP BY node, attr, value),
w{0} AS (SELECT node, attr, count(*) AS branches, count(*) FILTER (n >= 2) AS large, sum(part + n * log2(n)) / sum(n) AS within, round(log2(sum(n)) - sum(n * log2(n)) / sum(n), 9) + 0.0 AS split_info FROM v{0} GROUP BY node, attr),
h{0} AS (SELECT node, attr, log2(sum(n)) - sum(n * log2(n)) / sum(n) AS before FROM (SELECT node, attr, cls, sum(n) AS n FROM c{0} GROUP BY node, attr, cls) GROUP BY node, attr),
g{0} AS (SELECT node, attr, round(before - within, 9) + 0.0 AS gain, split_info, branches, large FROM w{0} JOIN h{0} USING (node, attr))"""
    return f"""
WITH u AS MATERIALIZED (SELECT tuple_id, cls, attr, value FROM (UNPIVOT (SELECT tuple_id, cls, {columns} FROM ({profile.duck}) p WHERE is_train) ON {', '.join(profile.attributes)} INTO NAME attr VALUE value)),
c1 AS (SELECT '' AS node, attr, value, cls, count(*) AS n FROM u GROUP BY attr, value, cls),{scored.format(1)},
able AS (SELECT *, round(gain / split_info, 9) AS ratio FROM g1 WHERE large >= 2 AND gain > 0 AND split_info > 0),
root AS (SELECT attr FROM able WHERE gain >= (SELECT avg(gain) FROM able) - 1e-9 ORDER BY ratio DESC, gain DESC, attr LIMIT 1),
c2 AS (SELECT t.attr || '=' || t.value AS node, u.attr, u.value, u.cls, count(*) AS n FROM u JOIN u t ON t.tuple_id = u.tuple_id AND t.attr = (SELECT attr FROM root) GROUP BY ALL),{scored.format(2)}
SELECT node AS test, attr, gain, split_info, CASE WHEN split_info = 0 THEN NULL ELSE round(gain / split_info, 9) END AS ratio, branches FROM g2
"""


def _tree_report(profile: Profile):
    def run(spark, sf_dir):
        """Nodes and errors, before pruning and after, on train and hold-out."""
        _, train, held, full, cut = _tree(spark, sf_dir, profile)
        rows = []
        for name, nodes in (("before", full), ("after", cut)):
            wrong = [tree.predict(part, nodes, list(profile.attributes)).agg(F.count(F.when(F.col("pred") != F.col("cls"), 1)), F.count(F.lit(1))).first() for part in (train, held)]
            rows.append((name, nodes.count(), wrong[0][0], wrong[0][1], wrong[1][0], wrong[1][1]))
        return spark.createDataFrame(rows, "pruning string, nodes long, train_errors long, train_tuples long, holdout_errors long, holdout_tuples long")

    return run


def tree_gain_chart(spark, sf_dir):
    profile = massaged(ORDER)
    _, _, held, _, cut = _tree(spark, sf_dir, profile)
    return classify.leaf_chart(tree.predict(held, cut, list(profile.attributes)))


def model_comparison(spark, sf_dir):
    """Hold-out accuracy of each model, and its gain over the majority class."""
    profile = massaged(ORDER)
    names = list(profile.attributes)
    related(spark, sf_dir)  # once, before both runs read it

    def trees() -> dict[str, DataFrame]:
        _, _, held, full, cut = _tree(spark, sf_dir, profile)
        rows = written(tree.merged(tree.placed(held, names)), "tree_held")
        return {"tree_unpruned": tree.tested(rows, full, names), "tree_pruned": tree.tested(rows, cut, names)}

    with ThreadPoolExecutor(1) as pool:  # both runs are many small jobs that wait for each other but not for the other run's
        grown = pool.submit(inheritable_thread_target(spark)(trees))
        df, classes, r = mined(spark, sf_dir, "order", MAJORITY)
        rows = terms.ordinals(df, classes)
        default = classify.default_class(rows.filter("is_train"))
        tuples = classify.merged(terms.tokenise(rows.filter("not is_train"), r.dictionary, list(ORDER.attributes)))
        scored = classify.score(tuples, r.rules, default, r.weak, keep=("weight",))  # without weak rules their tuples get the default
        parts = {
            "majority": classify.errors(tuples, F.lit(default)),
            "rules": classify.errors(scored, F.when(F.col("origin") == "rule", F.col("pred")).otherwise(default)),
            "rules_and_weak": classify.errors(scored, F.col("pred")),
        } | grown.result()
    out = None
    for name, one in parts.items():
        one = one.withColumn("model", F.lit(name))
        out = one if out is None else out.unionByName(one)
    out = out.withColumn("accuracy", F.round(1 - F.col("errors") / F.col("tuples"), 6))
    base = out.filter("model = 'majority'").select(F.col("accuracy").alias("base"))
    return out.crossJoin(F.broadcast(base)).select("model", "tuples", "errors", "accuracy", classify.improvement(F.col("accuracy"), F.col("base")).alias("improvement"))


def frequent_sets(spark, sf_dir):
    _, _, r = mined(spark, sf_dir, "order", FREQUENT)
    return r.weak.groupBy(F.col("len").cast("long").alias("len")).agg(F.count(F.lit(1)).alias("patterns"), F.sum("supp").alias("total_support"))


FREQUENT_SQL = oracle.chain(ORDER, FREQUENT, DEPTH) + oracle.patterns(FREQUENT, DEPTH, keep="true") + "\nSELECT CAST(len AS BIGINT) AS len, count(*) AS patterns, CAST(sum(supp) AS BIGINT) AS total_support FROM r GROUP BY len"


def class_association_rules(spark, sf_dir):
    _, _, r = mined(spark, sf_dir, "order", FREQUENT)
    rules = baselines.class_rules(r, 0.75)
    return terms.with_text(rules, r.dictionary).select("pattern_text", "supp", "conf", "place")


CAR_SQL = oracle.chain(ORDER, FREQUENT, DEPTH) + oracle.patterns(FREQUENT, DEPTH, keep="conf >= 0.75") + "\nSELECT pattern_text, supp, conf, row_number() OVER (ORDER BY conf DESC, supp DESC, len, pat) AS place FROM r"


def cover_classifier(spark, sf_dir):
    df, classes, r = mined(spark, sf_dir, "order", FREQUENT)
    tuples = terms.tokenise(terms.ordinals(df, classes), r.dictionary, list(ORDER.attributes), keep=["is_train"])
    rules, default = baselines.cover_classifier(baselines.class_rules(r, 0.6), tuples.filter("is_train"))
    scored = baselines.first_match(tuples.filter("not is_train"), rules, default)
    return scored.agg(F.count(F.lit(1)).alias("tuples"), F.count(F.when(F.col("pred") == F.col("cls"), 1)).alias("hits")).withColumn("rules", F.lit(rules.count()))


def _covering(learner):
    def run(spark, sf_dir):
        """Rules for the lines whose class only a pair of attributes tells, until the learner's own criterion ends it."""
        df = INTERACTION.build(spark, sf_dir).filter("is_train")
        rows = written(terms.ordinals(df, list(INTERACTION.classes)), "learn")
        names = list(INTERACTION.attributes)
        dictionary = written(terms.order_terms(terms.count_terms(rows, names, 2), 1), "dictionary")
        rules = baselines.ordered_rules(spark, learner(terms.tokenise(rows, dictionary, names), 2))
        return terms.with_text(rules, dictionary).select("place", "pattern_text", "label", "supp", F.round("share", 6).alias("share"))

    return run


SETTINGS = [(cub, ratio, stop) for cub in (True, False) for ratio in (0.9, 1.0) for stop in (True, False)]


def ablated(setting: tuple) -> mining.Options:
    cub, ratio, stop = setting
    return mining.Options(min_supp=0.01, min_conf=0.5, min_dep_ratio=ratio, use_cub=cub, stop_at_confident=stop)


def ablation(spark, sf_dir):
    """Rules found and patterns created with each cut on and off, until nothing is alive."""
    rows = []
    for setting in SETTINGS:
        _, _, r = mined(spark, sf_dir, "customer", ablated(setting))
        rows.append((*setting, r.rules.count(), sum(x["created"] for x in r.log), sum(x["td"] for x in r.log), sum(x["cub"] for x in r.log)))
    return spark.createDataFrame(rows, "use_cub boolean, min_dep_ratio double, stop_at_confident boolean, rules long, created long, td long, cub long")


MANY = mining.Options(min_supp=0.005, min_conf=0.3, kind="majority")
MANY_CLASSED = ("part", "event", "conversation_role")


def multiclass_rules(spark, sf_dir):
    """Rules of the relations with three classes or more, by the share of the largest."""
    out = None
    for name in MANY_CLASSED:
        _, classes, r = mined(spark, sf_dir, name, MANY)
        one = terms.with_text(r.rules, r.dictionary).select(F.lit(name).alias("relation"), "pattern_text", "supp", F.round("conf", 6).alias("conf"))
        out = one if out is None else out.unionByName(one)
    return out


MULTICLASS_SQL = " UNION ALL ".join(
    f"SELECT '{name}' AS relation, pattern_text, supp, round(conf, 6) AS conf FROM ({oracle.chain(PROFILES[name], MANY, DEPTH)}{oracle.patterns(MANY, DEPTH)}\nSELECT * FROM r) q{i}" for i, name in enumerate(MANY_CLASSED)
)
LOSSLESS_SQL = f"""
WITH a AS MATERIALIZED ({_chained(APP)} SELECT pattern_text, n_0, n_1 FROM r), b AS MATERIALIZED ({_chained(mining.ablated(APP, use_cub=False))} SELECT pattern_text, n_0, n_1 FROM r)
SELECT 'on' AS only_in, count(*) AS n FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'off', count(*) FROM (SELECT * FROM b EXCEPT SELECT * FROM a)
"""
ALL_CONFIDENT_SQL = oracle.chain(ORDER, ALL, DEPTH) + oracle.patterns(ALL, DEPTH) + "\nSELECT pattern_text, supp, conf FROM r"


def split_counts(spark, sf_dir):
    _, df, _ = prepared(spark, sf_dir)
    return df.groupBy("is_train", "cls").agg(F.count(F.lit(1)).alias("n"))


def _profile(name: str):
    def run(spark, sf_dir):
        profile = PROFILES[name]
        return profile.build(spark, sf_dir).select("tuple_id", *profile.attributes, "cls", "is_train")

    return run


def _profile_sql(name: str) -> str:
    p = PROFILES[name]
    return f"SELECT tuple_id, {', '.join(p.attributes)}, cls, is_train FROM ({p.duck}) p"


def queries() -> dict:
    found = {
        "term_support": term_support, "term_order": term_order, "tokenised_sizes": tokenised_sizes, "tuple_dedup": tuple_dedup,
        "bit_index_counts": bit_index_counts, "attribute_profile": attribute_profile,
        "level1_rules": _level(1), "level2_rules": _level(2), "level3_rules": _level(3),
        "order_rules": _rules(APP), "order_rules_majority": _rules(MAJORITY), "order_rules_dependency": _rules(DEPENDENT), "all_confident_rules": all_confident_rules,
        "confidence_curve": confidence_curve, "cub_example": cub_example, "cub_level1": _cub_level(1), "cub_level2": _cub_level(2), "cub_lossless": cub_lossless,
        "dependency_pairs": dependency_pairs, "conditional_gap": conditional_gap,
        "toy_interaction_rules": _toy_rules("interaction"), "toy_subsumed_rules": _toy_rules("subsumed"), "toy_subsumed_predict": toy_subsumed_predict,
        "order_scored": order_scored, "order_coverage": order_coverage, "order_confusion": order_confusion, "fallback_scored": fallback_scored, "vote_scored": vote_scored, "max_support_scored": max_support_scored,
        "default_class": default_class, "gain_chart": gain_chart, "gain_chart_fixed": gain_chart_fixed, "gain_chart_ntile": gain_chart_ntile, "gain_chart_approximate": gain_chart_approximate, "gain_cumulative": gain_cumulative,
        "tree_root_split": tree_root_split, "tree_depth2": tree_depth2, "tree_report": _tree_report(ORDER), "tree_massaged": _tree_report(massaged(ORDER)), "tree_gain_chart": tree_gain_chart,
        "model_comparison": model_comparison, "frequent_sets": frequent_sets, "class_association_rules": class_association_rules, "cover_classifier": cover_classifier,
        "beam_cover_rules": _covering(baselines.beam_cover), "grow_prune_rules": _covering(baselines.grow_prune),
        "ablation": ablation, "multiclass_rules": multiclass_rules, "split_counts": split_counts,
    }
    for name in PROFILES:
        found[f"prune_counts_{name}"] = _prune_counts(name)
        found[f"profile_{name}"] = _profile(name)
    return found


def oracle_sql() -> dict[str, str]:
    tokens = oracle.base(ORDER, 0.005, levels=0)
    found = {
        "term_support": tokens + "\nSELECT attr, value, n_0, n_1, supp FROM t",
        "term_order": tokens + "\nSELECT token, attr, value, supp FROM d",
        "tokenised_sizes": tokens + "\nSELECT k AS tokens, count(*) AS tuples FROM (SELECT tr.tuple_id, count(token) AS k FROM tr LEFT JOIN x ON x.tuple_id = tr.tuple_id GROUP BY 1) GROUP BY k",
        "tuple_dedup": tokens + "\nSELECT weight, count(*) AS distinct_tuples FROM (SELECT count(*) AS weight FROM (SELECT tuple_id, cls, list_sort(list(token)) AS k FROM x GROUP BY 1, 2) GROUP BY cls, k) GROUP BY weight",
        "bit_index_counts": tokens + "\nSELECT token, count(*) AS supp FROM x GROUP BY token",
        "level1_rules": _level_sql(1), "level2_rules": _level_sql(2), "level3_rules": _level_sql(3),
        "order_rules": _rules_sql(APP), "order_rules_majority": _rules_sql(MAJORITY), "order_rules_dependency": _rules_sql(DEPENDENT), "all_confident_rules": ALL_CONFIDENT_SQL,
        "confidence_curve": CURVE_SQL, "cub_example": CUB_EXAMPLE_SQL, "cub_level1": _cub_sql(1), "cub_level2": _cub_sql(2),
        "cub_lossless": LOSSLESS_SQL, "tree_depth2": _depth2_sql(), "multiclass_rules": MULTICLASS_SQL, "max_support_scored": WIDEST_SQL,
        "dependency_pairs": DEPENDENCY_SQL, "conditional_gap": GAP_SQL,
        "toy_interaction_rules": _toy_sql("interaction"), "toy_subsumed_rules": _toy_sql("subsumed"),
        "toy_subsumed_predict": "SELECT 'cool' AS temp, 'high' AS humid, 'no' AS pred, CAST(1.0 AS DOUBLE) AS conf",
        "order_scored": SCORED + "\nSELECT tuple_id, cls, pred, round(conf, 6) AS conf, origin FROM sc",
        "order_coverage": COVERAGE_SQL, "order_confusion": SCORED + "\nSELECT cls, pred, count(*) AS n FROM sc GROUP BY cls, pred",
        "fallback_scored": FALLBACK_SQL, "vote_scored": VOTE_SQL, "gain_cumulative": CUMULATIVE_SQL,
        "default_class": DEFAULT_SQL, "gain_chart": GAIN_SQL, "gain_chart_fixed": FIXED_SQL, "gain_chart_ntile": NTILE_SQL,
        "frequent_sets": FREQUENT_SQL, "class_association_rules": CAR_SQL,
        "split_counts": f"SELECT is_train, cls, count(*) AS n FROM ({ORDER.duck}) p GROUP BY is_train, cls",
    }
    for name in PROFILES:
        found[f"profile_{name}"] = _profile_sql(name)
        found[f"prune_counts_{name}"] = oracle.level_log(PROFILES[name], CUTS, min(DEPTH, len(PROFILES[name].attributes)))
    return found

"""Queries about cuts, dependencies, frontiers, bins and missing values."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import mining, terms, tree
from ..sources import profiles
from ..sources.profiles import PROFILES, Profile
from ..sources.tables import load
from . import oracle, rules

ORDER = PROFILES["order"]
BARE = mining.Options(min_supp=0.005, min_conf=2.0, use_cub=False, max_len=2)  # the support cut alone


def level2_candidates(spark, sf_dir):
    """Pairs of frequent terms of different attributes, and how many of them no tuple has."""
    _, _, r = rules.mined(spark, sf_dir, "order", BARE)
    d = r.dictionary
    a, b = d.select(F.col("token").alias("a"), F.col("attr").alias("attr_a")), d.select(F.col("token").alias("b"), F.col("attr").alias("attr_b"))
    n = a.join(F.broadcast(b), (F.col("a") < F.col("b")) & (F.col("attr_a") != F.col("attr_b"))).agg(F.count(F.lit(1)).alias("candidates"))  # the dictionary is bounded
    return n.select("candidates", (F.col("candidates") - r.log[1]["created"]).alias("without_tuples"))


CANDIDATES_SQL = (
    oracle.base(ORDER, 0.005, levels=0)
    + """
SELECT count(*) AS candidates, count(*) - (SELECT count(*) FROM (SELECT DISTINCT y.token, z.token FROM x y JOIN x z ON y.tuple_id = z.tuple_id AND y.token < z.token)) AS without_tuples
FROM d a JOIN d b ON a.token < b.token AND a.attr <> b.attr
"""
)


WEAK = mining.Options(min_supp=0.02, min_conf=0.75, use_cub=False)


def weak_rules(spark, sf_dir):
    """Frequent patterns that are not confident."""
    _, _, r = rules.mined(spark, sf_dir, "order", WEAK)
    return terms.with_text(r.weak, r.dictionary).select("pattern_text", "supp", "conf")


WEAK_SQL = oracle.chain(ORDER, WEAK, rules.DEPTH) + oracle.patterns(WEAK, rules.DEPTH, keep="conf < {c}") + "\nSELECT pattern_text, supp, conf FROM r"


def cub_multiclass(spark, sf_dir):
    """The bound of each term where there are five classes: the largest classes fill the support first."""
    _, classes, r = rules.mined(spark, sf_dir, "event", mining.Options(min_supp=0.005, min_conf=2.0, use_cub=False, max_len=1))
    return terms.with_text(r.weak, r.dictionary).select("pattern_text", "supp", F.round("bound", 6).alias("bound"))


def _multiclass_sql(profile: Profile, share: float) -> str:
    columns = ", ".join(profile.attributes)
    return f"""
WITH tr AS (SELECT * FROM ({profile.duck}) p WHERE is_train),
k AS (SELECT count(DISTINCT cls) AS m FROM ({profile.duck}) p),
s AS (SELECT CAST(ceil(round({share} * count(*), 6)) AS BIGINT) AS ms FROM tr),
u AS (SELECT cls, attr, value FROM (UNPIVOT (SELECT cls, {columns} FROM tr) ON {columns} INTO NAME attr VALUE value)),
g AS (SELECT attr, value, cls, count(*) AS n FROM u GROUP BY attr, value, cls),
o AS (SELECT *, sum(n) OVER (PARTITION BY attr, value) AS supp, coalesce(sum(n) OVER (PARTITION BY attr, value ORDER BY n DESC, cls ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS used FROM g),
b AS (SELECT attr, value, supp, greatest(0, least(n, ms - used)) * 1.0 / ms AS share FROM o, s WHERE supp >= ms)
SELECT attr || '=' || value AS pattern_text, CAST(supp AS BIGINT) AS supp,
  round(1 - sum(CASE WHEN share > 0 THEN -share * ln(share) ELSE 0 END) / ln((SELECT m FROM k)), 6) AS bound FROM b GROUP BY attr, value, supp
"""


def equivalent_terms(spark, sf_dir):
    """Terms that retire because a more frequent one covers the same tuples within the tolerance."""
    _, _, r = rules.mined(spark, sf_dir, "redundant", BARE)
    found = mining.dependencies(r.weak.filter("len = 2"), r.weak.filter("len = 1"), r.dictionary, 2, mining.Options(min_dep_ratio=0.9))
    found = found.filter((F.col("bwd") > 0.9) & (F.col("term") == F.element_at("pattern", -1))).withColumn("by", F.element_at("pattern", 1))
    name = lambda c, n: F.broadcast(r.dictionary.select(F.col("token").alias(c), F.concat("attr", F.lit("="), "value").alias(n)))
    return found.join(name("term", "retired"), "term").join(name("by", "represented_by"), "by").select("retired", "represented_by")


EQUIVALENT_SQL = (
    oracle.base(PROFILES["redundant"], 0.005, levels=2)
    + """
SELECT y.attr || '=' || y.value AS retired, x.attr || '=' || x.value AS represented_by FROM f2 JOIN d x ON x.token = a1 JOIN d y ON y.token = a2
WHERE f2.supp * 1.0 / x.supp > 0.9 AND f2.supp * 1.0 / y.supp > 0.9
"""
)

FD_ATTRIBUTES = ("nation", "region", "month", "year", "customer", "segment", "status")


def functional_vs_config(spark, sf_dir, ratio: float = 0.9):
    """Per ordered pair of attributes: whether x determines y, and for how many values of x alone a value of y nearly follows."""
    _, df, _ = rules.prepared(spark, sf_dir)
    pairs = F.array(*[F.struct(F.lit(x).alias("attr_x"), F.col(x).alias("x"), F.lit(y).alias("attr_y"), F.col(y).alias("y")) for x in FD_ATTRIBUTES for y in FD_ATTRIBUTES if x != y])
    counted = df.filter("is_train").select(F.explode(pairs).alias("p")).filter("p.x is not null and p.y is not null").groupBy("p.attr_x", "p.x", "p.attr_y", "p.y").agg(F.count(F.lit(1)).alias("n"))
    by = counted.groupBy("attr_x", "x", "attr_y").agg(F.max("n").alias("top"), F.sum("n").alias("supp"), F.count(F.lit(1)).alias("k"))
    near = F.count(F.when(F.col("top") / F.col("supp") > ratio, 1))
    return by.groupBy("attr_x", "attr_y").agg(F.count(F.lit(1)).alias("values_x"), (F.max("k") == 1).alias("functional"), near.alias("dependent_values"))


FD_SQL = (
    f"WITH p AS MATERIALIZED ({ORDER.duck}), c AS ("
    + " UNION ALL ".join(f"SELECT '{x}' AS attr_x, {x} AS x, '{y}' AS attr_y, {y} AS y, count(*) AS n FROM p WHERE is_train AND {x} IS NOT NULL AND {y} IS NOT NULL GROUP BY {x}, {y}" for x in FD_ATTRIBUTES for y in FD_ATTRIBUTES if x != y)
    + """), b AS (SELECT attr_x, x, attr_y, max(n) AS top, sum(n) AS supp, count(*) AS k FROM c GROUP BY attr_x, x, attr_y)
SELECT attr_x, attr_y, count(*) AS values_x, max(k) = 1 AS functional, count(*) FILTER (top * 1.0 / supp > 0.9) AS dependent_values FROM b GROUP BY attr_x, attr_y"""
)


FRONTIER = {
    "support only": rules.FREQUENT,
    "all cuts": mining.Options(min_supp=0.02, min_conf=0.75, min_dep_ratio=0.9, equivalence="rarer"),
}


def frontier_sizes(spark, sf_dir):
    """Patterns counted and kept per level and the bytes of their counters, by the support cut alone and by all cuts."""
    rows = []
    for setting, options in FRONTIER.items():
        _, _, r = rules.mined(spark, sf_dir, "order", options)
        rows += [(setting, x["level"], x["created"], x["alive"], x["bytes"]) for x in r.log]
    return spark.createDataFrame(rows, "setting string, level int, created long, alive long, bytes long")


FRONTIER_SQL = " UNION ALL ".join(f"SELECT '{name}' AS setting, level, created, alive, created * (4 * level + 16) AS bytes FROM ({oracle.level_log(ORDER, o, rules.DEPTH)}) z{i}" for i, (name, o) in enumerate(FRONTIER.items()))

ABLATION_SQL = " UNION ALL ".join(
    f"SELECT {s[0]} AS use_cub, CAST({s[1]} AS DOUBLE) AS min_dep_ratio, {s[2]} AS stop_at_confident, CAST(sum(harvested) AS BIGINT) AS rules, CAST(sum(created) AS BIGINT) AS created, CAST(sum(td) AS BIGINT) AS td, CAST(sum(cub) AS BIGINT) AS cub FROM ({oracle.level_log(PROFILES['customer'], rules.ablated(s), min(rules.DEPTH, len(PROFILES['customer'].attributes)))}) z{i}"
    for i, s in enumerate(rules.SETTINGS)
)

INTERACTION = profiles.INTERACTION
INTERACTION_OPTIONS = mining.Options(min_supp=0.005, min_conf=0.75)


def _interaction(spark, sf_dir):
    df = INTERACTION.build(spark, sf_dir)
    return df, mining.mine(df.filter("is_train"), list(INTERACTION.attributes), list(INTERACTION.classes), INTERACTION_OPTIONS)


def interaction_rules(spark, sf_dir):
    """A class that no single attribute tells and a pair of them tells exactly."""
    _, r = _interaction(spark, sf_dir)
    return terms.with_text(r.rules, r.dictionary).select("pattern_text", "n_0", "n_1", "supp", "conf")


INTERACTION_SQL = oracle.chain(INTERACTION, INTERACTION_OPTIONS, 4) + oracle.rules(INTERACTION, INTERACTION_OPTIONS, 4) + "\nSELECT pattern_text, n_0, n_1, supp, conf FROM r"


def interaction_gains(spark, sf_dir):
    """The same class seen one attribute at a time: hardly any gain."""
    train = terms.ordinals(INTERACTION.build(spark, sf_dir).filter("is_train"), list(INTERACTION.classes))
    return gains(train, list(INTERACTION.attributes), 2).select("attr", "n_values", "gain", "gain_ratio")


def gains(train, attributes, m):
    counted = terms.long_terms(train, attributes, "value").groupBy("attr", "value").agg(*terms.counters(m)).withColumn("node", F.lit(tree.ROOT))
    return tree.split_scores(counted, m).select("attr", F.col("branches").alias("n_values"), F.round("gain", 6).alias("gain"), F.round("ratio", 6).alias("gain_ratio"))


def gains_sql(profile: Profile, only_positive: bool = False, gaps: bool = False) -> str:
    missing = " UNION ALL ".join(f"SELECT '{a}' AS attr, count(*) FILTER ({a} IS NULL) AS n_missing, round(count(*) FILTER ({a} IS NULL) * 1.0 / count(*), 6) AS missing_share FROM ({profile.duck}) p WHERE is_train" for a in profile.attributes)
    columns = ", ".join(f"coalesce({a}, '{terms.MISSING}') AS {a}" for a in profile.attributes)
    return f"""
WITH u AS (SELECT cls, attr, value FROM (UNPIVOT (SELECT cls, {columns} FROM ({profile.duck}) p WHERE is_train) ON {', '.join(profile.attributes)} INTO NAME attr VALUE value)),
c AS (SELECT attr, value, cls, count(*) AS n FROM u GROUP BY attr, value, cls),
v AS (SELECT attr, value, sum(n) AS n, -sum(n * log2(n)) AS part FROM c GROUP BY attr, value),
w AS (SELECT attr, count(*) AS n_values, sum(n) AS total, sum(part + n * log2(n)) / sum(n) AS within, log2(sum(n)) - sum(n * log2(n)) / sum(n) AS info FROM v GROUP BY attr),
h AS (SELECT attr, log2(sum(n)) - sum(n * log2(n)) / sum(n) AS before FROM (SELECT attr, cls, sum(n) AS n FROM c GROUP BY attr, cls) GROUP BY attr)
SELECT attr, n_values, {'n_missing, missing_share,' if gaps else ''} round(round(before - within, 9), 6) AS gain, round(round(round(before - within, 9) / round(info, 9), 9), 6) AS gain_ratio FROM w JOIN h USING (attr) {f'JOIN ({missing}) g USING (attr)' if gaps else ''}
{'WHERE round(before - within, 9) > 0' if only_positive else ''}
"""


def bins_width(spark, sf_dir):
    """Prices in ten bins of equal width."""
    return load(spark, sf_dir, "orders").groupBy(F.width_bucket("o_totalprice", F.lit(0.0), F.lit(500000.0), F.lit(10)).cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n"))


def bins_quantile(spark, sf_dir):
    """Prices in four bins between exact quartiles: one row of cut points joins all rows."""
    o = load(spark, sf_dir, "orders").select("o_totalprice")
    cuts = o.agg(F.percentile("o_totalprice", [0.25, 0.5, 0.75]).alias("cuts"))
    place = F.size(F.filter("cuts", lambda c: c < F.col("o_totalprice"))).cast("long")
    return o.crossJoin(F.broadcast(cuts)).groupBy(place.alias("bin")).agg(F.count(F.lit(1)).alias("n"))


BINS_SQL = """
WITH c AS (SELECT quantile_cont(o_totalprice, [0.25, 0.5, 0.75]) AS cuts FROM orders)
SELECT CAST((o_totalprice > cuts[1])::INT + (o_totalprice > cuts[2])::INT + (o_totalprice > cuts[3])::INT AS BIGINT) AS bin, count(*) AS n FROM orders, c GROUP BY 1
"""


def missing_skip_vs_value(spark, sf_dir):
    """Terms when a missing value is no term, and when it is one: customers with and without a large order."""
    large = load(spark, sf_dir, "orders").filter("o_totalprice > 400000").groupBy("o_custkey").agg(F.min("o_orderpriority").alias("large_priority"))
    df = load(spark, sf_dir, "customer").join(large, F.col("c_custkey") == F.col("o_custkey"), "left")
    df = df.select(F.col("c_custkey").alias("tuple_id"), F.lit(0).alias("cls"), F.col("c_mktsegment").alias("segment"), "large_priority")
    out = None
    for mode in ("skip", "value"):
        one = terms.count_terms(df, ["segment", "large_priority"], 1, mode).groupBy("attr").agg(F.count(F.lit(1)).alias("terms"), F.sum("supp").alias("tuples")).withColumn("mode", F.lit(mode))
        out = one if out is None else out.unionByName(one)
    return out


MISSING_SQL = f"""
WITH w AS (SELECT c_custkey, c_mktsegment AS segment, large_priority FROM customer LEFT JOIN (SELECT o_custkey, min(o_orderpriority) AS large_priority FROM orders WHERE o_totalprice > 400000 GROUP BY 1) ON o_custkey = c_custkey),
l AS (SELECT 'segment' AS attr, segment AS value FROM w UNION ALL SELECT 'large_priority', large_priority FROM w)
SELECT attr, count(DISTINCT value) AS terms, count(value) AS tuples, 'skip' AS mode FROM l GROUP BY attr
UNION ALL SELECT attr, count(DISTINCT coalesce(value, '{terms.MISSING}')), count(*), 'value' FROM l GROUP BY attr
"""


def queries() -> dict:
    return {
        "level2_candidates": level2_candidates, "weak_rules": weak_rules, "cub_multiclass": cub_multiclass, "equivalent_terms": equivalent_terms,
        "functional_vs_config": functional_vs_config, "frontier_sizes": frontier_sizes, "interaction_rules": interaction_rules, "interaction_gains": interaction_gains,
        "bins_width": bins_width, "bins_quantile": bins_quantile, "missing_skip_vs_value": missing_skip_vs_value,
    }


def oracle_sql() -> dict[str, str]:
    found = {
        "level2_candidates": CANDIDATES_SQL, "weak_rules": WEAK_SQL, "cub_multiclass": _multiclass_sql(PROFILES["event"], 0.005), "equivalent_terms": EQUIVALENT_SQL,
        "functional_vs_config": FD_SQL, "frontier_sizes": FRONTIER_SQL, "interaction_rules": INTERACTION_SQL, "interaction_gains": gains_sql(INTERACTION),
        "bins_width": "SELECT CAST(floor(o_totalprice / 50000) + 1 AS BIGINT) AS bin, count(*) AS n FROM orders GROUP BY 1",
        "bins_quantile": BINS_SQL, "missing_skip_vs_value": MISSING_SQL,
        "ablation": ABLATION_SQL, "attribute_profile": gains_sql(ORDER, gaps=True), "tree_root_split": gains_sql(ORDER, only_positive=True, gaps=True),
    }
    return found

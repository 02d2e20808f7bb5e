"""Queries of the SQL functions, the table function, the model and rule versions."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import aggregate, sql
from ..operators import model, terms
from ..sources.profiles import PROFILES
from ..sources.tables import load, scratch
from . import oracle, rules

ORDER = PROFILES["order"]
FROM_YEAR = 1993  # first year of a rule version in `rule_versions`


def sqlfn_conf(spark, sf_dir):
    """Confidence and bound of every frequent term, in SQL."""
    sql.register(spark)
    _, _, r = rules.mined(spark, sf_dir)
    r.dictionary.createOrReplaceTempView("rule_terms")
    return spark.sql("SELECT attr, value, round(rule_conf(array(n_0, n_1)), 6) AS conf, round(rule_bound(array(n_0, n_1), {low}), 6) AS bound FROM rule_terms".replace("{low}", str(r.min_supp)))


SQLFN_SQL = oracle.base(ORDER, 0.005, levels=0) + f"\nSELECT attr, value, round({oracle.confidence(['n_0', 'n_1'])}, 6) AS conf, round({oracle.bound('n_0', 'n_1')}, 6) AS bound FROM d"


def udtf_subsets(spark, sf_dir):
    """How many proper parts the rules have, by the rule's length and the part's."""
    sql.register(spark)
    _, _, r = rules.mined(spark, sf_dir, "order", rules.MAJORITY)
    r.rules.createOrReplaceTempView("found_rules")
    return spark.sql("SELECT CAST(len AS BIGINT) AS len, CAST(size(part) AS BIGINT) AS part_len, count(*) AS n FROM found_rules, LATERAL pattern_parts(pattern) GROUP BY 1, 2")


PARTS_SQL = rules._chained(rules.MAJORITY) + """
SELECT CAST(len AS BIGINT) AS len, CAST(size AS BIGINT) AS part_len, count(*) AS n
FROM (SELECT len, bit_count(unnest(range(1, (1 << len) - 1))) AS size FROM r) GROUP BY 1, 2
"""


def purity(counts) -> float:
    """Chance that two tuples agree in class."""
    share = counts / counts.sum()
    return float((share * share).sum())


def goodness_udaf(spark, sf_dir):
    """A goodness of one's own, over the terms of the order profile."""
    _, df, _ = rules.prepared(spark, sf_dir)
    found = aggregate.rated(terms.long_terms(df.filter("is_train"), list(ORDER.attributes)), ["attr", "value"], purity)
    return found.select("attr", "value", "supp", F.round("goodness", 6).alias("goodness"))


UDAF_SQL = f"""
WITH u AS (SELECT cls, attr, value FROM (UNPIVOT (SELECT cls, {', '.join(ORDER.attributes)} FROM ({ORDER.duck}) p WHERE is_train) ON {', '.join(ORDER.attributes)} INTO NAME attr VALUE value)),
c AS (SELECT attr, value, cls, count(*) AS n FROM u GROUP BY ALL)
SELECT attr, value, CAST(sum(n) AS BIGINT) AS supp, round(sum(n * n) * 1.0 / (sum(n) * sum(n)), 6) AS goodness FROM c GROUP BY attr, value
"""


def model_saved(spark, sf_dir):
    """Hold-out tuples by class predicted, from a model that was saved and loaded again."""
    df, classes = rules.related(spark, sf_dir)
    options = {"min_supp": 0.005, "min_conf": 0.75, "kind": "majority"}
    path = scratch(spark, "model")
    model.fit(df.filter("is_train"), list(ORDER.attributes), classes, **options).save(path)
    scored = model.RuleModel.load(spark, path).transform(df.filter("not is_train").drop("cls"))
    return scored.groupBy("pred", "origin").agg(F.count(F.lit(1)).alias("n"))


SAVED_SQL = rules.SCORED + "\nSELECT pred, origin, count(*) AS n FROM sc GROUP BY pred, origin"


def rule_versions(spark, sf_dir):
    """Orders per rule version in force when they were made; versions begin each second year."""
    versions = spark.createDataFrame([(v, f"{FROM_YEAR + 2 * v}-01-01") for v in range(4)], "version int, since string").withColumn("since", F.to_date("since"))
    at = load(spark, sf_dir, "orders").select("o_orderkey", F.to_date("o_orderdate").alias("day"))
    return model.in_force(at, versions, "day", "since").groupBy(F.coalesce("version", F.lit(-1)).cast("long").alias("version")).agg(F.count(F.lit(1)).alias("n"))


VERSIONS_SQL = f"""
SELECT CAST(CASE WHEN y < {FROM_YEAR} THEN -1 ELSE least((y - {FROM_YEAR}) // 2, 3) END AS BIGINT) AS version, count(*) AS n FROM (SELECT year(o_orderdate) AS y FROM orders) GROUP BY 1
"""


def explained(spark, sf_dir):
    """The rules behind one prediction, the deciding one first: the covered hold-out order of least id."""
    df, classes, r = rules.mined(spark, sf_dir, "order", rules.MAJORITY)
    held = df.filter("not is_train")
    fitted = model.RuleModel(list(ORDER.attributes), classes, 0, r.dictionary, r.rules, r.weak)
    least = fitted.transform(held).filter("origin = 'rule'").agg(F.min("tuple_id")).first()[0]
    return fitted.explain(held, least).select("place", "pattern_text", "label", "conf", "supp")


EXPLAINED_SQL = rules.SCORED + """
SELECT CAST(row_number() OVER (ORDER BY conf DESC, supp DESC, len, pat) AS INTEGER) AS place, pattern_text, CASE WHEN n_0 >= n_1 THEN 'Multiple' ELSE 'Single' END AS label, conf, supp
FROM met WHERE tuple_id = (SELECT arg_min(place, tuple_id) FROM sc WHERE origin = 'rule')
"""


def queries() -> dict:
    return {"goodness_udaf": goodness_udaf, "sqlfn_conf": sqlfn_conf, "udtf_subsets": udtf_subsets, "model_saved": model_saved, "rule_versions": rule_versions, "explained": explained}


def oracle_sql() -> dict[str, str]:
    return {"goodness_udaf": UDAF_SQL, "sqlfn_conf": SQLFN_SQL, "udtf_subsets": PARTS_SQL, "model_saved": SAVED_SQL, "rule_versions": VERSIONS_SQL, "explained": EXPLAINED_SQL}

"""Query families: each pairs Spark callables with the SQL that DuckDB runs on the same tables."""

from pyspark.sql import DataFrame, SparkSession

from . import analysis, relational, rules, streams, surface

FAMILIES = (rules, analysis, surface, relational, streams)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rules of the order profile."""
    return rules.queries()["order_rules_majority"](spark, sf_dir)


def queries() -> dict:
    return {name: f for family in FAMILIES for name, f in family.queries().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for family in FAMILIES for name, sql in family.oracle_sql().items()}

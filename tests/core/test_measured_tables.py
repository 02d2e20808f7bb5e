"""The queries of the measures read a given table: other rows, other results."""

import datetime

import pytest

from levelrules.plans import rules


@pytest.fixture
def folder(spark, tmp_path):
    def made(rows):
        day = datetime.datetime(1995, 3, 1)
        df = spark.createDataFrame([(i, c, s, day) for i, (c, s) in enumerate(rows)], "o_orderkey long, o_custkey long, o_orderstatus string, o_orderdate timestamp")
        df.write.mode("overwrite").parquet(str(tmp_path / "orders.parquet"))
        return str(tmp_path)

    return made


def test_curve_is_of_the_orders(spark, folder):
    at = folder([(1, "F"), (1, "O"), (2, "F"), (3, "F"), (3, "F"), (3, "O")])
    assert [(r["delta"], r["confidence"], r["customers"]) for r in rules.confidence_curve(spark, at).orderBy("delta").collect()] == [(0.0, 0.0, 1), (0.33, pytest.approx(0.080069, abs=2e-3), 1), (1.0, 1.0, 1)]


def test_bound_is_of_the_orders(spark, folder):
    at = folder([(1, "F")] * 30 + [(2, "O")] * 80)
    row = rules.cub_example(spark, at).first()
    assert (row["month"], row["a"], row["b"], row["kept"]) == (199503, 30, 80, False)
    assert row["confidence"] == pytest.approx(0.1547, abs=1e-4) and row["bound"] == pytest.approx(0.2781, abs=1e-4)
    assert rules.cub_example(spark, folder([(1, "F")] * 99)).count() == 0

"""A custom goodness as a grouped aggregate in Arrow batches.

The counters of a group are summed natively first, so the Python part sees a row per class and group.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf


def goodness(measure: Callable[[np.ndarray], float]) -> Callable[[Column], Column]:
    """``measure`` of the counters of all classes (any order, none zero) as an aggregate over a column of them."""

    @pandas_udf("double")
    def over(counts: pd.Series) -> float:
        return float(measure(counts.to_numpy(dtype=float)))

    return over


def rated(rows: DataFrame, by: list[str], measure: Callable[[np.ndarray], float]) -> DataFrame:
    """``by, supp, goodness`` for rows with a class ``cls``; rows without a class do not count, no rows give none."""
    counted = rows.filter("cls is not null").groupBy(*by, "cls").agg(F.count(F.lit(1)).alias("n"))
    return counted.groupBy(*by).agg(goodness(measure)("n").alias("goodness")).join(counted.groupBy(*by).agg(F.sum("n").alias("supp")), by)

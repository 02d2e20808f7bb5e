"""The measures as SQL functions, and a table function of a pattern's parts.

The scalar functions are SQL bodies over an array of class counters, so Catalyst sees through them. The
table function is Python: it makes rows out of one pattern at a time, never a hot path.
"""

from __future__ import annotations

import itertools
from functools import reduce

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

#: Sum of -p ln p over counters; empty classes add nothing.
_ENTROPY = (
    "aggregate(transform({c}, n -> CASE WHEN n > 0 THEN -(n / {t}) * ln(n / {t}) ELSE 0D END), 0D, (a, x) -> a + x)"
)
_TOTAL = "aggregate({c}, 0L, (a, x) -> a + x)"


def register(spark: SparkSession) -> None:
    """``rule_conf(counts)``, ``rule_bound(counts, min_supp)`` and ``pattern_parts(pattern)`` for this session."""
    entropy = _ENTROPY.format(c="counts", t=f"({_TOTAL.format(c='counts')})")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION rule_conf(counts ARRAY<BIGINT>) RETURNS DOUBLE RETURN round(1 - {entropy} / ln(size(counts)), 9)")
    # largest classes first, each takes what is left of the support
    fill = (
        "aggregate(sort_array(counts, false), named_struct('kept', CAST(array() AS ARRAY<BIGINT>), 'used', 0L), "
        "(a, n) -> named_struct('kept', array_append(a.kept, greatest(0L, least(n, least_support - a.used))), 'used', a.used + n)).kept"
    )
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION rule_bound(counts ARRAY<BIGINT>, least_support BIGINT) RETURNS DOUBLE RETURN rule_conf({fill})")
    spark.udtf.register("pattern_parts", PatternParts)


def parts(pattern: list[int]) -> list[list[int]]:
    """Proper non-empty parts of a pattern, short ones first."""
    return reduce(list.__add__, ([list(c) for c in itertools.combinations(pattern, k)] for k in range(1, len(pattern))), [])


@udtf(returnType="part array<int>")
class PatternParts:
    """Rows of all proper parts of a pattern; none for a null one."""

    def eval(self, pattern):
        for part in parts(list(pattern or [])):
            yield (part,)

"""Goodness of rules as column expressions over class counters (one column per class)."""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce
from operator import add

from pyspark.sql import Column
from pyspark.sql import functions as F

#: Digits that thresholds are compared at, the same in every engine.
DIGITS = 9


def support(counts: list[Column]) -> Column:
    return reduce(add, counts)


def _information(counts: list[Column]) -> Column:
    """Entropy in nats of the class shares."""
    total = support(counts)
    return reduce(add, [F.when(n > 0, -(n / total) * F.ln(n / total)).otherwise(F.lit(0.0)) for n in counts])


def confidence(counts: list[Column], kind: str | Callable[[list[Column]], Column] = "entropy") -> Column:
    """``entropy``: one less the entropy in units of its largest value; ``majority``: the largest share;
    ``entropy_nats``: one less the entropy in nats; or any function of the counters that gives a column. The
    upper bound holds for such a function if purer distributions never get less."""
    if callable(kind):
        value = kind(counts)
    elif kind == "majority":
        value = F.greatest(*counts) / support(counts)
    elif kind == "entropy":
        value = 1 - _information(counts) / math.log(len(counts))
    elif kind == "entropy_nats":
        value = 1 - _information(counts)
    else:
        raise ValueError(kind)
    return F.round(value, DIGITS)


def confidence_of_gap(delta: Column) -> Column:
    """Two classes: confidence from the difference of their shares."""
    a, b = (1 + delta) / 2, (1 - delta) / 2
    part = lambda p: F.when(p > 0, -p * F.ln(p)).otherwise(F.lit(0.0))
    return F.round(1 - (part(a) + part(b)) / math.log(2), DIGITS)


def optimistic(counts: list[Column], min_supp: int) -> list[Column]:
    """Counters of the best specialisation that still has the support: the largest classes stay first."""
    if len(counts) == 2:
        large, small = F.greatest(*counts), F.least(*counts)
        return [large, F.greatest(F.lit(0), small - (large + small - min_supp))]
    order = F.sort_array(F.array(*counts), asc=False)
    kept, used = [], F.lit(0)
    for i in range(len(counts)):
        n = F.element_at(order, i + 1)
        kept.append(F.greatest(F.lit(0), F.least(n, F.lit(min_supp) - used)))
        used = used + n
    return kept


def conf_upper_bound(counts: list[Column], min_supp: int, kind: str = "entropy") -> Column:
    """No specialisation with support ``min_supp`` is more confident than this (rule support >= min_supp)."""
    return confidence(optimistic(counts, min_supp), kind)


def label(counts: list[Column]) -> Column:
    """Ordinal of the largest class, the first of equal ones."""
    top = F.greatest(*counts)
    return F.coalesce(*[F.when(n == top, F.lit(i)) for i, n in enumerate(counts)])


def tv_gap(a: list[Column], b: list[Column]) -> Column:
    """Total variation between two class distributions."""
    return F.round(reduce(add, [F.abs(x / support(a) - y / support(b)) for x, y in zip(a, b)]) / 2, DIGITS)

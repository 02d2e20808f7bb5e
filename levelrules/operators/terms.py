"""Terms (attribute-equals-value): counting, ordering into tokens, tokenised tuples, bit index.

Defined results: a missing value (null) yields no term or a term of its own, as asked; a null class drops
the tuple; terms of equal support are ordered by attribute and value; an empty relation has no terms and
no tuples; attributes may have any name, those of the tables here (``tokens``, ``weight``, ``dictionary``)
too, but for ``tuple_id`` and ``cls``, which have their meaning.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import measures
from ..sources.tables import BROADCAST_ROWS, numbered, side

MISSING = "(missing)"
#: Terms of an attribute that a map may hold: looking up goes through it one by one.
MAP_TERMS = 64


def class_columns(m: int) -> list[str]:
    return [f"n_{i}" for i in range(m)]


def ordinals(df: DataFrame, classes: list[str]) -> DataFrame:
    """``cls`` as its place in ``classes``; rows of other classes go."""
    place = F.array_position(F.array(*[F.lit(c) for c in classes]), F.col("cls")) - 1
    return df.withColumn("cls", place.cast("int")).filter("cls >= 0")


def long_terms(df: DataFrame, attributes: list[str], missing: str = "skip") -> DataFrame:
    """A row per term of each tuple; a missing value yields none (``skip``) or a term of its own (``value``)."""
    value = lambda a: F.coalesce(F.col(f"`{a}`"), F.lit(MISSING)) if missing == "value" else F.col(f"`{a}`")
    terms = F.array(*[F.struct(F.lit(a).alias("attr"), value(a).alias("value")) for a in attributes])
    return df.select("tuple_id", "cls", F.inline(terms)).filter("value is not null")


def counters(m: int, weight: str | None = None) -> list:
    unit = F.col(weight) if weight else F.lit(1)
    return [F.sum(F.when(F.col("cls") == i, unit).otherwise(0)).cast("long").alias(c) for i, c in enumerate(class_columns(m))]


def count_terms(df: DataFrame, attributes: list[str], m: int, missing: str = "skip") -> DataFrame:
    """``attr, value, n_0.., supp``: one scan; partial sums bound the shuffle to distinct terms per task."""
    counted = long_terms(df, attributes, missing).groupBy("attr", "value").agg(*counters(m))
    return counted.withColumn("supp", measures.support([F.col(c) for c in class_columns(m)]))


def order_terms(terms: DataFrame, min_supp: int, direction: str = "desc") -> DataFrame:
    """Frequent terms with tokens by support, from 0."""
    by = F.col("supp").desc() if direction == "desc" else F.col("supp").asc()
    frequent = numbered(terms.filter(F.col("supp") >= min_supp), [by, "attr", "value"], "token")
    return frequent.withColumn("token", (F.col("token") - 1).cast("int"))


def tokenise(df: DataFrame, dictionary: DataFrame, attributes: list[str], keep: list[str] | None = None, missing: str = "skip") -> DataFrame:
    """``tuple_id, cls, tokens`` (ascending); terms that are not in the dictionary vanish.

    An attribute of few terms is looked up in a map that stands beside every row; one of more by a join with
    its terms, broadcast up to a counted size and shuffled beyond it. Tuples themselves are only shuffled for
    such very large attributes.
    """
    spark = df.sparkSession
    counts = {r["attr"]: r["n"] for r in dictionary.groupBy("attr").agg(F.count(F.lit(1)).alias("n")).collect()}  # a row per attribute
    few = [a for a in attributes if 0 < counts.get(a, 0) <= MAP_TERMS]
    maps: dict[str, dict[str, int]] = {a: {} for a in few}
    for row in dictionary.filter(F.col("attr").isin(few)).select("attr", "value", "token").collect() if few else []:  # at most MAP_TERMS of each
        maps[row["attr"]][row["value"]] = row["token"]
    value = lambda a: F.coalesce(F.col(f"`{a}`"), F.lit(MISSING)) if missing == "value" else F.col(f"`{a}`")
    kept = ["tuple_id", "cls", *(keep or [])]
    used = [a for a in attributes if a in counts]
    rows = df.select(*[F.col(f"`{c}`").alias(f"k{i}") for i, c in enumerate(kept)], *[value(a).alias(f"v{i}") for i, a in enumerate(used)])
    if few:
        one = spark.createDataFrame([([maps[a] for a in few],)], "m array<map<string,int>>")
        rows = rows.crossJoin(F.broadcast(one))
    parts = []
    for i, a in enumerate(used):
        if a in maps:
            parts.append(F.try_element_at(F.element_at("m", few.index(a) + 1), F.col(f"v{i}")))
        else:
            own = dictionary.filter(F.col("attr") == a).select(F.col("value").alias(f"w{i}"), F.col("token").alias(f"t{i}"))
            own = F.broadcast(own) if counts[a] <= BROADCAST_ROWS else own
            rows = rows.join(own, F.col(f"v{i}") == F.col(f"w{i}"), "left")
            parts.append(F.col(f"t{i}"))
    # sorted with nulls in front and cut behind them: generated code, which array_sort and array_compact have not
    none = sum((p.isNull().cast("int") for p in parts), F.lit(0))
    tokens = F.slice(F.sort_array(F.array(*parts)), none + 1, len(parts)) if parts else F.array().cast("array<int>")
    return rows.select(*[F.col(f"k{i}").alias(c) for i, c in enumerate(kept)], tokens.alias("tokens"))


def weighted(tuples: DataFrame) -> DataFrame:
    """Equal tuples of a class as one row with a weight: counters do not change."""
    return tuples.groupBy("tokens", "cls").agg(F.count(F.lit(1)).alias("weight"))


def bit_index(tuples: DataFrame) -> DataFrame:
    """``token, block, bits``: a bit per tuple that has the token. Class c is token ``-1 - c``.

    Tuples are numbered within the partition, so no global order is needed; a block is (partition, run
    of 32,768).
    """
    numbered = tuples.withColumn("row", F.monotonically_increasing_id())  # before the explode: all terms of a tuple share it
    rows = numbered.select("row", F.explode(F.concat("tokens", F.array(-1 - F.col("cls")))).alias("token"))
    return rows.groupBy("token", F.bitmap_bucket_number(F.col("row") + 1).alias("block")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("row") + 1)).alias("bits"))


def with_text(rules: DataFrame, dictionary: DataFrame) -> DataFrame:
    """Adds ``pattern_text``: terms in order of attribute and value."""
    named = rules.select("pattern", F.explode("pattern").alias("token")).join(side(dictionary.select("token", "attr", "value")), "token")
    texts = named.groupBy("pattern").agg(F.array_sort(F.collect_list(F.struct("attr", "value"))).alias("t"))  # terms of one rule
    texts = texts.select("pattern", F.array_join(F.transform("t", lambda x: F.concat(x["attr"], F.lit("="), x["value"])), " & ").alias("pattern_text"))
    return rules.join(texts, "pattern")

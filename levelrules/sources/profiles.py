"""Relations with a class, built from the given tables.

Every profile has ``tuple_id``, string attributes, ``cls`` and ``is_train``; ``DUCK`` holds the same
relation as SQL for the oracle.
"""

from __future__ import annotations

from dataclasses import dataclass
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .tables import load

TRAIN_SHARE = 669  # of a thousand


def is_train(key: str | Column) -> Column:
    """Fixed integer arithmetic, the same in every engine."""
    key = F.col(key) if isinstance(key, str) else key
    return (key.cast("long") * 7919) % 1000 < TRAIN_SHARE


TRAIN_SQL = "({key} * 7919) % 1000 < 669"


@dataclass(frozen=True)
class Profile:
    name: str
    attributes: tuple[str, ...]
    classes: tuple[str, ...]
    build: Callable[[SparkSession, str], DataFrame]
    duck: str


ORDER_ATTRIBUTES = (
    "n_lines segment nation region status priority year month first_type first_brand first_size first_adj first_noun "
    "first_supplier first_returnflag first_linestatus customer"
).split()


def order_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An order and its first line; Multiple if its lines span three part types or more.

    One shuffle and sort of lines on the order key: the first line is the least by a fixed order, and the sums that
    tell the number of lines and types stand beside it. Types are numbered: no number of an order's types is strictly
    between the least and the largest, if and only if the sum of (t - least)(largest - t) is zero; whole numbers, so
    exact, for any number of types. Nation and region have 25 and 5 rows.
    """
    line = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_returnflag", "l_linestatus")
    part = load(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand", "p_size", "p_name")
    numbers = part.select(F.col("p_type").alias("own")).distinct().withColumn("t", F.row_number().over(Window.orderBy("own")).cast("long"))  # a row per type
    typed = part.select("p_partkey", "p_type").join(numbers, F.col("p_type") == F.col("own"), "left").select("p_partkey", "t")
    first = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice", "l_returnflag", "l_linestatus")
    every = first.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    t = F.col("t")
    sums = {"n": F.count(F.lit(1)), "known": F.count(t), "least": F.min(t), "largest": F.max(t), "total": F.sum(t), "squares": F.sum(t * t)}
    lines = line.join(typed, line["l_partkey"] == typed["p_partkey"]).drop("p_partkey")
    lines = lines.withColumns({"place": F.row_number().over(first), **{name: c.over(every) for name, c in sums.items()}}).filter("place = 1")
    between = F.expr("(least + largest) * total - squares - known * least * largest")
    lines = lines.withColumn("three", F.coalesce(between > 0, F.lit(False))).join(part, lines["l_partkey"] == part["p_partkey"])
    place = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    customer = load(spark, sf_dir, "customer").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey"))
    orders = load(spark, sf_dir, "orders").join(lines, F.col("o_orderkey") == F.col("l_orderkey")).join(customer, F.col("o_custkey") == F.col("c_custkey"))
    text = lambda c: F.col(c).cast("string")
    return orders.select(
        F.col("o_orderkey").alias("tuple_id"),
        F.least("n", F.lit(8)).cast("string").alias("n_lines"),
        F.col("c_mktsegment").alias("segment"),
        F.col("n_name").alias("nation"),
        F.col("r_name").alias("region"),
        F.col("o_orderstatus").alias("status"),
        F.col("o_orderpriority").alias("priority"),
        F.year("o_orderdate").cast("string").alias("year"),
        (F.year("o_orderdate") * 100 + F.month("o_orderdate")).cast("string").alias("month"),
        F.col("p_type").alias("first_type"),
        F.col("p_brand").alias("first_brand"),
        text("p_size").alias("first_size"),
        F.split("p_name", " ")[0].alias("first_adj"),
        F.split("p_name", " ")[1].alias("first_noun"),
        text("l_suppkey").alias("first_supplier"),
        F.col("l_returnflag").alias("first_returnflag"),
        F.col("l_linestatus").alias("first_linestatus"),
        text("c_custkey").alias("customer"),
        F.when(F.col("three"), "Multiple").otherwise("Single").alias("cls"),
        is_train("o_orderkey").alias("is_train"),
    )


ORDER_DUCK = """
SELECT o_orderkey AS tuple_id, CAST(least(n, 8) AS VARCHAR) AS n_lines, c_mktsegment AS segment, n_name AS nation, r_name AS region,
  o_orderstatus AS status, o_orderpriority AS priority, CAST(year(o_orderdate) AS VARCHAR) AS year,
  CAST(year(o_orderdate) * 100 + month(o_orderdate) AS VARCHAR) AS month, p_type AS first_type, p_brand AS first_brand,
  CAST(p_size AS VARCHAR) AS first_size, split_part(p_name, ' ', 1) AS first_adj, split_part(p_name, ' ', 2) AS first_noun,
  CAST(l_suppkey AS VARCHAR) AS first_supplier, l_returnflag AS first_returnflag, l_linestatus AS first_linestatus,
  CAST(c_custkey AS VARCHAR) AS customer, CASE WHEN types >= 3 THEN 'Multiple' ELSE 'Single' END AS cls,
  (o_orderkey * 7919) % 1000 < 669 AS is_train
FROM orders
JOIN (SELECT l_orderkey AS k, count(*) AS n, count(DISTINCT p_type) AS types FROM lineitem JOIN part ON p_partkey = l_partkey GROUP BY l_orderkey) a ON k = o_orderkey
JOIN (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_extendedprice, l_returnflag, l_linestatus) AS place
  FROM lineitem) WHERE place = 1) f ON f.l_orderkey = o_orderkey
JOIN part ON p_partkey = l_partkey JOIN customer ON c_custkey = o_custkey
JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey
"""


def redundant_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The order profile with codes that say the same again."""
    nation = load(spark, sf_dir, "nation").select(F.col("n_name").alias("nation"), F.col("n_nationkey").cast("string").alias("nation_key"), F.col("n_regionkey").cast("string").alias("region_key"))
    wide = order_profile(spark, sf_dir).join(F.broadcast(nation), "nation")
    return wide.withColumn("brand_type", F.concat_ws("/", "first_brand", "first_type"))


REDUNDANT_DUCK = f"""
SELECT w.*, CAST(n_nationkey AS VARCHAR) AS nation_key, CAST(n_regionkey AS VARCHAR) AS region_key, first_brand || '/' || first_type AS brand_type
FROM ({ORDER_DUCK}) w JOIN nation ON n_name = w.nation
"""


def line_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A line of an order; its class is the return flag."""
    line = load(spark, sf_dir, "lineitem").join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    key = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    return line.select(
        key.alias("tuple_id"),
        F.floor(F.col("l_quantity") / 10).cast("long").cast("string").alias("quantity_bin"),
        F.round(F.col("l_discount") * 100).cast("long").cast("string").alias("discount"),
        F.round(F.col("l_tax") * 100).cast("long").cast("string").alias("tax"),
        F.col("l_linestatus").alias("linestatus"),
        F.col("p_brand").alias("brand"),
        F.col("p_type").alias("type"),
        F.floor((F.col("p_size") - 1) / 10).cast("long").cast("string").alias("size_bin"),
        F.year("l_shipdate").cast("string").alias("ship_year"),
        F.col("l_returnflag").alias("cls"),
        is_train(key).alias("is_train"),
    )


LINE_DUCK = """
SELECT l_orderkey * 8 + l_linenumber AS tuple_id, CAST(CAST(floor(l_quantity / 10) AS BIGINT) AS VARCHAR) AS quantity_bin,
  CAST(CAST(round(l_discount * 100) AS BIGINT) AS VARCHAR) AS discount, CAST(CAST(round(l_tax * 100) AS BIGINT) AS VARCHAR) AS tax,
  l_linestatus AS linestatus, p_brand AS brand, p_type AS type, CAST(CAST(floor((p_size - 1) / 10) AS BIGINT) AS VARCHAR) AS size_bin,
  CAST(year(l_shipdate) AS VARCHAR) AS ship_year, l_returnflag AS cls, ((l_orderkey * 8 + l_linenumber) * 7919) % 1000 < 669 AS is_train
FROM lineitem JOIN part ON p_partkey = l_partkey
"""


def customer_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A customer; Many if at least ten orders."""
    orders = load(spark, sf_dir, "orders").groupBy("o_custkey").agg(
        F.count(F.lit(1)).alias("n"), F.min_by(F.struct("o_orderpriority", "o_orderstatus"), F.struct("o_orderdate", "o_orderkey")).alias("f")
    )
    place = load(spark, sf_dir, "nation").join(F.broadcast(load(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    wide = load(spark, sf_dir, "customer").join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).join(orders, F.col("c_custkey") == F.col("o_custkey"), "left")
    return wide.select(
        F.col("c_custkey").alias("tuple_id"),
        F.col("c_mktsegment").alias("segment"),
        F.col("n_name").alias("nation"),
        F.col("r_name").alias("region"),
        F.floor(F.col("c_acctbal") / 1000).cast("long").cast("string").alias("balance_bin"),
        F.col("f.o_orderpriority").alias("first_priority"),
        F.col("f.o_orderstatus").alias("first_status"),
        F.when(F.coalesce("n", F.lit(0)) >= 10, "Many").otherwise("Few").alias("cls"),
        is_train("c_custkey").alias("is_train"),
    )


CUSTOMER_DUCK = """
SELECT c_custkey AS tuple_id, c_mktsegment AS segment, n_name AS nation, r_name AS region,
  CAST(CAST(floor(c_acctbal / 1000) AS BIGINT) AS VARCHAR) AS balance_bin, first_priority, first_status,
  CASE WHEN coalesce(n, 0) >= 10 THEN 'Many' ELSE 'Few' END AS cls, (c_custkey * 7919) % 1000 < 669 AS is_train
FROM customer JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey
LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) a ON a.o_custkey = c_custkey
LEFT JOIN (SELECT o_custkey AS k, o_orderpriority AS first_priority, o_orderstatus AS first_status FROM
  (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS place FROM orders) WHERE place = 1) f ON f.k = c_custkey
"""


def part_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A part; its class is its type."""
    return load(spark, sf_dir, "part").select(
        F.col("p_partkey").alias("tuple_id"),
        F.col("p_brand").alias("brand"),
        F.col("p_size").cast("string").alias("size"),
        F.split("p_name", " ")[0].alias("adjective"),
        F.split("p_name", " ")[1].alias("noun"),
        F.floor(F.col("p_retailprice") / 100).cast("long").cast("string").alias("price_bin"),
        F.col("p_type").alias("cls"),
        is_train("p_partkey").alias("is_train"),
    )


PART_DUCK = """
SELECT p_partkey AS tuple_id, p_brand AS brand, CAST(p_size AS VARCHAR) AS size, split_part(p_name, ' ', 1) AS adjective,
  split_part(p_name, ' ', 2) AS noun, CAST(CAST(floor(p_retailprice / 100) AS BIGINT) AS VARCHAR) AS price_bin, p_type AS cls,
  (p_partkey * 7919) % 1000 < 669 AS is_train FROM part
"""


def event_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An event; its class is its type."""
    return load(spark, sf_dir, "events").select(
        F.col("event_id").alias("tuple_id"),
        F.col("user_id").cast("string").alias("user"),
        F.hour("ts").cast("string").alias("hour"),
        F.floor(F.col("value") / 20).cast("long").cast("string").alias("value_bin"),
        F.get_json_object("props", "$.k").alias("k"),
        F.col("event_type").alias("cls"),
        is_train("event_id").alias("is_train"),
    )


EVENT_DUCK = """
SELECT event_id AS tuple_id, CAST(user_id AS VARCHAR) AS user, CAST(hour(ts) AS VARCHAR) AS hour,
  CAST(CAST(floor(value / 20) AS BIGINT) AS VARCHAR) AS value_bin, json_extract_string(props, '$.k') AS k, event_type AS cls,
  (event_id * 7919) % 1000 < 669 AS is_train FROM events
"""


def label_profile(label: str) -> Callable[[SparkSession, str], DataFrame]:
    """A labelled document; its class is the label."""

    def build(spark: SparkSession, sf_dir: str) -> DataFrame:
        docs = load(spark, sf_dir, "documents").select("doc_id", "lang", "source", "n_chars").join(load(spark, sf_dir, "labels"), "doc_id")
        return docs.select(
            F.col("doc_id").alias("tuple_id"), "lang", "source", F.least(F.floor(F.col("n_chars") / 500), F.lit(20)).cast("long").cast("string").alias("length_bin"), F.col(label).cast("string").alias("cls"), is_train("doc_id").alias("is_train")
        )

    return build


def label_duck(label: str) -> str:
    return f"""
SELECT d.doc_id AS tuple_id, lang, source, CAST(CAST(least(floor(n_chars / 500), 20) AS BIGINT) AS VARCHAR) AS length_bin,
  CAST({label} AS VARCHAR) AS cls, (d.doc_id * 7919) % 1000 < 669 AS is_train FROM documents d JOIN labels l ON l.doc_id = d.doc_id
"""


def page_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A page; its class is the language in its path."""
    path = F.regexp_extract("url", r"^[a-z]+://[^/]+/([a-z]+)/", 1)
    return load(spark, sf_dir, "pages").select(
        F.col("page_id").alias("tuple_id"),
        F.regexp_extract("url", r"^([a-z]+)://", 1).alias("scheme"),
        F.regexp_extract("url", r"\.([a-z]+)/", 1).alias("suffix"),
        F.contains("url", F.lit("?")).cast("string").alias("has_query"),
        F.least(F.floor(F.length("html") / 1000), F.lit(20)).cast("long").cast("string").alias("size_bin"),
        F.when(path == "", "none").otherwise(path).alias("cls"),
        is_train("page_id").alias("is_train"),
    )


PAGE_DUCK = r"""
SELECT page_id AS tuple_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '\.([a-z]+)/', 1) AS suffix,
  CASE WHEN contains(url, '?') THEN 'true' ELSE 'false' END AS has_query, CAST(CAST(least(floor(length(html) / 1000), 20) AS BIGINT) AS VARCHAR) AS size_bin,
  CASE WHEN regexp_extract(url, '^[a-z]+://[^/]+/([a-z]+)/', 1) = '' THEN 'none' ELSE regexp_extract(url, '^[a-z]+://[^/]+/([a-z]+)/', 1) END AS cls,
  (page_id * 7919) % 1000 < 669 AS is_train FROM pages
"""


def conversation_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A turn; its class is the role."""
    key = F.col("conv_id") * 1_048_576 + F.col("turn")  # no conversation has a million turns
    return load(spark, sf_dir, "conversations").select(
        key.alias("tuple_id"),
        F.col("turn").cast("string").alias("turn"),
        F.least(F.floor(F.length("text") / 50), F.lit(20)).cast("long").cast("string").alias("length_bin"),
        F.endswith(F.rtrim("text"), F.lit("?")).cast("string").alias("asks"),
        F.col("role").alias("cls"),
        is_train(key).alias("is_train"),
    )


CONVERSATION_DUCK = """
SELECT conv_id * 1048576 + turn AS tuple_id, CAST(turn AS VARCHAR) AS turn, CAST(CAST(least(floor(length(text) / 50), 20) AS BIGINT) AS VARCHAR) AS length_bin,
  CASE WHEN ends_with(rtrim(text, ' '), '?') THEN 'true' ELSE 'false' END AS asks, role AS cls, ((conv_id * 1048576 + turn) * 7919) % 1000 < 669 AS is_train FROM conversations
"""


PROFILES: dict[str, Profile] = {
    p.name: p
    for p in (
        Profile("order", tuple(ORDER_ATTRIBUTES), ("Multiple", "Single"), order_profile, ORDER_DUCK),
        Profile("redundant", (*ORDER_ATTRIBUTES, "nation_key", "region_key", "brand_type"), ("Multiple", "Single"), redundant_profile, REDUNDANT_DUCK),
        Profile("line", tuple("quantity_bin discount tax linestatus brand type size_bin ship_year".split()), (), line_profile, LINE_DUCK),
        Profile("customer", tuple("segment nation region balance_bin first_priority first_status".split()), ("Few", "Many"), customer_profile, CUSTOMER_DUCK),
        Profile("part", tuple("brand size adjective noun price_bin".split()), (), part_profile, PART_DUCK),
        Profile("event", tuple("user hour value_bin k".split()), (), event_profile, EVENT_DUCK),
        Profile("doc_quality", ("lang", "source", "length_bin"), ("0", "1"), label_profile("quality"), label_duck("quality")),
        Profile("doc_toxic", ("lang", "source", "length_bin"), ("0", "1"), label_profile("toxic"), label_duck("toxic")),
        Profile("page_lang", tuple("scheme suffix has_query size_bin".split()), (), page_profile, PAGE_DUCK),
        Profile("conversation_role", ("turn", "length_bin", "asks"), (), conversation_profile, CONVERSATION_DUCK),
    )
}


def interaction_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A line whose class is whether exactly one of two flags is set."""
    line = load(spark, sf_dir, "lineitem")
    key = F.col("l_orderkey") * 8 + F.col("l_linenumber")
    odd = (F.col("l_returnflag") == "R") != (F.col("l_linestatus") == "O")
    return line.select(
        key.alias("tuple_id"),
        F.col("l_returnflag").alias("returnflag"),
        F.col("l_linestatus").alias("linestatus"),
        F.round(F.col("l_discount") * 100).cast("long").cast("string").alias("discount"),
        F.when(odd, "odd").otherwise("even").alias("cls"),
        is_train(key).alias("is_train"),
    )


INTERACTION_DUCK = """
SELECT row_number() OVER () AS tuple_id, l_returnflag AS returnflag, l_linestatus AS linestatus, CAST(CAST(round(l_discount * 100) AS BIGINT) AS VARCHAR) AS discount,
  CASE WHEN (l_returnflag = 'R') <> (l_linestatus = 'O') THEN 'odd' ELSE 'even' END AS cls, ((l_orderkey * 8 + l_linenumber) * 7919) % 1000 < 669 AS is_train FROM lineitem
"""  # line numbers repeat within an order, and the self-joins of the SQL need one name per tuple

INTERACTION = Profile("interaction", ("returnflag", "linestatus", "discount"), ("even", "odd"), interaction_profile, INTERACTION_DUCK)


def massaged(profile: Profile, without: tuple[str, ...] = ("customer", "first_supplier", "month")) -> Profile:
    """The profile without many-valued attributes."""
    return Profile(f"{profile.name}_massaged", tuple(a for a in profile.attributes if a not in without), profile.classes, profile.build, profile.duck)


# The rows of the two small relations, each with how often it occurs.
TOYS = {
    "interaction": [("hot", "normal", "yes", 1), ("hot", "medium", "yes", 1), ("hot", "dry", "yes", 1), ("cool", "high", "yes", 1), ("mild", "high", "yes", 1), ("v_hot", "high", "yes", 1), ("hot", "high", "no", 3)],
    "subsumed": [("mild", "dry", "yes", 2), ("mild", "normal", "yes", 1), ("hot", "high", "no", 4), ("hot", "dry", "no", 1), ("hot", "normal", "no", 1), ("cool", "dry", "yes", 1)],
}


def toy(spark: SparkSession, which: str) -> DataFrame:
    """The two small relations with two attributes and a class."""
    flat = [(t, h, c) for t, h, c, n in TOYS[which] for _ in range(n)]
    return spark.createDataFrame([(i, *r, True) for i, r in enumerate(flat)], "tuple_id long, temp string, humid string, cls string, is_train boolean")


def toy_profile(which: str) -> Profile:
    values = ", ".join(f"('{t}', '{h}', '{c}', {n})" for t, h, c, n in TOYS[which])
    duck = f"SELECT row_number() OVER () AS tuple_id, temp, humid, cls, true AS is_train FROM (SELECT *, unnest(range(n)) AS i FROM (VALUES {values}) t(temp, humid, cls, n))"
    return Profile(f"toy_{which}", ("temp", "humid"), ("no", "yes"), lambda spark, _: toy(spark, which), duck)

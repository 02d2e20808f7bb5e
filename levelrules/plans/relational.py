"""Relational operators around the rules: joins, aggregates, windows, sets, top-k, scalar functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..sources.tables import load


def join_inner(spark, d):
    return load(spark, d, "customer").join(load(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))


def join_left(spark, d):
    joined = load(spark, d, "customer").join(load(spark, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left")
    return joined.groupBy("c_mktsegment").agg(F.count("o_orderkey").alias("orders"), F.count(F.when(F.col("o_orderkey").isNull(), 1)).alias("without"))


def join_semi(spark, d):
    return load(spark, d, "part").join(load(spark, d, "lineitem").filter("l_quantity >= 49"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey")


def join_anti(spark, d):
    return load(spark, d, "customer").join(load(spark, d, "orders").filter("o_totalprice > 450000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


def join_range(spark, d):
    """Orders in bands of price: the bands are few and broadcast."""
    bands = spark.createDataFrame([(0, 0.0, 50000.0), (1, 50000.0, 150000.0), (2, 150000.0, 1e12)], "band int, lo double, hi double")
    o = load(spark, d, "orders")
    return o.join(F.broadcast(bands), (F.col("o_totalprice") >= F.col("lo")) & (F.col("o_totalprice") < F.col("hi"))).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


def join_asof(spark, d):
    """Each purchase with the user's last view before it: one sort per user, no join of all pairs."""
    e = load(spark, d, "events").filter("event_type in ('purchase', 'view')")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc(), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return e.withColumn("last_view", last).filter("event_type = 'purchase'").select("event_id", F.coalesce("last_view", F.lit(-1)).cast("long").alias("last_view"))


def agg_cube(spark, d):
    return load(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("g"))


def agg_rollup(spark, d):
    return load(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"))


def agg_distinct(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


def agg_pivot(spark, d):
    return load(spark, d, "lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))


def agg_percentile(spark, d):
    return load(spark, d, "orders").groupBy("o_orderpriority").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("median"))


def window_rank(spark, d):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"))
    return load(spark, d, "part").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr")).filter("r <= 5")


def window_lag(spark, d):
    by = load(spark, d, "orders").groupBy(F.year("o_orderdate").alias("year")).agg(F.count(F.lit(1)).alias("n"))
    return by.withColumn("change", F.coalesce(F.col("n") - F.lag("n").over(Window.orderBy("year")), F.lit(0)))  # one row per year


def window_running(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return load(spark, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("spent"))


def set_intersect(spark, d):
    return load(spark, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(load(spark, d, "supplier").select(F.col("s_nationkey").alias("k")))


def set_except(spark, d):
    return load(spark, d, "part").select(F.col("p_partkey").alias("k")).exceptAll(load(spark, d, "lineitem").filter("l_quantity >= 49").select(F.col("l_partkey").alias("k")).distinct())


def topk_per_group(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return load(spark, d, "customer").withColumn("place", F.row_number().over(w)).filter("place <= 3").select("c_nationkey", "c_custkey", "place")


def scalar_json(spark, d):
    return load(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.upper("event_type").alias("kind"))


def join_full(spark, d):
    """Customers and suppliers per nation, from either side."""
    c = load(spark, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("customers"))
    s = load(spark, d, "supplier").filter("s_acctbal > 5000").groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("suppliers"))
    return c.join(s, "k", "full").select("k", F.coalesce("customers", F.lit(0)).alias("customers"), F.coalesce("suppliers", F.lit(0)).alias("suppliers"))


def join_scalar(spark, d):
    """Each segment's share of all customers: the total is one row."""
    c = load(spark, d, "customer")
    total = c.agg(F.count(F.lit(1)).alias("total"))
    return c.groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n")).crossJoin(F.broadcast(total)).select("c_mktsegment", "n", F.round(F.col("n") / F.col("total"), 6).alias("share"))


def join_theta(spark, d):
    """Pairs of parts of one order in ascending order of id: equal order key, then the inequality."""
    line = load(spark, d, "lineitem").select("l_orderkey", "l_partkey").distinct()
    other = line.select("l_orderkey", F.col("l_partkey").alias("other"))
    return line.join(other, "l_orderkey").filter(F.col("l_partkey") < F.col("other")).groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("pairs"))


def agg_grouping_sets(spark, d):
    load(spark, d, "lineitem").select("l_returnflag", "l_linestatus").createOrReplaceTempView("line_flags")
    return spark.sql("SELECT l_returnflag, l_linestatus, count(*) AS n FROM line_flags GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())")


def agg_mode(spark, d):
    """Most frequent priority per status, the first of equal ones: two sums, no sort."""
    by = load(spark, d, "orders").groupBy("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))
    return by.groupBy("o_orderstatus").agg(F.min_by("o_orderpriority", F.struct(-F.col("n"), F.col("o_orderpriority"))).alias("priority"), F.max("n").alias("n"))


def agg_approx_distinct(spark, d):
    """Domain sizes by sketches that merge, held against the exact ones: both are within three standard errors."""
    line = load(spark, d, "lineitem")
    bits, error = 14, 0.02
    sketched = line.agg(
        F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", F.lit(bits))).alias("l_partkey"), F.approx_count_distinct("l_suppkey", error).alias("l_suppkey"),
        F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"),
    )
    near = lambda estimate, exact, e: F.abs(F.col(estimate) - F.col(exact)) <= 3 * e * F.col(exact)
    return sketched.select("parts", near("l_partkey", "parts", 1.04 / 2 ** (bits / 2)).alias("parts_near"), "suppliers", near("l_suppkey", "suppliers", error).alias("suppliers_near"))


def join_cross(spark, d):
    """Customers of every segment with orders of every priority, those without any too: two lists of five values each."""
    c, o = load(spark, d, "customer"), load(spark, d, "orders")
    every = c.select("c_mktsegment").distinct().crossJoin(F.broadcast(o.select("o_orderpriority").distinct()))
    n = c.join(o.filter("o_totalprice > 450000"), F.col("c_custkey") == F.col("o_custkey")).groupBy("c_mktsegment", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))
    return every.join(n, ["c_mktsegment", "o_orderpriority"], "left").select("c_mktsegment", "o_orderpriority", F.coalesce("n", F.lit(0)).alias("n"))


def window_ntile(spark, d):
    w = Window.partitionBy("c_mktsegment").orderBy("c_acctbal", "c_custkey")
    return load(spark, d, "customer").select("c_custkey", F.ntile(4).over(w).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


def window_frame(spark, d):
    """Orders of the customer in the 90 days up to each order."""
    days = F.datediff(F.to_date("o_orderdate"), F.lit("1970-01-01"))
    w = Window.partitionBy("o_custkey").orderBy("day").rangeBetween(-90, 0)
    return load(spark, d, "orders").select("o_orderkey", "o_custkey", days.alias("day")).select("o_orderkey", F.count(F.lit(1)).over(w).alias("recent"))


def window_first_last(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return load(spark, d, "orders").select("o_custkey", F.first("o_orderkey").over(w).alias("first_order"), F.last("o_orderkey").over(w).alias("last_order")).distinct()


def set_union(spark, d):
    return load(spark, d, "customer").select(F.col("c_nationkey").alias("k"), F.lit("customer").alias("side")).unionByName(load(spark, d, "supplier").select(F.lit("supplier").alias("side"), F.col("s_nationkey").alias("k"))).distinct()


def topk_global(spark, d):
    return load(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


def scalar_array(spark, d):
    """Words of a part's name as a set: sorted, joined, counted, tested."""
    words = F.split("p_name", " ")
    return load(spark, d, "part").select("p_partkey", F.array_join(F.array_sort(words), "|").alias("words"), F.size(words).cast("long").alias("n"), F.array_contains(words, "red").alias("red"), F.aggregate(F.transform(words, F.length), F.lit(0), lambda a, x: a + x).cast("long").alias("letters"))


def scalar_string(spark, d):
    return load(spark, d, "customer").select("c_custkey", F.lower("c_mktsegment").alias("segment"), F.substring("c_name", 1, 4).alias("head"), F.lpad(F.col("c_nationkey").cast("string"), 3, "0").alias("code"), F.regexp_extract("c_name", "([0-9]+)", 1).alias("digits"))


def scalar_date(spark, d):
    o = F.col("o_orderdate")
    return load(spark, d, "orders").select("o_orderkey", F.year(o).cast("long").alias("y"), F.month(o).cast("long").alias("m"), (F.dayofweek(o) - 1).cast("long").alias("dow"), F.date_format(F.date_trunc("month", o), "yyyy-MM-dd").alias("month_start"))


def scalar_math(spark, d):
    x = F.col("p_retailprice")
    return load(spark, d, "part").select("p_partkey", F.round(F.ln(x), 6).alias("log"), F.greatest(x, F.lit(1000.0)).alias("hi"), F.least(x, F.lit(1000.0)).alias("lo"), F.ceil(x).cast("long").alias("up"), F.try_divide(x, F.nullif(F.col("p_size") - 1, F.lit(0))).isNull().alias("undefined"))


def scalar_map(spark, d):
    """Orders by status as a map per priority, read back by key."""
    by = load(spark, d, "orders").groupBy("o_orderpriority", "o_orderstatus").agg(F.count(F.lit(1)).alias("n"))
    maps = by.groupBy("o_orderpriority").agg(F.map_from_entries(F.collect_list(F.struct("o_orderstatus", "n"))).alias("m"))  # three statuses
    return maps.select("o_orderpriority", F.coalesce(F.try_element_at("m", F.lit("F")), F.lit(0)).alias("f"), F.size(F.map_filter("m", lambda k, v: v > 100)).cast("long").alias("over_100"))


def scalar_url(spark, d):
    return load(spark, d, "pages").select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PROTOCOL")).alias("scheme"))


SQL = {
    "op_join_cross": """SELECT s.c_mktsegment, p.o_orderpriority, (SELECT count(*) FROM customer c JOIN orders o ON o.o_custkey = c.c_custkey WHERE o_totalprice > 450000 AND c.c_mktsegment = s.c_mktsegment AND o.o_orderpriority = p.o_orderpriority) AS n
      FROM (SELECT DISTINCT c_mktsegment FROM customer) s, (SELECT DISTINCT o_orderpriority FROM orders) p""",
    "op_agg_approx_distinct": "SELECT count(DISTINCT l_partkey) AS parts, true AS parts_near, count(DISTINCT l_suppkey) AS suppliers, true AS suppliers_near FROM lineitem",
    "op_join_full": """SELECT coalesce(c.k, s.k) AS k, coalesce(customers, 0) AS customers, coalesce(suppliers, 0) AS suppliers FROM (SELECT c_nationkey AS k, count(*) AS customers FROM customer GROUP BY 1) c
      FULL JOIN (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier WHERE s_acctbal > 5000 GROUP BY 1) s ON c.k = s.k""",
    "op_join_scalar": "SELECT c_mktsegment, count(*) AS n, round(count(*) * 1.0 / (SELECT count(*) FROM customer), 6) AS share FROM customer GROUP BY c_mktsegment",
    "op_join_theta": "WITH l AS (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) SELECT a.l_orderkey, count(*) AS pairs FROM l a JOIN l b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey GROUP BY a.l_orderkey",
    "op_agg_grouping_sets": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus), ())",
    "op_agg_mode": "SELECT o_orderstatus, o_orderpriority AS priority, n FROM (SELECT *, row_number() OVER (PARTITION BY o_orderstatus ORDER BY n DESC, o_orderpriority) AS place FROM (SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY 1, 2)) WHERE place = 1",
    "op_window_ntile": "SELECT c_custkey, CAST(ntile(4) OVER w AS INTEGER) AS quarter, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM customer WINDOW w AS (PARTITION BY c_mktsegment ORDER BY c_acctbal, c_custkey)",
    "op_window_frame": "SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY CAST(o_orderdate AS DATE) - DATE '1970-01-01' RANGE BETWEEN 90 PRECEDING AND CURRENT ROW) AS recent FROM orders",
    "op_window_first_last": "SELECT o_custkey, arg_min(o_orderkey, (o_orderdate, o_orderkey)) AS first_order, arg_max(o_orderkey, (o_orderdate, o_orderkey)) AS last_order FROM orders GROUP BY o_custkey",
    "op_set_union": "SELECT c_nationkey AS k, 'customer' AS side FROM customer UNION SELECT s_nationkey, 'supplier' FROM supplier",
    "op_topk_global": "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10",
    "op_scalar_array": "SELECT p_partkey, array_to_string(list_sort(string_split(p_name, ' ')), '|') AS words, len(string_split(p_name, ' ')) AS n, list_contains(string_split(p_name, ' '), 'red') AS red, length(replace(p_name, ' ', '')) AS letters FROM part",
    "op_scalar_string": "SELECT c_custkey, lower(c_mktsegment) AS segment, substring(c_name, 1, 4) AS head, lpad(CAST(c_nationkey AS VARCHAR), 3, '0') AS code, regexp_extract(c_name, '([0-9]+)', 1) AS digits FROM customer",
    "op_scalar_date": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, dayofweek(o_orderdate) AS dow, strftime(date_trunc('month', o_orderdate), '%Y-%m-%d') AS month_start FROM orders",
    "op_scalar_math": "SELECT p_partkey, round(ln(p_retailprice), 6) AS log, greatest(p_retailprice, 1000.0) AS hi, least(p_retailprice, 1000.0) AS lo, CAST(ceil(p_retailprice) AS BIGINT) AS up, p_size = 1 AS undefined FROM part",
    "op_scalar_map": "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, (SELECT count(*) FROM (SELECT o_orderstatus FROM orders i WHERE i.o_orderpriority = o.o_orderpriority GROUP BY 1 HAVING count(*) > 100)) AS over_100 FROM orders o GROUP BY o_orderpriority",
    "op_scalar_url": "SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, regexp_extract(url, '^([a-z]+)://', 1) AS scheme FROM pages",
    "op_join_inner": "SELECT c_mktsegment, count(*) AS n FROM customer JOIN orders ON c_custkey = o_custkey GROUP BY c_mktsegment",
    "op_join_left": "SELECT c_mktsegment, count(o_orderkey) AS orders, count(*) FILTER (o_orderkey IS NULL) AS without FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_mktsegment",
    "op_join_semi": "SELECT p_partkey FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity >= 49)",
    "op_join_anti": "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 450000)",
    "op_join_range": "SELECT band, count(*) AS n FROM (SELECT CASE WHEN o_totalprice < 50000 THEN 0 WHEN o_totalprice < 150000 THEN 1 ELSE 2 END AS band FROM orders WHERE o_totalprice >= 0) GROUP BY band",
    "op_join_asof": """SELECT event_id, coalesce(last_view, -1) AS last_view FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER
      (PARTITION BY user_id ORDER BY ts, event_type DESC, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS last_view FROM events WHERE event_type IN ('purchase', 'view')) WHERE event_type = 'purchase'""",
    "op_agg_cube": "SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus, o_orderpriority) AS g FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)",
    "op_agg_rollup": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "op_agg_distinct": "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag",
    "op_agg_pivot": "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY l_returnflag",
    "op_agg_percentile": "SELECT o_orderpriority, round(quantile_cont(o_totalprice, 0.5), 4) AS median FROM orders GROUP BY o_orderpriority",
    "op_window_rank": "SELECT * FROM (SELECT p_partkey, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_retailprice DESC)) WHERE r <= 5",
    "op_window_lag": "SELECT CAST(year AS INTEGER) AS year, n, coalesce(n - lag(n) OVER (ORDER BY year), 0) AS change FROM (SELECT year(o_orderdate) AS year, count(*) AS n FROM orders GROUP BY 1)",
    "op_window_running": "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS spent FROM orders",
    "op_set_intersect": "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier",
    "op_set_except": "SELECT p_partkey AS k FROM part EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity >= 49",
    "op_topk_per_group": "SELECT * FROM (SELECT c_nationkey, c_custkey, CAST(row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS INTEGER) AS place FROM customer) WHERE place <= 3",
    "op_scalar_json": "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, upper(event_type) AS kind FROM events",
}


def queries() -> dict:
    return {name: globals()[name.removeprefix("op_")] for name in SQL}


def oracle_sql() -> dict[str, str]:
    return dict(SQL)

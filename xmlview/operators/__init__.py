"""The relational operators that rule bodies are made of, each as a query over the given tables with its SQL."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..sources import relation


def _t(spark, d, *names):
    return [relation(spark, d, n) for n in names]


def op_filter_mix(spark: SparkSession, d: str) -> DataFrame:
    (p,) = _t(spark, d, "part")
    return p.where("p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#2', 'Brand#3') AND NOT (p_name LIKE 'a%') AND p_type IS NOT NULL").select("p_partkey", "p_name")


def op_project(spark, d):
    (s,) = _t(spark, d, "supplier")
    return s.select(F.col("s_suppkey").alias("k"), F.expr("s_suppkey * 37 % 900 + 100").cast("bigint").alias("house"), F.lit(None).cast("string").alias("pad"))


def op_join_inner(spark, d):
    p, li = _t(spark, d, "part", "lineitem")
    return li.join(p, li.l_partkey == p.p_partkey).groupBy("p_brand").agg(F.count("*").alias("n"))


def op_join_left(spark, d):
    c, o = _t(spark, d, "customer", "orders")
    return c.join(o, c.c_custkey == o.o_custkey, "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n"))


def op_semi(spark, d):
    c, o = _t(spark, d, "customer", "orders")
    return c.join(o.where("o_totalprice > 200000"), c.c_custkey == o.o_custkey, "left_semi").select("c_custkey")


def op_anti(spark, d):
    p, li = _t(spark, d, "part", "lineitem")
    return p.join(li.where("l_quantity > 49"), p.p_partkey == li.l_partkey, "left_anti").select("p_partkey")


def op_range_join(spark, d):
    (p,) = _t(spark, d, "part")
    bands = spark.range(0, 25).selectExpr("id AS band", "id * 100 AS lo", "id * 100 + 100 AS hi")
    # 25 rows whatever the tables: safe to broadcast.
    return p.join(F.broadcast(bands), (p.p_retailprice >= bands.lo) & (p.p_retailprice < bands.hi)).groupBy("band").agg(F.count("*").alias("n"))


def op_asof(spark, d):
    """The last signup at or before each purchase of a user: one window over both kinds, no range join."""
    (e,) = _t(spark, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts", F.when(F.col("event_type") == "signup", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    marked = e.where("event_type IN ('purchase', 'signup')").withColumn("signup", F.last(F.when(F.col("event_type") == "signup", F.col("event_id")), True).over(w))
    return marked.where("event_type = 'purchase'").select("event_id", "signup")


def op_lateral_top(spark, d):
    for n in ("nation", "supplier"):
        relation(spark, d, n).createOrReplaceTempView(n)
    return spark.sql("SELECT n_nationkey, s_suppkey FROM nation, LATERAL (SELECT s_suppkey FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_suppkey LIMIT 2)")


def op_agg(spark, d):
    (li,) = _t(spark, d, "lineitem")
    return li.groupBy("l_returnflag", "l_linestatus").agg(F.sum("l_quantity").cast("bigint").alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.count("*").alias("n"))


def op_distinct(spark, d):
    (li,) = _t(spark, d, "lineitem")
    return li.groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"))


def op_rollup(spark, d):
    (c,) = _t(spark, d, "customer")
    return c.rollup("c_nationkey", "c_mktsegment").agg(F.count("*").alias("n")).select("c_nationkey", "c_mktsegment", "n")


def op_listagg(spark, d):
    (n,) = _t(spark, d, "nation")
    return n.groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"))


def op_window_rank(spark, d):
    (c,) = _t(spark, d, "customer")
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return c.select("c_custkey", F.row_number().over(w).alias("rn"), F.dense_rank().over(w).alias("dr"))


def op_window_frame(spark, d):
    (o,) = _t(spark, d, "orders")
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)
    return o.select("o_orderkey", F.count("*").over(w).alias("n"), F.min("o_orderkey").over(w).alias("least"))


def op_topk(spark, d):
    (o,) = _t(spark, d, "orders")
    return o.orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10).select("o_orderkey")


def op_setops(spark, d):
    c, s = _t(spark, d, "customer", "supplier")
    a, b = c.select(F.col("c_nationkey").alias("k")), s.select(F.col("s_nationkey").alias("k"))
    tagged = [a.intersect(b).withColumn("op", F.lit("intersect")), a.exceptAll(b).withColumn("op", F.lit("except all")), a.union(b).distinct().withColumn("op", F.lit("union"))]
    return tagged[0].unionByName(tagged[1]).unionByName(tagged[2])


def op_strings(spark, d):
    (p,) = _t(spark, d, "part")
    return p.select("p_partkey", F.lpad(F.col("p_partkey").cast("string"), 8, "0").alias("pad"), F.concat_ws("-", "p_brand", "p_name").alias("joined"), F.upper(F.substring("p_name", 1, 3)).alias("head"))


def op_dates(spark, d):
    (o,) = _t(spark, d, "orders")
    return o.select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM-dd").alias("day"), F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month"))


def op_math(spark, d):
    (p,) = _t(spark, d, "part")
    return p.select("p_partkey", F.expr("p_partkey div 7").alias("q"), F.pmod(F.col("p_partkey"), F.lit(7)).alias("r"), F.floor("p_retailprice").alias("whole"))


def op_arrays(spark, d):
    (e,) = _t(spark, d, "embeddings")
    top = F.expr("size(filter(embedding, x -> x > 0))")
    return e.select("vec_id", F.size("embedding").cast("bigint").alias("n"), top.cast("bigint").alias("positive"))


def op_json(spark, d):
    (e,) = _t(spark, d, "events")
    return e.select("event_id", F.get_json_object("props", "$.page").alias("page"))


def op_case(spark, d):
    (s,) = _t(spark, d, "supplier")
    return s.select("s_suppkey", F.when(F.col("s_acctbal") < 0, "debt").when(F.col("s_acctbal") < 5000, "low").otherwise("high").alias("band"))


def op_subquery(spark, d):
    for n in ("customer", "orders"):
        relation(spark, d, n).createOrReplaceTempView(n)
    return spark.sql("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F') AND c_nationkey IN (SELECT min(c_nationkey) FROM customer)")


def op_maps(spark, d):
    """A map from each user's event types to their counts, and one of its values."""
    (e,) = _t(spark, d, "events")
    per = e.groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = per.groupBy("user_id").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("event_type", "n")))).alias("m"))
    return m.select("user_id", F.size("m").cast("bigint").alias("kinds"), F.coalesce(F.element_at("m", "click"), F.lit(0)).cast("bigint").alias("clicks"), F.array_join(F.map_keys("m"), ",").alias("names"))


def op_udf_checksum(spark, d):
    """An Arrow UDF, for what no built-in does: a checksum that weighs each byte by its place."""
    import numpy as np

    @F.pandas_udf("bigint")
    def checksum(texts: pd.Series) -> pd.Series:
        def one(t):
            b = np.frombuffer(t.encode(), np.uint8).astype(np.int64)
            return int((b * (np.arange(len(b)) % 97 + 1)).sum())

        return texts.map(one)

    (n,) = _t(spark, d, "nation")
    return n.select(F.col("n_nationkey").cast("bigint").alias("k"), checksum("n_name").alias("checksum"))


def op_udtf_events(spark, d):
    """A table function: from a path to the events of opening and closing each of its steps."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="nth int, event string, step string")
    class Steps:
        def eval(self, path: str):
            steps = path.split("/") if path else []
            for i, s in enumerate(steps):
                yield i, "open", s
            for i, s in enumerate(reversed(steps)):
                yield len(steps) + i, "close", s

    spark.udtf.register("path_events", Steps)
    (p,) = _t(spark, d, "pages")
    p.createOrReplaceTempView("udtf_pages")
    return spark.sql("SELECT page_id, e.nth, e.event, e.step FROM udtf_pages, LATERAL path_events(regexp_replace(url, '^[a-z]+://', '')) e")


def op_join_outer(spark, d):
    """Right and full outer joins: regions' suppliers and customers by nation, whichever is missing."""
    c, s = _t(spark, d, "customer", "supplier")
    a = c.where("c_acctbal < 0").groupBy(F.col("c_nationkey").alias("k")).agg(F.count("*").alias("customers"))
    b = s.where("s_acctbal < 0").groupBy(F.col("s_nationkey").alias("k")).agg(F.count("*").alias("suppliers"))
    return a.join(b, "k", "full").select(F.col("k").cast("bigint").alias("k"), "customers", "suppliers")


def op_udaf(spark, d):
    """A grouped aggregate in pandas: the longest run of one event type by user."""
    def longest(rows: pd.DataFrame) -> pd.DataFrame:
        r = rows.sort_values(["ts", "event_id"])
        run = (r["event_type"] != r["event_type"].shift()).cumsum()
        return pd.DataFrame({"user_id": [int(r["user_id"].iloc[0])], "longest": [int(run.value_counts().max())]})

    (e,) = _t(spark, d, "events")
    return e.select("user_id", "ts", "event_id", "event_type").groupBy("user_id").applyInPandas(longest, "user_id bigint, longest bigint")


QUERIES: dict[str, Callable] = {f.__name__: f for f in (op_filter_mix, op_project, op_join_inner, op_join_left, op_semi, op_anti, op_range_join, op_asof, op_lateral_top, op_agg, op_distinct, op_rollup, op_listagg, op_window_rank, op_window_frame, op_topk, op_setops, op_strings, op_dates, op_math, op_arrays, op_json, op_case, op_subquery, op_maps, op_udf_checksum, op_udtf_events, op_join_outer, op_udaf)}

ORACLES: dict[str, str] = {
    "op_filter_mix": "SELECT p_partkey, p_name FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand IN ('Brand#2', 'Brand#3') AND NOT (p_name LIKE 'a%') AND p_type IS NOT NULL",
    "op_project": "SELECT s_suppkey AS k, CAST(s_suppkey * 37 % 900 + 100 AS BIGINT) AS house, CAST(NULL AS VARCHAR) AS pad FROM supplier",
    "op_join_inner": "SELECT p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1",
    "op_join_left": "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY 1",
    "op_semi": "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 200000)",
    "op_anti": "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity > 49)",
    "op_range_join": "SELECT b.band, count(*) AS n FROM part JOIN (SELECT range AS band FROM range(25)) b ON p_retailprice >= b.band * 100 AND p_retailprice < b.band * 100 + 100 GROUP BY 1",
    "op_asof": "SELECT event_id, last_value(CASE WHEN event_type = 'signup' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, CASE WHEN event_type = 'signup' THEN 0 ELSE 1 END, event_id ROWS UNBOUNDED PRECEDING) AS signup FROM events WHERE event_type IN ('purchase', 'signup') QUALIFY event_type = 'purchase'",
    "op_lateral_top": "SELECT n_nationkey, s_suppkey FROM (SELECT n_nationkey, s_suppkey, row_number() OVER (PARTITION BY n_nationkey ORDER BY s_suppkey) AS rn FROM nation JOIN supplier ON s_nationkey = n_nationkey) WHERE rn <= 2",
    "op_agg": "SELECT l_returnflag, l_linestatus, CAST(sum(l_quantity) AS BIGINT) AS qty, round(avg(l_discount), 6) AS disc, count(*) AS n FROM lineitem GROUP BY 1, 2",
    "op_distinct": "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1",
    "op_rollup": "SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY ROLLUP (c_nationkey, c_mktsegment)",
    "op_listagg": "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1",
    "op_window_rank": "SELECT c_custkey, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(dense_rank() OVER w AS INTEGER) AS dr FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)",
    "op_window_frame": "SELECT o_orderkey, count(*) OVER w AS n, min(o_orderkey) OVER w AS least FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)",
    "op_topk": "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10",
    "op_setops": "SELECT k, 'intersect' AS op FROM (SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT k, 'except all' FROM (SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier) UNION ALL SELECT k, 'union' FROM (SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier)",
    "op_strings": "SELECT p_partkey, lpad(CAST(p_partkey AS VARCHAR), 8, '0') AS pad, concat_ws('-', p_brand, p_name) AS joined, upper(substring(p_name, 1, 3)) AS head FROM part",
    "op_dates": "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m-%d') AS day, strftime(o_orderdate, '%Y-%m') AS month FROM orders",
    "op_math": "SELECT p_partkey, p_partkey // 7 AS q, p_partkey % 7 AS r, CAST(floor(p_retailprice) AS BIGINT) AS whole FROM part",
    "op_arrays": "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive FROM embeddings",
    "op_json": "SELECT event_id, json_extract_string(props, '$.page') AS page FROM events",
    "op_case": "SELECT s_suppkey, CASE WHEN s_acctbal < 0 THEN 'debt' WHEN s_acctbal < 5000 THEN 'low' ELSE 'high' END AS band FROM supplier",
    "op_subquery": "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'F') AND c_nationkey IN (SELECT min(c_nationkey) FROM customer)",
    "op_maps": "SELECT user_id, count(DISTINCT event_type) AS kinds, count(*) FILTER (event_type = 'click') AS clicks, string_agg(DISTINCT event_type, ',' ORDER BY event_type) AS names FROM events GROUP BY 1",
    "op_udf_checksum": "SELECT CAST(n_nationkey AS BIGINT) AS k, CAST(sum(ascii(substr(n_name, i, 1)) * ((i - 1) % 97 + 1)) AS BIGINT) AS checksum FROM (SELECT n_nationkey, n_name, CAST(unnest(range(1, length(n_name) + 1)) AS INTEGER) AS i FROM nation) GROUP BY 1",
    "op_udtf_events": "WITH t AS (SELECT page_id, string_split(regexp_replace(url, '^[a-z]+://', ''), '/') AS s FROM pages), i AS (SELECT page_id, s, unnest(range(1, len(s) + 1)) AS i FROM t) SELECT page_id, CAST(i - 1 AS INTEGER) AS nth, 'open' AS event, s[i] AS step FROM i UNION ALL SELECT page_id, CAST(2 * len(s) - i AS INTEGER), 'close', s[i] FROM i",
    "op_join_outer": "WITH a AS (SELECT c_nationkey AS k, count(*) AS customers FROM customer WHERE c_acctbal < 0 GROUP BY 1), b AS (SELECT s_nationkey AS k, count(*) AS suppliers FROM supplier WHERE s_acctbal < 0 GROUP BY 1) SELECT CAST(k AS BIGINT) AS k, customers, suppliers FROM a FULL JOIN b USING (k)",
    "op_udaf": "WITH o AS (SELECT *, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - row_number() OVER (PARTITION BY user_id, event_type ORDER BY ts, event_id) AS g FROM events) SELECT user_id, max(n) AS longest FROM (SELECT user_id, event_type, g, count(*) AS n FROM o GROUP BY ALL) GROUP BY 1",
}

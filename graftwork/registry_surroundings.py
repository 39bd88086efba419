"""Queries around the methods: joins, aggregates, windows, sets and paging over the tables, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from graftwork.sources.graphs import edges_from_pairs
from graftwork.sources.tables import load_table


def _full_outer(spark: SparkSession, d: str) -> DataFrame:
    """Nations' customer and supplier counts, for nations that have either."""
    c = load_table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("customers"))
    s = load_table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("nation")).agg(F.count(F.lit(1)).alias("suppliers"))
    return c.join(s, "nation", "full_outer")


def _theta(spark: SparkSession, d: str) -> DataFrame:
    """Parts that cost at least the limit of a price class: a join on an inequality with a table of four rows."""
    classes = spark.createDataFrame([(0, 0.0), (1, 1000.0), (2, 1500.0), (3, 1900.0)], "price_class int, least double")
    p = load_table(spark, d, "part").select("p_partkey", "p_retailprice")
    joined = p.join(F.broadcast(classes), F.col("p_retailprice") >= F.col("least"))
    return joined.groupBy("price_class").agg(F.count(F.lit(1)).alias("n"))


def _grouping_sets(spark: SparkSession, d: str) -> DataFrame:
    o = load_table(spark, d, "orders")
    sets = [["o_orderstatus"], ["o_orderpriority"], []]
    return o.groupingSets([[F.col(c) for c in s] for s in sets], "o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


def _pivot(spark: SparkSession, d: str) -> DataFrame:
    e = load_table(spark, d, "events").withColumn("half", F.when(F.hour("ts") < 12, "am").otherwise("pm"))
    return e.groupBy("event_type").pivot("half", ["am", "pm"]).agg(F.count(F.lit(1)))


def _capped_lists(spark: SparkSession, d: str) -> DataFrame:
    """The five dearest orders of each priority, as one list."""
    w = Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    top = load_table(spark, d, "orders").withColumn("k", F.row_number().over(w)).where("k <= 5")
    return top.groupBy("o_orderpriority").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "o_orderkey"))), lambda x: x["o_orderkey"]), ",").alias("orders"))


def _windows(spark: SparkSession, d: str) -> DataFrame:
    """Ranks of customers' balances in their nation."""
    w = Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")
    c = load_table(spark, d, "customer")
    return c.select(
        "c_custkey", F.ntile(4).over(w).alias("quarter"), F.dense_rank().over(w).alias("place"),
        F.round(F.percent_rank().over(w), 9).alias("share"), F.round(F.cume_dist().over(w), 9).alias("upto"),
    )


def _range_window(spark: SparkSession, d: str) -> DataFrame:
    """For each event, how many events of its user lie in the hour before it."""
    w = Window.partitionBy("user_id").orderBy("t").rangeBetween(-3_600_000_000, 0)
    e = load_table(spark, d, "events").withColumn("t", F.unix_micros(F.col("ts").cast("timestamp")))
    return e.select("event_id", F.count(F.lit(1)).over(w).alias("n"))


def _page(spark: SparkSession, d: str) -> DataFrame:
    return load_table(spark, d, "part").orderBy(F.desc("p_retailprice"), "p_partkey").offset(40).limit(20).select("p_partkey", "p_retailprice")


def _union(spark: SparkSession, d: str) -> DataFrame:
    """Part-supplier edges of two years, each once."""
    li = load_table(spark, d, "lineitem").select("l_partkey", "l_suppkey", F.year("l_shipdate").alias("y"))
    years = [edges_from_pairs(li.where(F.col("y") == y), "l_partkey", "l_suppkey") for y in (1995, 1996)]
    return years[0].unionByName(years[1]).distinct()


def _sliding(spark: SparkSession, d: str) -> DataFrame:
    """Events per window of two days that starts every day."""
    e = load_table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    w = F.window("ts", "2 days", "1 day")
    return e.groupBy(w).agg(F.count(F.lit(1)).alias("n")).select(F.unix_timestamp("window.start").alias("start"), "n")


QUERIES = {
    "join_full_outer_nations": (
        _full_outer,
        """SELECT coalesce(c.nation, s.nation) AS nation, customers, suppliers
        FROM (SELECT c_nationkey AS nation, count(*) AS customers FROM customer GROUP BY 1) c
        FULL JOIN (SELECT s_nationkey AS nation, count(*) AS suppliers FROM supplier GROUP BY 1) s ON c.nation = s.nation""",
    ),
    "join_theta": (
        _theta,
        """SELECT price_class::INTEGER AS price_class, count(*) AS n
        FROM part JOIN (VALUES (0, 0.0), (1, 1000.0), (2, 1500.0), (3, 1900.0)) c(price_class, least) ON p_retailprice >= least GROUP BY 1""",
    ),
    "agg_grouping_sets": (
        _grouping_sets,
        """SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders
        GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())""",
    ),
    "agg_pivot_events": (
        _pivot,
        """SELECT event_type, nullif(count(*) FILTER (hour(ts) < 12), 0) AS am, nullif(count(*) FILTER (hour(ts) >= 12), 0) AS pm
        FROM events GROUP BY event_type""",
    ),
    "agg_capped_lists": (
        _capped_lists,
        """SELECT o_orderpriority, string_agg(o_orderkey::VARCHAR, ',' ORDER BY k) AS orders
        FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS k FROM orders)
        WHERE k <= 5 GROUP BY o_orderpriority""",
    ),
    "win_balance_ranks": (
        _windows,
        """SELECT c_custkey, ntile(4) OVER w::INTEGER AS quarter, dense_rank() OVER w::INTEGER AS place,
        round(percent_rank() OVER w, 9) AS share, round(cume_dist() OVER w, 9) AS upto
        FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey)""",
    ),
    "win_range_hour": (
        _range_window,
        """SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n
        FROM events""",
    ),
    "topk_page_three": (_page, "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 20 OFFSET 40"),
    "set_union": (
        _union,
        """SELECT 2 * l_partkey AS u, 2 * l_suppkey + 1 AS v FROM lineitem WHERE year(l_shipdate) = 1995
        UNION SELECT 2 * l_partkey, 2 * l_suppkey + 1 FROM lineitem WHERE year(l_shipdate) = 1996""",
    ),
    "win_sliding_events": (
        _sliding,
        """SELECT epoch(s)::BIGINT AS start, count(*) AS n
        FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS s FROM events) GROUP BY s""",
    ),
}

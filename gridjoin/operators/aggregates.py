"""Aggregation and window functions."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin.operators.scans import cents
from gridjoin.registry import query
from gridjoin.sources import table

PRICE = "CAST(round(l_extendedprice * 100) AS BIGINT)"


@query("agg_basic", f"SELECT l_suppkey, count(*) AS n, CAST(sum({PRICE}) AS BIGINT) AS total, min({PRICE}) AS low, max({PRICE}) AS high FROM lineitem GROUP BY l_suppkey")
def agg_basic(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = cents("l_extendedprice")
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.count("*").alias("n"), F.sum(p).alias("total"), F.min(p).alias("low"), F.max(p).alias("high"))


@query("agg_having", "SELECT l_partkey, count(*) AS n FROM lineitem GROUP BY l_partkey HAVING count(*) > 35")
def agg_having(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_partkey").agg(F.count("*").alias("n")).where("n > 35")


@query("agg_distinct", "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")
def agg_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"))


GROUPS = "SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag) * 2 + grouping(l_linestatus) AS BIGINT) AS gid, count(*) AS n FROM lineitem GROUP BY {}"


@query("agg_cube", GROUPS.format("CUBE (l_returnflag, l_linestatus)"))
def agg_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.count("*").alias("n"))


@query("agg_rollup", GROUPS.format("ROLLUP (l_returnflag, l_linestatus)"))
def agg_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("gid"), F.count("*").alias("n"))


@query("agg_grouping_sets", GROUPS.format("GROUPING SETS ((l_returnflag), (l_linestatus), ())"))
def agg_grouping_sets(spark: SparkSession, sf_dir: str) -> DataFrame:
    flag, status = F.col("l_returnflag"), F.col("l_linestatus")
    return table(spark, sf_dir, "lineitem").groupingSets([[flag], [status], []], flag, status).agg(F.grouping_id().alias("gid"), F.count("*").alias("n"))


KINDS = ("click", "error", "purchase", "signup", "view")


@query("agg_filter", "SELECT user_id, " + ", ".join(f"count(*) FILTER (event_type = '{k}') AS {k}" for k in KINDS) + " FROM events GROUP BY user_id")
def agg_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").groupBy("user_id").agg(*(F.count_if(F.col("event_type") == k).alias(k) for k in KINDS))


@query("agg_pivot", "SELECT o_orderstatus, " + ", ".join(f"""count(*) FILTER (o_orderpriority = '{p}') AS "{p}" """ for p in ("1-URGENT", "2-HIGH")) + " FROM orders GROUP BY o_orderstatus")
def agg_pivot(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "2-HIGH"]).agg(F.count(F.lit(1))).na.fill(0)


@query("agg_stats", "SELECT l_returnflag, round(var_samp(l_quantity), 4) AS v, round(stddev_samp(l_quantity), 4) AS s, round(corr(l_quantity, l_linenumber), 4) AS c FROM lineitem GROUP BY l_returnflag")
def agg_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.round(F.var_samp("l_quantity"), 4).alias("v"), F.round(F.stddev_samp("l_quantity"), 4).alias("s"), F.round(F.corr("l_quantity", "l_linenumber"), 4).alias("c"))


@query("agg_collect_sorted", "SELECT user_id, CAST(CAST(ts AS DATE) AS VARCHAR) AS day, string_agg(event_type, ',' ORDER BY event_type) AS kinds FROM events GROUP BY user_id, CAST(ts AS DATE)")
def agg_collect_sorted(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    return e.groupBy("user_id", F.to_date("ts").cast("string").alias("day")).agg(F.array_join(F.array_sort(F.collect_list("event_type")), ",").alias("kinds"))


@query("agg_percentile", "SELECT l_returnflag, median(l_quantity) AS med, quantile_cont(l_quantity, 0.9) AS p90 FROM lineitem GROUP BY l_returnflag")
def agg_percentile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy("l_returnflag").agg(F.percentile("l_quantity", 0.5).alias("med"), F.percentile("l_quantity", 0.9).alias("p90"))


@query("agg_approx_distinct")
def agg_approx_distinct(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").agg(F.approx_count_distinct("l_orderkey", 0.02).alias("approx"), F.countDistinct("l_orderkey").alias("exact"))


@query("agg_topk_sketch")
def agg_topk_sketch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Most frequent suppliers by a mergeable sketch: what an online skew verdict would keep."""
    return table(spark, sf_dir, "lineitem").agg(F.expr("approx_top_k(l_suppkey, 5, 1000)").alias("t")).select(F.inline("t"))


def _orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", cents("o_totalprice").alias("price"))


PRICED = "(SELECT o_orderkey, o_custkey, CAST(round(o_totalprice * 100) AS BIGINT) AS price FROM orders)"
BY = "OVER (PARTITION BY o_custkey ORDER BY price DESC, o_orderkey)"


@query("win_rank", f"SELECT o_orderkey, row_number() {BY} AS rn, rank() OVER (PARTITION BY o_custkey ORDER BY price // 1000000 DESC) AS rk, dense_rank() OVER (PARTITION BY o_custkey ORDER BY price // 1000000 DESC) AS dr FROM {PRICED}")
def win_rank(spark: SparkSession, sf_dir: str) -> DataFrame:
    w, coarse = Window.partitionBy("o_custkey").orderBy(F.desc("price"), "o_orderkey"), Window.partitionBy("o_custkey").orderBy(F.expr("price div 1000000").desc())
    return _orders(spark, sf_dir).select("o_orderkey", F.row_number().over(w).cast("bigint").alias("rn"), F.rank().over(coarse).cast("bigint").alias("rk"), F.dense_rank().over(coarse).cast("bigint").alias("dr"))


@query("win_ntile_percent", f"SELECT o_orderkey, ntile(4) {BY} AS quartile, round(percent_rank() {BY}, 6) AS pr, round(cume_dist() {BY}, 6) AS cd FROM {PRICED}")
def win_ntile_percent(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.desc("price"), "o_orderkey")
    return _orders(spark, sf_dir).select("o_orderkey", F.ntile(4).over(w).cast("bigint").alias("quartile"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


EVENTS = "(SELECT event_id, user_id, event_type, epoch_us(ts) AS us FROM events)"
AT = "OVER (PARTITION BY user_id ORDER BY us, event_id)"


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))


def _by_time():
    return Window.partitionBy("user_id").orderBy("us", "event_id")


@query("win_lag_lead", f"SELECT event_id, us - lag(us) {AT} AS since, lead(event_type) {AT} AS next FROM {EVENTS}")
def win_lag_lead(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _events(spark, sf_dir).select("event_id", (F.col("us") - F.lag("us").over(_by_time())).alias("since"), F.lead("event_type").over(_by_time()).alias("next"))


@query("win_first_last", f"SELECT event_id, first_value(event_type) {AT} AS first, last_value(event_type) OVER (PARTITION BY user_id ORDER BY us, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last FROM {EVENTS}")
def win_first_last(spark: SparkSession, sf_dir: str) -> DataFrame:
    whole = _by_time().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return _events(spark, sf_dir).select("event_id", F.first("event_type").over(_by_time()).alias("first"), F.last("event_type").over(whole).alias("last"))


@query("win_running_sum", f"SELECT o_orderkey, CAST(sum(price) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running FROM {PRICED}")
def win_running_sum(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return _orders(spark, sf_dir).select("o_orderkey", F.sum("price").over(w).alias("running"))


@query("win_range_interval", f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY us RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS recent FROM {EVENTS}")
def win_range_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    return _events(spark, sf_dir).select("event_id", F.count("*").over(w).alias("recent"))

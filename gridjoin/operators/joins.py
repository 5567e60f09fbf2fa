"""Joins of every kind beside the cubes: types, strategies, theta, range, interval, as-of, and baselines for skew."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin.registry import query
from gridjoin.sources import table


def _two(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select("o_orderkey", "o_custkey")


URGENT = "(SELECT o_orderkey, o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')"
for _name, _how, _sql in (("inner", "inner", "JOIN"), ("left", "left", "LEFT JOIN"), ("right", "right", "RIGHT JOIN"), ("full", "full", "FULL JOIN")):

    @query(f"join_{_name}", f"SELECT c_custkey, c_nationkey, o_orderkey FROM customer {_sql} {URGENT} o ON c_custkey = o_custkey")
    def _join(spark: SparkSession, sf_dir: str, how=_how) -> DataFrame:
        c, o = _two(spark, sf_dir)
        return c.join(o, c.c_custkey == o.o_custkey, how).select("c_custkey", "c_nationkey", "o_orderkey")


for _name, _sql in (("semi", "IN"), ("anti", "NOT IN")):

    @query(f"join_{_name}", f"SELECT c_custkey, c_nationkey FROM customer WHERE c_custkey {_sql} (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT')")
    def _half(spark: SparkSession, sf_dir: str, how=f"left_{_name}") -> DataFrame:
        c, o = _two(spark, sf_dir)
        return c.join(o, c.c_custkey == o.o_custkey, how)


@query("join_cross_small", "SELECT r_name, n_name FROM region, nation")
def join_cross_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "region").select("r_name").crossJoin(table(spark, sf_dir, "nation").select("n_name"))


@query("join_self", "SELECT a.n_name AS a, b.n_name AS b FROM nation a JOIN nation b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_self(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = table(spark, sf_dir, "nation")
    return n.alias("a").join(n.alias("b"), F.expr("a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")).selectExpr("a.n_name AS a", "b.n_name AS b")


@query("join_null_safe", "SELECT count(*) AS n FROM (SELECT nullif(user_id % 50, 0) AS k FROM events) a JOIN (SELECT nullif(c_nationkey, 0) AS k FROM customer) b ON a.k IS NOT DISTINCT FROM b.k")
def join_null_safe(spark: SparkSession, sf_dir: str) -> DataFrame:
    a = table(spark, sf_dir, "events").selectExpr("nullif(user_id % 50, 0) AS k").groupBy("k").agg(F.count("*").alias("x"))
    b = table(spark, sf_dir, "customer").selectExpr("nullif(c_nationkey, 0) AS k2").groupBy("k2").agg(F.count("*").alias("y"))
    return a.join(b, F.col("k").eqNullSafe(F.col("k2"))).agg(F.sum(F.expr("x * y")).cast("bigint").alias("n"))


STRATEGY_SQL = "SELECT o_orderpriority, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority"
for _name, _hint in (("sort_merge", "merge"), ("shuffle_hash", "shuffle_hash"), ("broadcast", "broadcast")):

    @query(f"join_{_name}", STRATEGY_SQL)
    def _strategy(spark: SparkSession, sf_dir: str, hint=_hint) -> DataFrame:
        o, l = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority"), table(spark, sf_dir, "lineitem").select("l_orderkey")  # noqa: E741
        if hint == "broadcast":  # only behind a check of the side's size, else as Spark decides
            small = o.count() <= 2_000_000
            return l.join(o.hint("broadcast") if small else o, o.o_orderkey == l.l_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"))
        return l.join(o.hint(hint), o.o_orderkey == l.l_orderkey).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query("join_salted", STRATEGY_SQL)
def join_salted(spark: SparkSession, sf_dir: str, salts: int = 4) -> DataFrame:
    """Baseline for skew: one side dealt to salts, the other copied to all of them."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    l = table(spark, sf_dir, "lineitem").select("l_orderkey", F.pmod(F.xxhash64("l_partkey", "l_suppkey", "l_linenumber"), F.lit(salts)).cast("int").alias("salt2"))  # noqa: E741
    return l.join(o, (o.o_orderkey == l.l_orderkey) & (o.salt == l.salt2)).groupBy("o_orderpriority").agg(F.count("*").alias("n"))


@query("join_nested_loop", "SELECT n_name, count(*) AS n FROM nation JOIN region ON n_regionkey >= r_regionkey GROUP BY n_name")
def join_nested_loop(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "nation").join(table(spark, sf_dir, "region"), F.expr("n_regionkey >= r_regionkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("join_theta", "SELECT s_suppkey, count(*) AS n FROM supplier JOIN customer ON s_nationkey = c_nationkey AND s_acctbal > c_acctbal GROUP BY s_suppkey")
def join_theta(spark: SparkSession, sf_dir: str) -> DataFrame:
    s, c = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "customer")
    return s.join(c, (s.s_nationkey == c.c_nationkey) & (s.s_acctbal > c.c_acctbal)).groupBy("s_suppkey").agg(F.count("*").alias("n"))


@query("join_range", "SELECT p_partkey, name FROM part JOIN (VALUES ('small', 1, 10), ('medium', 11, 30), ('large', 31, 50)) AS r(name, lo, hi) ON p_size BETWEEN lo AND hi")
def join_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranges cut into strips of ten, so that the join has an equality."""
    ranges = spark.sql("SELECT * FROM VALUES ('small', 1, 10), ('medium', 11, 30), ('large', 31, 50) AS r(name, lo, hi)").withColumn("strip", F.explode(F.expr("sequence(lo div 10, hi div 10)")))
    return table(spark, sf_dir, "part").withColumn("strip", F.expr("p_size div 10")).join(F.broadcast(ranges), "strip").where("p_size BETWEEN lo AND hi").select("p_partkey", "name")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))


@query("join_interval_events", "SELECT c.event_id AS click_id, p.event_id AS purchase_id FROM events c JOIN events p ON c.user_id = p.user_id AND p.ts >= c.ts AND p.ts <= c.ts + INTERVAL 1 HOUR WHERE c.event_type = 'click' AND p.event_type = 'purchase'")
def join_interval_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir)
    c, p = e.where("event_type = 'click'").alias("c"), e.where("event_type = 'purchase'").alias("p")
    return c.join(p, F.expr("c.user_id = p.user_id AND p.us >= c.us AND p.us <= c.us + 3600000000")).selectExpr("c.event_id AS click_id", "p.event_id AS purchase_id")


def asof(events: DataFrame, tolerance_us: int | None = None) -> DataFrame:
    """The latest view of the same user at or before each purchase, in one pass over both sorted together."""
    both = events.where("event_type IN ('view', 'purchase')")
    view = F.when(F.col("event_type") == "view", F.struct("us", "event_id"))
    w = Window.partitionBy("user_id").orderBy("us", F.when(F.col("event_type") == "view", 0).otherwise(1), "event_id").rowsBetween(Window.unboundedPreceding, 0)
    out = both.withColumn("v", F.last(view, ignorenulls=True).over(w)).where("event_type = 'purchase'")
    found = F.col("v.event_id") if tolerance_us is None else F.when(F.col("us") - F.col("v.us") <= tolerance_us, F.col("v.event_id"))
    return out.select("event_id", found.alias("view_id"))


ASOF_SQL = """SELECT p.event_id, (SELECT v.event_id FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts <= p.ts {more} ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS view_id
FROM events p WHERE p.event_type = 'purchase'"""


@query("join_asof_backward", ASOF_SQL.format(more=""))
def join_asof_backward(spark: SparkSession, sf_dir: str) -> DataFrame:
    return asof(_events(spark, sf_dir))


@query("join_asof_tolerance", ASOF_SQL.format(more="AND v.ts >= p.ts - INTERVAL 6 HOUR"))
def join_asof_tolerance(spark: SparkSession, sf_dir: str) -> DataFrame:
    return asof(_events(spark, sf_dir), 6 * 3_600_000_000)

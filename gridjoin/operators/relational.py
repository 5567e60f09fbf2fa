"""Sorting, limits, set operations and subqueries."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin.operators.scans import cents
from gridjoin.registry import query
from gridjoin.sources import table

PRICE = "CAST(round(o_totalprice * 100) AS BIGINT)"


@query("sort_multi", f"SELECT o_orderkey, {PRICE} AS price FROM orders ORDER BY price DESC, o_orderkey")
def sort_multi(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", cents("o_totalprice").alias("price")).orderBy(F.desc("price"), "o_orderkey")


@query("topk_orders", f"SELECT o_orderkey, {PRICE} AS price FROM orders ORDER BY price DESC, o_orderkey LIMIT 20")
def topk_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sort_multi(spark, sf_dir).limit(20)


@query("limit_offset", f"SELECT o_orderkey, {PRICE} AS price FROM orders ORDER BY price DESC, o_orderkey LIMIT 20 OFFSET 15")
def limit_offset(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sort_multi(spark, sf_dir).offset(15).limit(20)


@query("topk_per_group", f"SELECT o_custkey, o_orderkey FROM orders QUALIFY row_number() OVER (PARTITION BY o_custkey ORDER BY {PRICE} DESC, o_orderkey) <= 3")
def topk_per_group(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.desc("price"), "o_orderkey")
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", cents("o_totalprice").alias("price"))
    return o.withColumn("rn", F.row_number().over(w)).where("rn <= 3").select("o_custkey", "o_orderkey")


def _keys(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    return table(spark, sf_dir, "customer").select(F.col("c_nationkey").alias("k")), table(spark, sf_dir, "supplier").where("s_nationkey < 12").select(F.col("s_nationkey").alias("k"))


for _name, _word, _use in (
    ("union_all", "UNION ALL", lambda a, b: a.unionByName(b)),
    ("union", "UNION", lambda a, b: a.unionByName(b).distinct()),
    ("intersect", "INTERSECT", lambda a, b: a.intersect(b)),
    ("except", "EXCEPT", lambda a, b: a.subtract(b)),
    ("except_all", "EXCEPT ALL", lambda a, b: a.exceptAll(b)),
    ("intersect_all", "INTERSECT ALL", lambda a, b: a.intersectAll(b)),
):

    @query(f"set_{_name}", f"SELECT c_nationkey AS k FROM customer {_word} SELECT s_nationkey FROM supplier WHERE s_nationkey < 12")
    def _set(spark: SparkSession, sf_dir: str, use=_use) -> DataFrame:
        return use(*_keys(spark, sf_dir))


def _view(spark: SparkSession, sf_dir: str, text: str, *names: str) -> DataFrame:
    """A statement over tables given by name."""
    return spark.sql(text, **{n: table(spark, sf_dir, n) for n in names})


@query("subq_exists", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o_orderpriority = '1-URGENT')")
def subq_exists(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _view(spark, sf_dir, "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_orderpriority = '1-URGENT')", "customer", "orders")


@query("subq_in", "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)")
def subq_in(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _view(spark, sf_dir, "SELECT s_suppkey FROM {supplier} WHERE s_nationkey IN (SELECT n_nationkey FROM {nation} WHERE n_regionkey = 1)", "supplier", "nation")


@query("subq_scalar", "SELECT p_partkey FROM part WHERE p_size > (SELECT avg(p_size) FROM part)")
def subq_scalar(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _view(spark, sf_dir, "SELECT p_partkey FROM {part} WHERE p_size > (SELECT avg(p_size) FROM {part})", "part")


@query("subq_correlated", "SELECT l_partkey, count(*) AS n FROM lineitem l WHERE l_quantity > (SELECT avg(l_quantity) FROM lineitem m WHERE m.l_partkey = l.l_partkey) GROUP BY l_partkey")
def subq_correlated(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _view(spark, sf_dir, "SELECT l_partkey, count(*) AS n FROM {lineitem} l WHERE l_quantity > (SELECT avg(m.l_quantity) FROM {lineitem} m WHERE m.l_partkey = l.l_partkey) GROUP BY l_partkey", "lineitem")

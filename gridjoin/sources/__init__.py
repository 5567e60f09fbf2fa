"""Tables, their fixed schemas, and the derived skewed inputs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.functions import mix

#: Needed by streaming sources, which infer nothing.
SCHEMAS = {
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
}

#: Portable identity of a lineitem row: linear in its keys, equal in SQL elsewhere. Equal rows share it, which costs balance only.
LINE_ID = "(l_orderkey * 7919 + l_linenumber * 104729 + l_partkey * 31 + l_suppkey * 613)"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def stream(spark: SparkSession, path: str, name: str, files: int = 1) -> DataFrame:
    """Files of a table's schema, `files` to a batch."""
    return spark.readStream.schema(SCHEMAS[name]).option("maxFilesPerTrigger", files).parquet(path)


def line_id() -> Column:
    return F.expr(LINE_ID)


def skewed(u: Column) -> Column:
    """A key whose value k has a share of about 1 / (k (k + 1)), made from a number in [0, 100003)."""
    return (F.lit(100003) / (u + 1)).cast("bigint")


def chain(spark: SparkSession, sf_dir: str, skew: bool = False) -> dict[str, DataFrame]:
    """R(y), S(y, z), T(z) of equal sizes out of lineitem; z uniform, or skewed in S and T."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", line_id().alias("rid"))
    z = skewed(F.col("rid") % 100003) if skew else F.col("rid")
    z_t = skewed((F.col("l_orderkey") * 611953 + F.col("rid") * 15485863) % 100003) if skew else F.col("rid")
    return {
        "r": lines.select(F.col("rid").alias("r_id"), F.col("l_orderkey").alias("r_y")),
        "s": lines.select(F.col("rid").alias("s_id"), F.col("l_orderkey").alias("s_y"), z.alias("s_z")),
        "t": lines.select(F.col("rid").alias("t_id"), z_t.alias("t_z")),
    }


CHAIN_SQL = f"""
r AS (SELECT {LINE_ID} AS r_id, l_orderkey AS r_y FROM lineitem),
s AS (SELECT {LINE_ID} AS s_id, l_orderkey AS s_y, {{z_s}} AS s_z FROM lineitem),
t AS (SELECT {LINE_ID} AS t_id, {{z_t}} AS t_z FROM lineitem)"""
UNIFORM_SQL = CHAIN_SQL.format(z_s=LINE_ID, z_t=LINE_ID)
SKEWED_SQL = CHAIN_SQL.format(z_s=f"100003 // ({LINE_ID} % 100003 + 1)", z_t=f"100003 // ((l_orderkey * 611953 + {LINE_ID} * 15485863) % 100003 + 1)")

__all__ = ["CHAIN_SQL", "LINE_ID", "SCHEMAS", "SKEWED_SQL", "UNIFORM_SQL", "chain", "line_id", "mix", "skewed", "stream", "table"]

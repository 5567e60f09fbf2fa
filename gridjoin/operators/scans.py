"""Sources and sinks, projections, filters and scalar functions."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from functools import lru_cache

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.registry import query
from gridjoin.sources import table


def scratch(spark: SparkSession, kind: str) -> str:
    """A fresh folder that driver and executors share; the system's temporary one only in local sessions that name none."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder and not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    folder = folder or _own()
    return f"{folder.rstrip('/')}/gridjoin-{kind}-{uuid.uuid4().hex}"


@lru_cache
def _own() -> str:
    folder = tempfile.mkdtemp(prefix="gridjoin-")
    atexit.register(shutil.rmtree, folder, True)
    return folder


def cents(column: str):
    return F.round(F.col(column) * 100).cast("bigint")


@query("scan_parquet", "SELECT o_orderkey, o_custkey, o_orderstatus, CAST(round(o_totalprice * 100) AS BIGINT) AS price, o_orderpriority FROM orders")
def scan_parquet(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", cents("o_totalprice").alias("price"), "o_orderpriority")


@query("scan_prune", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 45")
def scan_prune(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Two columns and a pushed filter: the scan reads nothing else."""
    return table(spark, sf_dir, "lineitem").where("l_quantity > 45").select("l_orderkey", "l_quantity")


def _roundtrip(name: str, kind: str, sql: str):
    @query(f"scan_{kind}_roundtrip", sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        df, path = table(spark, sf_dir, name), scratch(spark, kind)
        df.write.format(kind).save(path)
        return spark.read.format(kind).schema(df.schema).load(path)

    return run


_roundtrip("nation", "csv", "SELECT * FROM nation")
_roundtrip("region", "json", "SELECT * FROM region")
_roundtrip("part", "orc", "SELECT * FROM part")


@query("scan_partition_prune", "SELECT o_orderkey, o_orderpriority FROM orders WHERE o_orderpriority = '3-MEDIUM'")
def scan_partition_prune(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = scratch(spark, "by-priority")
    table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority").write.partitionBy("o_orderpriority").parquet(path)
    return spark.read.parquet(path).where("o_orderpriority = '3-MEDIUM'").select("o_orderkey", "o_orderpriority")


@query("filter_basic", "SELECT p_partkey, p_brand, p_size FROM part WHERE p_size > 25 AND p_brand <> 'Brand#11'")
def filter_basic(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").where((F.col("p_size") > 25) & (F.col("p_brand") != "Brand#11")).select("p_partkey", "p_brand", "p_size")


@query("filter_in_like_between", "SELECT p_partkey FROM part WHERE p_size IN (1, 5, 9, 14, 23) OR p_name LIKE '%1%' AND p_size BETWEEN 30 AND 40")
def filter_in_like_between(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").where(F.col("p_size").isin(1, 5, 9, 14, 23) | (F.col("p_name").like("%1%") & F.col("p_size").between(30, 40))).select("p_partkey")


@query("project_exprs", "SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, CAST(round(l_extendedprice * 100) AS BIGINT) * (100 - CAST(round(l_discount * 100) AS BIGINT)) AS revenue FROM lineitem")
def project_exprs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", (cents("l_extendedprice") * (100 - cents("l_discount"))).alias("revenue"))


@query("case_when", "SELECT o_orderkey, CASE WHEN o_orderpriority IN ('1-URGENT', '2-HIGH') THEN 'high' WHEN o_orderpriority = '3-MEDIUM' THEN 'medium' ELSE 'low' END AS class FROM orders")
def case_when(spark: SparkSession, sf_dir: str) -> DataFrame:
    p = F.col("o_orderpriority")
    return table(spark, sf_dir, "orders").select("o_orderkey", F.when(p.isin("1-URGENT", "2-HIGH"), "high").when(p == "3-MEDIUM", "medium").otherwise("low").alias("class"))


@query("null_semantics", "SELECT d.doc_id, l.toxic IS NULL AS missing, coalesce(l.toxic, -1) AS toxic, nullif(d.lang, 'en') AS other FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id")
def null_semantics(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, l = table(spark, sf_dir, "documents").select("doc_id", "lang"), table(spark, sf_dir, "labels")  # noqa: E741
    return d.join(l, "doc_id", "left").select("doc_id", F.col("toxic").isNull().alias("missing"), F.coalesce("toxic", F.lit(-1)).alias("toxic"), F.nullif(F.col("lang"), F.lit("en")).alias("other"))


@query("str_basic", "SELECT s_suppkey, upper(s_name) AS up, length(s_name) AS n, substr(s_name, 1, 4) AS head, replace(s_name, '#', '-') AS dashed FROM supplier")
def str_basic(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "supplier").select("s_suppkey", F.upper("s_name").alias("up"), F.length("s_name").cast("bigint").alias("n"), F.substring("s_name", 1, 4).alias("head"), F.replace("s_name", F.lit("#"), F.lit("-")).alias("dashed"))


@query("str_regex", "SELECT s_suppkey, CAST(regexp_extract(s_name, '([0-9]+)', 1) AS BIGINT) AS num FROM supplier")
def str_regex(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "supplier").select("s_suppkey", F.regexp_extract("s_name", "([0-9]+)", 1).cast("bigint").alias("num"))


@query("str_split_words", "SELECT conv_id, turn, len(string_split(text, ' ')) AS words FROM conversations")
def str_split_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "conversations").select("conv_id", "turn", F.size(F.split("text", " ")).cast("bigint").alias("words"))


@query("url_host", "SELECT host, count(*) AS n FROM (SELECT regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages) GROUP BY host")
def url_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "pages").select(F.regexp_extract("url", "^[a-z]+://([^/:?#]+)", 1).alias("host")).groupBy("host").agg(F.count("*").alias("n"))


@query("date_parts", "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(day(o_orderdate) AS INTEGER) AS d, CAST(dayofyear(o_orderdate) AS INTEGER) AS doy FROM orders")
def date_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").select("o_orderkey", F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m"), F.day("o_orderdate").alias("d"), F.dayofyear("o_orderdate").alias("doy"))


@query("date_trunc_agg", "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS month, count(*) AS n FROM orders GROUP BY 1")
def date_trunc_agg(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count("*").alias("n"))


@query("date_diff", "SELECT o_orderkey, date_diff('day', CAST(min(o_orderdate) AS DATE), CAST(max(l_shipdate) AS DATE)) AS days FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderkey")
def date_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    o, l = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")  # noqa: E741
    return o.join(l, o.o_orderkey == l.l_orderkey).groupBy("o_orderkey").agg(F.date_diff(F.max(F.to_date("l_shipdate")), F.min(F.to_date("o_orderdate"))).cast("bigint").alias("days"))


@query("math_basic", "SELECT p_partkey, CAST(p_size % 7 AS INTEGER) AS r, CAST(floor(p_retailprice) AS BIGINT) AS f, CAST(ceil(p_retailprice) AS BIGINT) AS c, CAST(abs(p_size - 25) AS INTEGER) AS a, CAST(sign(p_size - 25) AS INTEGER) AS s FROM part")
def math_basic(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select("p_partkey", (F.col("p_size") % 7).alias("r"), F.floor("p_retailprice").alias("f"), F.ceil("p_retailprice").alias("c"), F.abs(F.col("p_size") - 25).alias("a"), F.signum(F.col("p_size") - 25).cast("int").alias("s"))


@query("math_bucket", "SELECT CAST(CASE WHEN l_quantity >= 50 THEN 6 WHEN l_quantity < 0 THEN 0 ELSE floor(l_quantity / 10) + 1 END AS BIGINT) AS b, count(*) AS n FROM lineitem GROUP BY 1")
def math_bucket(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").groupBy(F.width_bucket("l_quantity", F.lit(0.0), F.lit(50.0), F.lit(5)).alias("b")).agg(F.count("*").alias("n"))


@query("array_ops", "SELECT vec_id, len(embedding) AS n, embedding[1] AS first, embedding[len(embedding)] AS last FROM embeddings")
def array_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = F.col("embedding")
    return table(spark, sf_dir, "embeddings").select("vec_id", F.size(e).cast("bigint").alias("n"), F.element_at(e, 1).alias("first"), F.element_at(e, -1).alias("last"))


@query("array_explode", "SELECT label, count(*) AS n FROM (SELECT label, unnest(embedding) AS x FROM embeddings) WHERE x > 0 GROUP BY label")
def array_explode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select("label", F.explode("embedding").alias("x")).where("x > 0").groupBy("label").agg(F.count("*").alias("n"))


@query("array_higher_order", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS positive, CAST(list_sum(list_transform(embedding, lambda x: CAST(floor(CAST(x AS DOUBLE) * 256) AS BIGINT))) AS BIGINT) AS total FROM embeddings")
def array_higher_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    total = F.aggregate("embedding", F.lit(0).cast("bigint"), lambda a, x: a + F.floor(x.cast("double") * 256))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("positive"), total.alias("total"))


@query("embedding_norm", "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE)))), 4) AS norm FROM embeddings")
def embedding_norm(spark: SparkSession, sf_dir: str) -> DataFrame:
    total = F.aggregate("embedding", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    return table(spark, sf_dir, "embeddings").select("vec_id", F.round(F.sqrt(total), 4).alias("norm"))


@query("map_ops", "SELECT user_id, count(*) FILTER (event_type = 'click') AS clicks, count(*) FILTER (event_type = 'view') AS views FROM events GROUP BY user_id")
def map_ops(spark: SparkSession, sf_dir: str) -> DataFrame:
    per = table(spark, sf_dir, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    m = per.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return m.select("user_id", F.coalesce(F.element_at("m", "click"), F.lit(0)).alias("clicks"), F.coalesce(F.element_at("m", "view"), F.lit(0)).alias("views"))


@query("json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def json_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k bigint").getField("k").alias("k"))


@query("udf_scalar_arrow", "SELECT p_partkey, CASE WHEN p_retailprice < 1000 THEN 'low' WHEN p_retailprice < 1500 THEN 'mid' ELSE 'high' END AS band FROM part")
def udf_scalar_arrow(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.pandas_udf("string")
    def band(price: pd.Series) -> pd.Series:
        return pd.cut(price, [float("-inf"), 1000, 1500, float("inf")], right=False, labels=["low", "mid", "high"]).astype(str)

    return table(spark, sf_dir, "part").select("p_partkey", band("p_retailprice").alias("band"))


@query("udf_grouped_agg", "SELECT l_suppkey, CAST(sum(CAST(l_quantity AS BIGINT) * l_linenumber) AS BIGINT) AS weighted FROM lineitem GROUP BY l_suppkey")
def udf_grouped_agg(spark: SparkSession, sf_dir: str) -> DataFrame:
    @F.pandas_udf("bigint")
    def weighted(q: pd.Series, n: pd.Series) -> int:
        return int((q.astype("int64") * n).sum())

    return table(spark, sf_dir, "lineitem").groupBy("l_suppkey").agg(weighted("l_quantity", "l_linenumber").alias("weighted"))


@query("udtf_words", "SELECT item_id, unnest(string_split(text, ' ')) AS word FROM benchmark")
def udtf_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql.functions import udtf

    @udtf(returnType="word string")
    class Words:
        def eval(self, text: str):
            for w in (text or "").split(" "):
                yield (w,)

    spark.udtf.register("gridjoin_words", Words)
    table(spark, sf_dir, "benchmark").createOrReplaceTempView("gridjoin_benchmark")
    return spark.sql("SELECT item_id, word FROM gridjoin_benchmark, LATERAL gridjoin_words(text)")

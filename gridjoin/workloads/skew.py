"""Skew in time, skew that moves, natural skew of words, and the click stream."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from gridjoin import metrics
from gridjoin.functions import coordinate, coordinate_sql
from gridjoin.operators.scans import scratch
from gridjoin.registry import query
from gridjoin.schemes.ranges import bucket_of
from gridjoin.sources import LINE_ID, chain, line_id, table
from gridjoin.workloads import schemes

CELLS, BATCHES = 8, 20


def _skew_sql(batch: str, cell: str) -> str:
    return f"""SELECT batch, count(*) AS active_cells, round({CELLS} * max(n) / CAST(sum(n) AS DOUBLE), 4) AS skew
FROM (SELECT batch, cell, count(*) AS n FROM (SELECT {batch} AS batch, {cell} AS cell FROM (SELECT *, {LINE_ID} AS uid FROM lineitem)) GROUP BY batch, cell) GROUP BY batch"""


# Arrival in key order: a slice of time is the rows of one key.
ARRIVALS = {
    "sorted": (lambda: F.col("l_suppkey"), "l_suppkey"),
    "shuffled": (lambda: coordinate(line_id(), BATCHES, 3).cast("bigint"), f"CAST({coordinate_sql('uid', BATCHES, 3)} AS BIGINT)"),
}
PLACES = {
    "hash": (lambda: coordinate(F.col("l_suppkey"), CELLS), coordinate_sql("l_suppkey", CELLS)),
    "onebucket": (lambda: coordinate(line_id(), CELLS, 1), coordinate_sql("uid", CELLS, 1)),
    "range": (lambda: F.expr(f"cast(least({CELLS - 1}, (l_suppkey - 1) div 13) as int)"), f"CAST(least({CELLS - 1}, (l_suppkey - 1) // 13) AS INTEGER)"),
}
for _arrival, (_batch, _batch_sql) in ARRIVALS.items():
    for _place, (_cell, _cell_sql) in PLACES.items():
        _name = f"temporal_skew_{_place}" + ("" if _arrival == "sorted" else "_shuffled")

        @query(_name, _skew_sql(_batch_sql, _cell_sql))
        def _temporal(spark: SparkSession, sf_dir: str, batch=_batch, cell=_cell) -> DataFrame:
            """Active cells and skew of each slice of the arrival order."""
            rows = table(spark, sf_dir, "lineitem").select(batch().alias("batch"), cell().alias("cell"))
            return metrics.temporal_skew(rows, CELLS)


def quantile_ends(df: DataFrame, key: str, cells: int, block: int = 1000) -> list[int]:
    """Greatest keys of the ranges that cut df at exact quantiles; a key belongs to the range of the first of its rows.

    Counts per key are summed within blocks of keys and over blocks, so only the blocks' sums are in one task.
    """
    counts = df.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("k")).agg(F.count("*").alias("n")).withColumn("b", F.floor(F.col("k") / block))
    up = Window.orderBy("b").rowsBetween(Window.unboundedPreceding, -1)
    blocks = counts.groupBy("b").agg(F.sum("n").alias("bn")).select("b", F.coalesce(F.sum("bn").over(up), F.lit(0)).alias("before"), F.sum("bn").over(Window.partitionBy()).alias("total"))
    within = Window.partitionBy("b").orderBy("k")
    ranged = counts.withColumn("inner", F.sum("n").over(within) - F.col("n")).join(blocks, "b").select("k", F.expr(f"({cells} * (before + inner)) div total").alias("cell"))
    return sorted(r.k for r in ranged.groupBy("cell").agg(F.max("k").alias("k")).collect())[:-1]


# The range baseline above has the SQL's fixed width, which fits 100 suppliers only; these ranges fit any table.
for _arrival, (_batch, _batch_sql) in ARRIVALS.items():

    @query("temporal_skew_quantile" + ("" if _arrival == "sorted" else "_shuffled"), _skew_sql(_batch_sql, f"CAST({CELLS} * (rank() OVER (ORDER BY l_suppkey) - 1) // count(*) OVER () AS INTEGER)"))
    def _quantile(spark: SparkSession, sf_dir: str, batch=_batch) -> DataFrame:
        """Active cells and skew of each slice of the arrival order, ranges being quantiles of the whole table."""
        lines = table(spark, sf_dir, "lineitem")
        return metrics.temporal_skew(lines.select(batch().alias("batch"), bucket_of("l_suppkey", quantile_ends(lines, "l_suppkey", CELLS)).alias("cell")), CELLS)


# A heavy key that changes every two batches and takes half of each batch.
FLIP_BATCH = coordinate_sql("uid", BATCHES, 3)
FLIP_KEY = f"CASE WHEN uid % 2 = 0 THEN ({FLIP_BATCH} // 2) * 1000003 + 17 ELSE l_orderkey END"


def flip_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "lineitem").select(line_id().alias("uid"), "l_orderkey", coordinate(line_id(), BATCHES, 3).cast("bigint").alias("batch"))
    return rows.withColumn("k", F.when(F.col("uid") % 2 == 0, F.expr("(batch div 2) * 1000003 + 17")).otherwise(F.col("l_orderkey")))


@query("skew_flip_hash", _skew_sql(f"CAST({FLIP_BATCH} AS BIGINT)", coordinate_sql(f"({FLIP_KEY})", CELLS)))
def skew_flip_hash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.temporal_skew(flip_stream(spark, sf_dir).select("batch", coordinate(F.col("k"), CELLS).alias("cell")), CELLS)


@query("skew_flip_random", _skew_sql(f"CAST({FLIP_BATCH} AS BIGINT)", coordinate_sql("uid", CELLS, 1)))
def skew_flip_random(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.temporal_skew(flip_stream(spark, sf_dir).select("batch", coordinate(F.col("uid"), CELLS, 1).alias("cell")), CELLS)


@query("skew_flip_range")
def skew_flip_range(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Ranges are the quantiles of the batch before: right for the data that has just gone."""
    rows = flip_stream(spark, sf_dir)
    ends = rows.groupBy((F.col("batch") + 1).alias("batch")).agg(F.percentile_approx("k", [i / CELLS for i in range(1, CELLS)], 1000).alias("ends"))
    placed = rows.join(F.broadcast(ends), "batch", "left").select("batch", F.coalesce(F.size(F.filter("ends", lambda e: e < F.col("k"))), F.lit(0)).alias("cell"))
    return metrics.temporal_skew(placed, CELLS)


# Hash and one-bucket joins of lines with suppliers, lines arriving in slices of SLICE rows, by supplier or shuffled. The work of a
# cell in a slice is the rows it receives and the results it makes; a slice lasts as long as its busiest cell.
SLICE, MATRIX = 600, (2, 4)
_ORDERS = {"sorted": ("l_suppkey, uid", lambda: [F.col("l_suppkey"), F.col("uid")]), "shuffled": (f"{coordinate_sql('uid', 100003, 4)}, uid", lambda: [coordinate(F.col("uid"), 100003, 4), F.col("uid")])}
_TASKS = f"SELECT l_suppkey, {LINE_ID} AS uid FROM lineitem"


def _makespan_sql(order: str) -> str:
    return f"""(WITH t AS (SELECT l_suppkey, uid, (row_number() OVER (ORDER BY {_ORDERS[order][0]}) - 1) // {SLICE} AS slice FROM ({_TASKS})), j AS (SELECT t.*, s_suppkey FROM t LEFT JOIN supplier ON l_suppkey = s_suppkey),
w AS (SELECT 'hash' AS scheme, slice, {coordinate_sql('l_suppkey', CELLS)} AS cell, count(*) + count(s_suppkey) AS work FROM j GROUP BY ALL
UNION ALL SELECT 'onebucket', slice, cell, sum(work) FROM (SELECT slice, {coordinate_sql('uid', MATRIX[1], 1)} + {MATRIX[1]} * k AS cell, count(*) + count(CASE WHEN {coordinate_sql('coalesce(s_suppkey, 0)', MATRIX[0], 2)} = k THEN s_suppkey END) AS work FROM j, (SELECT unnest([0, 1]) AS k) GROUP BY ALL) GROUP BY ALL)
SELECT scheme, '{order}' AS arrival, CAST(sum(m) AS BIGINT) AS makespan, CAST(sum(n) AS BIGINT) AS work FROM (SELECT scheme, slice, max(work) AS m, sum(work) AS n FROM w GROUP BY scheme, slice) GROUP BY scheme)"""


def in_slices(rows: DataFrame, order: list, size: int, blocks: int = 64) -> DataFrame:
    """rows with their slice of `size` rows in the given order: ranges are sorted apart, and the ranges' counts give each its start.
    Rows that the order leaves tied follow by all their columns, so that slices do not depend on how rows arrive."""
    order = [*order, *rows.columns]
    ranged = rows.repartitionByRange(blocks, *order).sortWithinPartitions(*order).withColumn("__part", F.spark_partition_id()).withColumn("__nth", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    path = scratch(rows.sparkSession, "ranged")
    ranged.write.parquet(path)  # the ranges' bounds are sampled, so they are drawn once
    ranged = rows.sparkSession.read.schema(ranged.schema).parquet(path)
    counts = ranged.groupBy("__part").agg(F.count("*").alias("n"))  # one row for each range
    before = counts.select("__part", F.coalesce(F.sum("n").over(Window.orderBy("__part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("__before"))
    return ranged.join(F.broadcast(before), "__part").withColumn("slice", F.expr(f"(__before + __nth) div {size}")).drop("__part", "__nth", "__before")


@query("temporal_join_makespan", " UNION ALL ".join(_makespan_sql(o) for o in _ORDERS))
def temporal_join_makespan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Time that the joins take when slices follow each other: sorted arrival leaves hash partitioning with one busy cell."""
    supplier = table(spark, sf_dir, "supplier").select("s_suppkey")
    lines = table(spark, sf_dir, "lineitem").select("l_suppkey", line_id().alias("uid"))
    out = None
    for name, (_, order) in _ORDERS.items():
        rows = in_slices(lines, order(), SLICE).join(supplier, F.col("l_suppkey") == F.col("s_suppkey"), "left")
        hashed = rows.select(F.lit("hash").alias("scheme"), "slice", coordinate(F.col("l_suppkey"), CELLS).alias("cell"), F.lit(1).alias("n"), F.col("s_suppkey").isNotNull().cast("int").alias("made"))
        line = F.explode(F.sequence(F.lit(0), F.lit(MATRIX[0] - 1)))
        matrix = rows.withColumn("k", line).select(F.lit("onebucket").alias("scheme"), "slice", (coordinate(F.col("uid"), MATRIX[1], 1) + F.col("k") * MATRIX[1]).alias("cell"), F.lit(1).alias("n"), (F.col("s_suppkey").isNotNull() & (coordinate(F.coalesce("s_suppkey", F.lit(0)), MATRIX[0], 2) == F.col("k"))).cast("int").alias("made"))
        work = hashed.unionByName(matrix).groupBy("scheme", "slice", "cell").agg(F.sum(F.col("n") + F.col("made")).alias("work"))
        part = work.groupBy("scheme", "slice").agg(F.max("work").alias("m"), F.sum("work").alias("n")).groupBy("scheme").agg(F.sum("m").alias("makespan"), F.sum("n").alias("work")).select("scheme", F.lit(name).alias("arrival"), "makespan", "work")
        out = part if out is None else out.unionByName(part)
    return out


@query("resilience_report")
def resilience_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Replication and resilience, measured: copies of a row, fullest over mean cell on skewed keys, mean skew of a slice when
    rows arrive by key and when the heavy key moves (more than 1 is worse), and rows of intermediate relations for a chain."""
    chained = chain(spark, sf_dir, True)
    rows = chained["s"].select("s_id", "s_y", "s_z").withColumn("batch", coordinate(F.col("s_z"), BATCHES, 5).cast("bigint"))
    flips = flip_stream(spark, sf_dir)
    ends = quantile_ends(rows, "s_z", CELLS)
    first = quantile_ends(flips.where("batch = 0"), "k", CELLS)
    cube = {k: schemes.EXAMPLE[k] for k in ("hash", "random", "mixed")}
    loads = {r.scheme: r for r in schemes.load_table(spark, sf_dir).where("data = 'skewed'").collect()}

    def even(cells: DataFrame, p: int) -> float:
        return cells.groupBy("cell").agg(F.count("*").alias("n")).agg(F.max("n") * p / F.sum("n")).first()[0]

    def mean(cells: DataFrame, p: int) -> float:
        return metrics.temporal_skew(cells, p).agg(F.avg("skew")).first()[0]

    two_way = {
        "hash": (1.0, coordinate(F.col("s_z"), CELLS), coordinate(F.col("k"), CELLS)),
        "range": (1.0, bucket_of("s_z", ends), bucket_of("k", first)),
        "one_bucket": (float(sum(MATRIX)) / 2, coordinate(F.col("s_id"), CELLS, 1), coordinate(F.col("uid"), CELLS, 1)),
    }
    t = chained
    middle = t["r"].groupBy("r_y").agg(F.count("*").alias("a")).join(t["s"].groupBy("s_y").agg(F.count("*").alias("b")), F.col("r_y") == F.col("s_y")).agg(F.sum(F.expr("a * b"))).first()[0]
    out = []
    for name, (copies, place, flip) in two_way.items():
        out.append((name, copies, even(rows.select(place.alias("cell")), CELLS), mean(rows.select("batch", place.alias("cell")), CELLS), mean(flips.select("batch", flip.alias("cell")), CELLS), int(middle)))
    keys = {"hash": ("s_y", "s_z"), "random": ("s_id",), "mixed": ("s_y",)}
    for name, c in cube.items():
        sizes = [a.size for a in c.axes if a.size > 1]
        own = [coordinate(F.col(k), d, i) for i, (k, d) in enumerate(zip(keys[name], sizes))]
        cell = own[0] if len(own) == 1 else own[0] * sizes[1] + own[1]
        p = sizes[0] if len(own) == 1 else sizes[0] * sizes[1]
        moved = [coordinate(F.col("uid" if name == "random" else "l_orderkey"), sizes[0], 0), coordinate(F.col("k"), sizes[1], 1)]
        flip = moved[0] * sizes[1] + moved[1] if name == "hash" else moved[0]
        out.append((f"{name}_cube", float(loads[name].replication), float(loads[name].skew_degree), mean(rows.select("batch", cell.alias("cell")), p), mean(flips.select("batch", flip.alias("cell")), p), 0))
    return spark.createDataFrame([(n, *(round(float(x), 4) for x in v), m) for n, *v, m in out], "scheme string, copies double, data_skew double, temporal_skew double, fluctuation double, intermediates long")


WORDS_SQL = "SELECT w, count(*) AS n FROM (SELECT unnest(string_split_regex(trim(lower(text), ' ' || chr(10)), '[ \\n]+')) AS w FROM {t}) WHERE w <> '' GROUP BY w"


@query("word_join_count", f"SELECT a.w, a.n AS n_docs, b.n AS n_conv, a.n * b.n AS pairs FROM ({WORDS_SQL.format(t='documents')}) a JOIN ({WORDS_SQL.format(t='conversations')}) b ON a.w = b.w")
def word_join_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Join size of documents and conversations on words, from counts: the pairs themselves are never made."""
    def words(name: str) -> DataFrame:
        text = F.split(F.lower("text"), "[ \\n]+")
        return table(spark, sf_dir, name).select(F.explode(text).alias("w")).where("w <> ''").groupBy("w").agg(F.count("*").alias("n"))

    a, b = words("documents").withColumnRenamed("n", "n_docs"), words("conversations").withColumnRenamed("n", "n_conv")
    return a.join(b, "w").select("w", "n_docs", "n_conv", F.expr("n_docs * n_conv").alias("pairs"))


VIEW_SQL = """SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts > v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR
WHERE v.event_type = 'view' AND p.event_type = 'purchase'"""


@query("view_to_purchase", VIEW_SQL)
def view_to_purchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Purchases within an hour after a view of the same user; users meet by hour, so a busy user is many small groups."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    v = e.where("event_type = 'view'").select(F.col("event_id").alias("view_id"), "user_id", F.col("us").alias("v_us"), F.explode(F.array(F.expr(f"us div {hour}"), F.expr(f"us div {hour} + 1"))).alias("h"))
    p = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase_id"), "user_id", F.col("us").alias("p_us"), F.expr(f"us div {hour}").alias("h"))
    return v.join(p, ["user_id", "h"]).where(f"p_us > v_us AND p_us <= v_us + {hour}").select("view_id", "purchase_id")

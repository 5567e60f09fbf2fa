"""Streaming queries over replayed tables: windows, deduplication, joins, and the online multi-way join."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.local.cells import Window, cube_online_join, envelope
from gridjoin.local.native import delta_plan
from gridjoin.query import JoinGraph, MultiwayQuery
from gridjoin.registry import query
from gridjoin.sources import SCHEMAS, line_id, stream, table
from gridjoin.streaming import collected, event_files, replay
from gridjoin.operators.scans import scratch
from gridjoin.schemes import Cube, HashCube
from gridjoin.workloads.cluster import MACHINE_SQL, failing_graph, machine_score


def _events(spark: SparkSession, sf_dir: str, parts: int = 3) -> DataFrame:
    """Replayed events with event time as a timestamp."""
    events = table(spark, sf_dir, "events")
    return stream(spark, event_files(spark, events, parts), "events").withColumn("ts", F.col("ts").cast("timestamp"))


@query("stream_tumbling", "SELECT event_type, epoch_us(date_trunc('hour', ts)) AS w, count(*) AS n FROM events GROUP BY 1, 2")
def stream_tumbling(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = _events(spark, sf_dir).groupBy("event_type", F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return collected(out, "complete").select("event_type", F.unix_micros("w.start").alias("w"), "n")


@query("stream_sliding", """SELECT event_type, (epoch_us(ts) // 900000000 - k) * 900000000 AS w, count(*) AS n FROM events, (SELECT unnest([0, 1, 2, 3]) AS k) GROUP BY 1, 2""")
def stream_sliding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = _events(spark, sf_dir).groupBy("event_type", F.window("ts", "1 hour", "15 minutes").alias("w")).agg(F.count("*").alias("n"))
    return collected(out, "complete").select("event_type", F.unix_micros("w.start").alias("w"), "n")


@query("stream_session", """WITH e AS (SELECT user_id, epoch_us(ts) AS us FROM events), g AS (SELECT *, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us) < 1800000000 THEN 0 ELSE 1 END AS fresh FROM e),
s AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, min(us) AS started, count(*) AS n FROM s GROUP BY user_id, k""")
def stream_session(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = _events(spark, sf_dir).groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count("*").alias("n"))
    return collected(out, "complete").select("user_id", F.unix_micros("w.start").alias("started"), "n")


@query("stream_dedup", "SELECT event_id, event_type FROM events")
def stream_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every file arrives twice; the second arrival goes."""
    events = table(spark, sf_dir, "events")
    path = event_files(spark, events.unionByName(events), 2)
    twice = stream(spark, path, "events").withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "2 hours")
    return collected(twice.dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"))


@query("stream_static_join", "SELECT event_id, c_nationkey FROM events JOIN customer ON user_id = c_custkey")
def stream_static_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    return collected(_events(spark, sf_dir).join(c, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_nationkey"))


@query("stream_join_interval", """SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM events v JOIN events p ON v.user_id = p.user_id AND p.ts > v.ts AND p.ts <= v.ts + INTERVAL 1 HOUR
WHERE v.event_type = 'view' AND p.event_type = 'purchase'""")
def stream_join_interval(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Views and purchases as two streams; the watermark lets Spark forget views older than an hour."""
    path = event_files(spark, table(spark, sf_dir, "events"), 3)

    def kind(name: str, prefix: str) -> DataFrame:
        s = stream(spark, path, "events").where(F.col("event_type") == name)
        return s.select(F.col("event_id").alias(f"{prefix}_id"), F.col("user_id").alias(f"{prefix}_user"), F.col("ts").cast("timestamp").alias(f"{prefix}_ts")).withWatermark(f"{prefix}_ts", "10 minutes")

    out = kind("view", "view").join(kind("purchase", "purchase"), F.expr("view_user = purchase_user AND purchase_ts > view_ts AND purchase_ts <= view_ts + INTERVAL 1 HOUR"))
    return collected(out.select("view_id", "purchase_id"))


@query("stream_late_drop", """SELECT epoch_us(ts) // 3600000000 * 3600000000 AS w, count(*) AS n FROM events, (SELECT max(epoch_us(ts)) - 7200000000 AS mark FROM events)
WHERE epoch_us(ts) // 3600000000 * 3600000000 + 3600000000 <= mark GROUP BY 1""")
def stream_late_drop(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Windows close two hours behind the latest event; what is later is dropped and what closed is emitted."""
    out = _events(spark, sf_dir, 4).withWatermark("ts", "2 hours").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count("*").alias("n"))
    return collected(out, "append").select(F.unix_micros("w.start").alias("w"), "n")


# Views and purchases of a user that share a window, as far as both are alive at the last watermark.
DAY = 86_400_000
WINDOWS = {"stream_window_expiry": Window(7 * DAY, 7 * DAY), "stream_window_sliding": Window(7 * DAY, DAY)}
DELAY = 600_000


def _expiry_sql(w: Window) -> str:
    end = f"(t // {w.slide}) * {w.slide} + {w.length}"
    return f"""WITH e AS (SELECT event_id, user_id, event_type, epoch_us(ts) // 1000 AS t FROM events), w AS (SELECT max(t) - {DELAY} AS mark FROM e WHERE event_type IN ('view', 'purchase')),
a AS (SELECT e.*, {end} AS until FROM e, w WHERE {end} > mark)
SELECT v.event_id AS view_id, p.event_id AS purchase_id FROM a v JOIN a p ON v.user_id = p.user_id AND v.event_type = 'view' AND p.event_type = 'purchase'
WHERE greatest(v.t, p.t) < least(v.until, p.until)"""


def _windowed(spark: SparkSession, sf_dir: str, window: Window) -> DataFrame:
    """Signed results of the windowed join; all rows arrive by time, in three files."""
    events = table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))

    def kind(name: str, prefix: str) -> DataFrame:
        return events.where(F.col("event_type") == name).select(F.col("event_id").alias(f"{prefix}_id"), F.col("user_id").alias(f"{prefix}_user"), F.col("ts").alias(f"{prefix}_ts"))

    graph = MultiwayQuery().relation("views", kind("view", "view"), "view_id").relation("purchases", kind("purchase", "purchase"), "purchase_id").equi("view_user", "purchase_user").graph()
    times = {"views": "view_ts", "purchases": "purchase_ts"}
    rows = envelope(graph, HashCube.plan(graph, {"views": 1.0, "purchases": 1.0}, 8), time=times)
    path = event_files(spark, rows, 3)
    arriving = spark.newSession().readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(path).withWatermark("ts", f"{DELAY} milliseconds")
    return collected(cube_online_join(arriving, graph, "views", window, times))


for _key, _window in WINDOWS.items():

    @query(_key, _expiry_sql(_window))
    def _expiring(spark: SparkSession, sf_dir: str, window=_window) -> DataFrame:
        """Windows on top of the full-history join: rows leave as deletions when the watermark passes their last window, and the
        sum of all changes is the join of the rows alive."""
        signed = _windowed(spark, sf_dir, window)
        return signed.groupBy("view_id", "purchase_id").agg(F.sum("_m").alias("m")).where("m <> 0").select("view_id", "purchase_id")


@query("scheduler_score_stream", MACHINE_SQL)
def scheduler_score_stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The machine score kept up to date while tasks arrive in files: each batch's change of the three-way join by the delta
    rule, jobs and machines being there from the start. Stored batches are tables, so a batch that runs again changes nothing."""
    tasks = table(spark, sf_dir, "lineitem").select(line_id().alias("task"), "l_orderkey", "l_suppkey", "l_returnflag")
    source, result = scratch(spark, "tasks"), scratch(spark, "joined")
    for i in range(3):
        tasks.where(F.pmod("task", F.lit(3)) == i).coalesce(2).write.mode("append").parquet(source)
    jobs = table(spark, sf_dir, "orders").select("o_orderkey", F.lit(1).alias("_m"))
    machines = table(spark, sf_dir, "supplier").select("s_suppkey", F.lit(1).alias("_m"))
    done: list[int] = []

    def sink(batch: DataFrame, batch_id: int) -> None:
        delta = batch.withColumn("_m", F.lit(1))
        graph = MultiwayQuery().relation("jobs", jobs, "o_orderkey").relation("tasks", delta, "task").relation("machines", machines, "s_suppkey").equi("o_orderkey", "l_orderkey").equi("l_suppkey", "s_suppkey").graph()
        change = delta_plan(graph, {"tasks": delta}, {"machines": machines}, {"jobs": jobs})
        change.select("s_suppkey", "l_orderkey", "l_returnflag", "_m").write.mode("overwrite").parquet(f"{result}/batch={batch_id}")
        done.append(batch_id)

    arriving = spark.readStream.schema("task bigint, l_orderkey bigint, l_suppkey bigint, l_returnflag string").option("maxFilesPerTrigger", 2).parquet(source)
    replay(arriving, "append", sink)
    joined = spark.read.parquet(*(f"{result}/batch={i}" for i in done))
    return machine_score(joined)


# Rows that a cell may keep: a task holds the cell it works on.
CELL = 1 << 19


def online_cube(graph: JoinGraph, sizes: dict[str, float], p: int = 8) -> Cube:
    """The hash cube of p cells, or of so many more that the load of a cell stays within CELL."""
    while (cube := HashCube.plan(graph, sizes, p)).predicted_load() > CELL:
        p *= 2
    return cube


def _online(spark: SparkSession, sf_dir: str, local: str) -> DataFrame:
    """Failed tasks of production jobs on machines, all three relations arriving in files, joined in cells that keep state."""
    graph, sizes = failing_graph(spark, sf_dir)
    cube = online_cube(graph, sizes)
    rows, path = envelope(graph, cube), scratch(spark, "envelope")
    for i in range(2):
        rows.where(F.pmod(F.xxhash64("ord", "rel"), F.lit(2)) == i).write.mode("append").parquet(path)
    files = len(spark.read.parquet(path).inputFiles())
    own = spark.newSession()
    # A new session starts from 200; each partition keeps a state store on disk and in memory, whether it has a cell or not.
    own.conf.set("spark.sql.shuffle.partitions", min(int(spark.conf.get("spark.sql.shuffle.partitions")), 2 * cube.cells))
    arriving = own.readStream.schema(rows.schema).option("maxFilesPerTrigger", -(-files // 2)).parquet(path)
    joined = collected(cube_online_join(arriving, graph, local))
    return joined.groupBy("s_suppkey").agg(F.count("*").alias("failures"))


ONLINE_SQL = "SELECT s_suppkey, count(*) AS failures FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R' GROUP BY s_suppkey"
for _key, _local in (("stream_view_tree", "views"), ("stream_indexed_join", "indexed")):

    @query(_key, ONLINE_SQL)
    def _stateful(spark: SparkSession, sf_dir: str, local=_local) -> DataFrame:
        return _online(spark, sf_dir, local)


__all__ = ["SCHEMAS"]

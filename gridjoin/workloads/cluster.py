"""Cluster monitoring on jobs (orders), tasks (lineitem) and machines (supplier)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin.local.cells import cube_local_join, local_join_work
from gridjoin.local.native import anti_join, cube_join, left_join, pipeline_join, semi_join
from gridjoin.query import JoinGraph, MultiwayQuery
from gridjoin.registry import query
from gridjoin.schemes import Cube, HashCube, MixedCube, RandomCube
from gridjoin.session import cube_session
from gridjoin.sources import LINE_ID, line_id, table

P = 16
JOBS = "o_orderpriority = '1-URGENT'"
FAILED = "l_returnflag = 'R'"


def inputs(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    jobs = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus")
    tasks = table(spark, sf_dir, "lineitem").select(line_id().alias("task"), "l_orderkey", "l_suppkey", "l_returnflag")
    machines = table(spark, sf_dir, "supplier").select("s_suppkey", "s_name", "s_nationkey")
    return jobs, tasks, machines


def failing_graph(spark: SparkSession, sf_dir: str) -> tuple[JoinGraph, dict[str, float]]:
    jobs, tasks, machines = inputs(spark, sf_dir)
    jobs, tasks = jobs.where(JOBS).select("o_orderkey"), tasks.where(FAILED).select("task", "l_orderkey", "l_suppkey")
    sizes = {"jobs": float(jobs.count()), "tasks": float(tasks.count()), "machines": float(machines.count())}
    q = MultiwayQuery().relation("jobs", jobs, "o_orderkey", ("o_orderkey",), size=int(sizes["jobs"])).relation("tasks", tasks, "task", size=int(sizes["tasks"]))
    q = q.relation("machines", machines.select("s_suppkey", "s_name"), "s_suppkey", ("s_suppkey",), size=int(sizes["machines"]))
    return q.equi("o_orderkey", "l_orderkey").equi("l_suppkey", "s_suppkey").graph(), sizes


def _planned(spark: SparkSession, sf_dir: str, kind, p: int = P, **more) -> tuple[JoinGraph, Cube]:
    """Graph over inputs of a session with as many shuffle partitions as the cube has cells."""
    graph, sizes = failing_graph(spark, sf_dir)
    cube = kind.plan(graph, sizes, p, **more)
    graph, _ = failing_graph(cube_session(spark, cube.cells), sf_dir)
    return graph, cube


FAILING_SQL = """SELECT s_suppkey, s_name, count(*) AS failures FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey
WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R' GROUP BY s_suppkey, s_name HAVING count(*) >= 45"""


@query("failing_machines", FAILING_SQL)
def failing_machines(spark: SparkSession, sf_dir: str, threshold: int = 45) -> DataFrame:
    """Machines that often fail tasks of production jobs: mixed cube, order key free of skew, machine key not trusted."""
    graph, cube = _planned(spark, sf_dir, MixedCube, skew_free={"o_orderkey"})
    return cube_join(graph, cube).groupBy("s_suppkey", "s_name").agg(F.count("*").alias("failures")).where(F.col("failures") >= threshold)


for _name, _kind, _hint in (("hash", HashCube, "merge"), ("random", RandomCube, "merge"), ("hash_shuffled", HashCube, "shuffle_hash")):

    @query(f"failing_machines_{_name}", FAILING_SQL)
    def _failing(spark: SparkSession, sf_dir: str, kind=_kind, hint=_hint) -> DataFrame:
        graph, cube = _planned(spark, sf_dir, kind)
        return cube_join(graph, cube, hint).groupBy("s_suppkey", "s_name").agg(F.count("*").alias("failures")).where("failures >= 45")


@query("failing_machines_pipeline", FAILING_SQL)
def failing_pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph, _ = failing_graph(spark, sf_dir)
    return pipeline_join(graph).groupBy("s_suppkey", "s_name").agg(F.count("*").alias("failures")).where("failures >= 45")


for _local in ("indexed", "views"):

    @query(f"failing_machines_{_local}", FAILING_SQL)
    def _failing_local(spark: SparkSession, sf_dir: str, local=_local) -> DataFrame:
        """Hash cube with an online local join in each cell: indexes on base relations, or recursive views."""
        graph, sizes = failing_graph(spark, sf_dir)
        cube = HashCube.plan(graph, sizes, 64)
        return cube_local_join(graph, cube, local).groupBy("s_suppkey", "s_name").agg(F.count("*").alias("failures")).where("failures >= 45")


@query("local_join_work")
def local_work(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Look-ups of indexed and view-keeping local joins for the same plan and arrivals: the share of local work."""
    graph, sizes = failing_graph(spark, sf_dir)
    return local_join_work(graph, HashCube.plan(graph, sizes, 64))


@query("failing_topk", "SELECT s_suppkey, count(*) AS failures FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R' GROUP BY s_suppkey ORDER BY failures DESC, s_suppkey LIMIT 10")
def failing_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph, cube = _planned(spark, sf_dir, MixedCube, skew_free={"o_orderkey"})
    return cube_join(graph, cube).groupBy("s_suppkey").agg(F.count("*").alias("failures")).orderBy(F.desc("failures"), "s_suppkey").limit(10)


@query("cube_semi", "SELECT s_suppkey, s_name FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R')")
def cube_semi(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph, cube = _planned(spark, sf_dir, HashCube)
    return semi_join(graph, cube, "machines")


@query("cube_anti", "SELECT o_orderkey FROM orders WHERE o_orderpriority = '1-URGENT' AND o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R' AND l_suppkey IN (SELECT s_suppkey FROM supplier))")
def cube_anti(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph, cube = _planned(spark, sf_dir, HashCube)
    return anti_join(graph, cube, "jobs")


@query("cube_left", f"SELECT o_orderkey, task, s_suppkey FROM orders LEFT JOIN (SELECT {LINE_ID} AS task, l_orderkey, s_suppkey FROM lineitem JOIN supplier ON l_suppkey = s_suppkey WHERE l_returnflag = 'R') ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT'")
def cube_left(spark: SparkSession, sf_dir: str) -> DataFrame:
    graph, cube = _planned(spark, sf_dir, HashCube)
    return left_join(graph, cube, "jobs").select("o_orderkey", "task", "s_suppkey")


def _joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All tasks with job and machine by the hash cube."""
    def graph_of(s):
        jobs, tasks, machines = inputs(s, sf_dir)
        return MultiwayQuery().relation("jobs", jobs.select("o_orderkey"), "o_orderkey").relation("tasks", tasks, "task").relation("machines", machines.select("s_suppkey", "s_nationkey"), "s_suppkey").equi("o_orderkey", "l_orderkey").equi("l_suppkey", "s_suppkey").graph()

    graph = graph_of(spark)
    sizes = {r.name: float(r.df.count()) for r in graph.relations}
    cube = HashCube.plan(graph, sizes, P)
    return cube_join(graph_of(cube_session(spark, cube.cells)), cube)


def machine_score(tasks: DataFrame) -> DataFrame:
    out = tasks.groupBy("s_suppkey").agg(F.count("*").alias("tasks"), F.count_if(F.col("l_returnflag") == "R").alias("failed"), F.count_if(F.col("l_returnflag") == "A").alias("preempted"), F.countDistinct("l_orderkey").alias("jobs"))
    return out.withColumn("bad_permille", F.expr("(failed + preempted) * 1000 div tasks"))


MACHINE_SQL = """SELECT s_suppkey, count(*) AS tasks, count(*) FILTER (l_returnflag = 'R') AS failed, count(*) FILTER (l_returnflag = 'A') AS preempted, count(DISTINCT l_orderkey) AS jobs,
(count(*) FILTER (l_returnflag = 'R') + count(*) FILTER (l_returnflag = 'A')) * 1000 // count(*) AS bad_permille
FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_suppkey"""


@query("scheduler_score_machine", MACHINE_SQL)
def scheduler_score_machine(spark: SparkSession, sf_dir: str) -> DataFrame:
    return machine_score(_joined(spark, sf_dir))


@query("scheduler_score_job", """SELECT o_orderkey, count(*) AS tasks, count(DISTINCT l_suppkey) AS machines, count(DISTINCT s_nationkey) AS racks, count(*) FILTER (l_returnflag IN ('R', 'A')) AS bad
FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey GROUP BY o_orderkey""")
def scheduler_score_job(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _joined(spark, sf_dir).groupBy("o_orderkey").agg(F.count("*").alias("tasks"), F.countDistinct("l_suppkey").alias("machines"), F.countDistinct("s_nationkey").alias("racks"), F.count_if(F.col("l_returnflag").isin("R", "A")).alias("bad"))


def total_score(machines: DataFrame) -> DataFrame:
    sums = machines.agg(F.sum(F.expr("(1000 - bad_permille) * jobs")).alias("g"), F.sum("jobs").alias("j"), F.max("jobs").alias("m"), F.count("*").alias("n"))
    return sums.select(F.expr("g div j - (m * 1000 div (j div n) - 1000)").cast("bigint").alias("score"))


TOTAL_SQL = f"WITH m AS ({MACHINE_SQL}) SELECT CAST(sum((1000 - bad_permille) * jobs) // sum(jobs) - (max(jobs) * 1000 // (sum(jobs) // count(*)) - 1000) AS BIGINT) AS score FROM m"


@query("scheduler_score_total", TOTAL_SQL)
def scheduler_score_total(spark: SparkSession, sf_dir: str) -> DataFrame:
    return total_score(scheduler_score_machine(spark, sf_dir))

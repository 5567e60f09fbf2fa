"""The worked example of three relations and 64 machines, and joins of the given tables under every scheme."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin import metrics
from gridjoin.adaptive.matrix import OnlineTwoWay, following_sizes, leaving_hash
from gridjoin.adaptive.one_bucket import shape
from gridjoin.adaptive.skew import skew_verdict
from gridjoin.local.native import cube_join, delta_plan, pipeline_join
from gridjoin.plans import PhysicalChoice, sql as run_sql
from gridjoin.query import JoinGraph, MultiwayQuery
from gridjoin.registry import query
from gridjoin.routing import joinable, routed_counts, routed_sql
from gridjoin.schemes import Axis, Cube, HashCube, MixedCube, RandomCube
from gridjoin.schemes.ranges import Band, EquiWeight, MBucket, join_distribution
from gridjoin.session import cube_session
from gridjoin.sources import LINE_ID, SKEWED_SQL, UNIFORM_SQL, chain, line_id, table

# Joins of orders, lineitem and part: the same rows under every scheme.
CHAIN_JOIN_SQL = f"SELECT o_orderkey, {LINE_ID} AS task, p_partkey, o_orderpriority, p_brand FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey"


def chain_graph(spark: SparkSession, sf_dir: str) -> JoinGraph:
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_orderpriority")
    lines = table(spark, sf_dir, "lineitem").select(line_id().alias("task"), "l_orderkey", "l_partkey")
    part = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    return MultiwayQuery().relation("orders", orders, "o_orderkey").relation("lines", lines, "task").relation("part", part, "p_partkey").equi("o_orderkey", "l_orderkey").equi("l_partkey", "p_partkey").graph()


def _chain_join(spark: SparkSession, sf_dir: str, plan, keep_cell: bool = False) -> DataFrame:
    graph = chain_graph(spark, sf_dir)
    cube = plan(graph, {r.name: float(r.df.count()) for r in graph.relations})
    return cube_join(chain_graph(cube_session(spark, cube.cells), sf_dir), cube, keep_cell=keep_cell)


OUT = ("o_orderkey", "task", "p_partkey", "o_orderpriority", "p_brand")
PLANS = {
    "chain_hash_cube": lambda g, s: HashCube.plan(g, s, 16),
    "chain_random_cube": lambda g, s: RandomCube.plan(g, s, 16),
    "chain_mixed_cube": lambda g, s: MixedCube.plan(g, s, 16, {"o_orderkey"}),
}
for _name, _plan in PLANS.items():

    @query(_name, CHAIN_JOIN_SQL)
    def _chain(spark: SparkSession, sf_dir: str, plan=_plan) -> DataFrame:
        return _chain_join(spark, sf_dir, plan).select(*OUT)


@query("chain_pipeline", CHAIN_JOIN_SQL)
def chain_pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pipeline_join(chain_graph(spark, sf_dir)).select(*OUT)


@query("chain_sequential", CHAIN_JOIN_SQL)
def chain_sequential(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Baseline: one cell, the limit of temporal skew."""
    return _chain_join(spark, sf_dir, lambda g, s: HashCube.plan(g, s, 1)).select(*OUT)


@query("chain_sql", "SELECT p_brand, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey WHERE o_orderpriority = '1-URGENT' GROUP BY p_brand")
def chain_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The declarative surface: the text becomes a join graph and runs as a hash cube."""
    text = "SELECT p_brand, count(*) AS n FROM orders, lines, part WHERE o_orderkey = l_orderkey AND l_partkey = p_partkey AND o_orderpriority = '1-URGENT' GROUP BY p_brand"
    s = cube_session(spark, 12)
    tables = {r.name: r.df for r in chain_graph(s, sf_dir).relations}
    return run_sql(s, text, tables, {"orders": "o_orderkey", "lines": "task", "part": "p_partkey"}, PhysicalChoice("hash", p=16))


@query("ship_before_order", f"SELECT o_orderkey, {LINE_ID} AS task FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND l_shipdate < o_orderdate")
def ship_before_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """An inequality beside the key: the mixed cube places both relations at random where the predicate reaches."""
    def graph_of(s):
        return MultiwayQuery().relation("orders", table(s, sf_dir, "orders").select("o_orderkey", "o_orderdate"), "o_orderkey").relation("lines", table(s, sf_dir, "lineitem").select(line_id().alias("task"), "l_orderkey", "l_shipdate"), "task").equi("o_orderkey", "l_orderkey").theta("l_shipdate < o_orderdate", "orders", "lines").graph()

    graph = graph_of(spark)
    cube = MixedCube.plan(graph, {r.name: float(r.df.count()) for r in graph.relations}, 16, {"o_orderkey"})
    return cube_join(graph_of(cube_session(spark, cube.cells)), cube).select("o_orderkey", "task")


@query("producers_per_output", "SELECT CAST(1 AS BIGINT) AS producers, count(*) AS n FROM (SELECT DISTINCT * FROM (" + CHAIN_JOIN_SQL + "))")
def producers_per_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    joined = _chain_join(spark, sf_dir, PLANS["chain_mixed_cube"], keep_cell=True)
    return metrics.producers_per_output(joined, list(OUT)).groupBy("producers").agg(F.count("*").alias("n"))


# The worked example: equal sizes, y and z.
def example_graph(spark: SparkSession, sf_dir: str, skew: bool) -> JoinGraph:
    t = chain(spark, sf_dir, skew)
    return MultiwayQuery().relation("r", t["r"], "r_id").relation("s", t["s"], "s_id").relation("t", t["t"], "t_id").equi("r_y", "s_y").equi("s_z", "t_z").graph()


EQUAL = {"r": 1.0, "s": 1.0, "t": 1.0}


class _Named:
    def __init__(self, name: str):
        self.name, self.row_id = name, f"{name}_id"


class _Names:
    """The example's relations and key classes without any input."""

    classes = {"r_y": {"r": "r_y", "s": "s_y"}, "s_z": {"s": "s_z", "t": "t_z"}}
    theta: list = []

    relations = [_Named(n) for n in "rst"]

    def touched_by_theta(self):
        return set()

    def relation(self, name):
        return next(r for r in self.relations if r.name == name)


EXAMPLE = {
    "hash": HashCube.plan(_Names(), EQUAL, 64),
    "random": RandomCube.plan(_Names(), EQUAL, 64),
    "mixed": MixedCube.plan(_Names(), EQUAL, 64, {"r_y"}),
}


def shown(cube: Cube) -> str:
    """Sizes of the axes that divide anything."""
    return " x ".join(str(d) for d in cube.dims if d > 1)


CASES = [("hash", False), ("random", False), ("mixed", False), ("hash", True), ("random", True), ("mixed", True)]


def _summary_sql(scheme: str, skew: bool) -> str:
    cube = EXAMPLE[scheme]
    return f"""SELECT '{scheme}' AS scheme, '{"skewed" if skew else "uniform"}' AS data, '{shown(cube)}' AS dims, routed, max_load, cells_used,
round(max_load / h, 4) AS load_in_h, round(max_load * cells_used / routed, 4) AS skew_degree, round(routed / (3.0 * h), 4) AS replication
FROM (WITH {SKEWED_SQL if skew else UNIFORM_SQL}, c AS ({routed_sql(_Names(), cube)}), l AS (SELECT cell, sum(n) AS load FROM c GROUP BY cell)
SELECT CAST(sum(load) AS BIGINT) AS routed, CAST(max(load) AS BIGINT) AS max_load, count(*) AS cells_used, CAST((SELECT count(*) FROM r) AS DOUBLE) AS h FROM l)"""


@query("load_table", " UNION ALL ".join(_summary_sql(*c) for c in CASES))
def load_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Measured loads of the three cube schemes on 64 machines, uniform and skewed."""
    h = table(spark, sf_dir, "lineitem").count()
    out = None
    for scheme, skew in CASES:
        cube = EXAMPLE[scheme]
        one = metrics.load_summary(routed_counts(example_graph(spark, sf_dir, skew), cube), h)
        one = one.select(F.lit(scheme).alias("scheme"), F.lit("skewed" if skew else "uniform").alias("data"), F.lit(shown(cube)).alias("dims"), "routed", "max_load", "cells_used", "load_in_h", "skew_degree", F.round(F.col("routed") / (3.0 * h), 4).alias("replication"))
        out = one if out is None else out.unionByName(one)
    return out


for _scheme in EXAMPLE:

    @query(f"route_{_scheme}_cube", f"WITH {SKEWED_SQL} {routed_sql(_Names(), EXAMPLE[_scheme])}")
    def _route(spark: SparkSession, sf_dir: str, scheme=_scheme) -> DataFrame:
        return routed_counts(example_graph(spark, sf_dir, True), EXAMPLE[scheme])


@query("cell_loads", f"WITH {SKEWED_SQL} SELECT cell, CAST(sum(n) AS BIGINT) AS load FROM ({routed_sql(_Names(), EXAMPLE['mixed'])}) GROUP BY cell")
def cell_loads(spark: SparkSession, sf_dir: str) -> DataFrame:
    return metrics.cell_load(routed_counts(example_graph(spark, sf_dir, True), EXAMPLE["mixed"]))


# Known axes of the worked example; load (in H, the size of s) and copies per row from the sizes that the tables give.
BEST_DIMS_SQL = f"""WITH {SKEWED_SQL}, n AS (SELECT CAST((SELECT count(r_y) FROM r) AS DOUBLE) AS r, CAST((SELECT count(s_y + s_z) FROM s) AS DOUBLE) AS s, CAST((SELECT count(t_z) FROM t) AS DOUBLE) AS t)
SELECT 'hash' AS scheme, '8 x 8' AS dims, round((r / 8 + s / 64 + t / 8) / s, 6) AS load_in_h, round((8 * r + s + 8 * t) / (r + s + t), 6) AS replication FROM n
UNION ALL SELECT 'random', '4 x 4 x 4', round((r + s + t) / 4 / s, 6), round(16 * (r + s + t) / (r + s + t), 6) FROM n
UNION ALL SELECT 'mixed', '9 x 7', round(((r + s) / 9 + t / 7) / s, 6), round((7 * r + 7 * s + 9 * t) / (r + s + t), 6) FROM n"""


@query("best_dims_table", BEST_DIMS_SQL)
def best_dims_table(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best axes for the sizes of the example's relations, counted without rows that lack a key."""
    sizes = {r.name: float(joinable(example_graph(spark, sf_dir, True), r.name).count()) for r in _Names.relations}
    cubes = {"hash": HashCube.plan(_Names(), sizes, 64), "random": RandomCube.plan(_Names(), sizes, 64), "mixed": MixedCube.plan(_Names(), sizes, 64, {"r_y"})}
    rows = [(k, shown(c), round(c.predicted_load() / max(sizes["s"], 1), 6), round(c.predicted_replication(), 6)) for k, c in cubes.items()]
    return spark.createDataFrame(rows, "scheme string, dims string, load_in_h double, replication double")


@query("skew_chain_count", f"WITH {SKEWED_SQL} SELECT CAST(sum(ny * nz) AS BIGINT) AS n FROM s JOIN (SELECT r_y, count(*) AS ny FROM r GROUP BY r_y) ON s_y = r_y JOIN (SELECT t_z, count(*) AS nz FROM t GROUP BY t_z) ON s_z = t_z")
def skew_chain_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Size of the skewed chain's result from views that keep counts instead of rows."""
    t = chain(spark, sf_dir, True)
    ny, nz = t["r"].groupBy("r_y").agg(F.count("*").alias("ny")), t["t"].groupBy("t_z").agg(F.count("*").alias("nz"))
    s = t["s"].groupBy("s_y", "s_z").agg(F.count("*").alias("ns"))
    return s.join(ny, s.s_y == ny.r_y).join(nz, s.s_z == nz.t_z).agg(F.sum(F.expr("ns * ny * nz")).cast("bigint").alias("n"))


# Sizes of the whole chain and of its plans' components.
NETWORK_SQL = """WITH n AS (SELECT (SELECT count(*) FROM orders) AS o, (SELECT count(*) FROM lineitem) AS l, (SELECT count(*) FROM part) AS p),
j AS (SELECT (SELECT count(*) FROM orders JOIN lineitem ON o_orderkey = l_orderkey) AS ol, (SELECT count(*) FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey) AS olp)
SELECT 'pipeline' AS plan, round((o + l + ol + ol + p + olp) / CAST(o + l + p + olp AS DOUBLE), 4) AS factor FROM n, j
UNION ALL SELECT 'random_cube', round((o * 16 + l * 16 + p * 16 + olp) / CAST(o + l + p + olp AS DOUBLE), 4) FROM n, j"""


@query("network_factors", NETWORK_SQL)
def network_factors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows moved by a pipeline of two-way joins and by a 4 x 4 x 4 random cube, over rows in and out of the query."""
    graph = chain_graph(spark, sf_dir)
    o, l, p = (r.df.count() for r in graph.relations)  # noqa: E741
    ol = graph.relation("orders").df.join(graph.relation("lines").df, F.col("o_orderkey") == F.col("l_orderkey")).count()
    olp = pipeline_join(graph).count()
    rows = [("pipeline", metrics.network_factor([(o + l, ol), (ol + p, olp)], o + l + p, olp)), ("random_cube", metrics.network_factor([(16 * (o + l + p), olp)], o + l + p, olp))]
    return spark.createDataFrame([(k, round(v, 4)) for k, v in rows], "plan string, factor double")


@query("skew_verdicts", """SELECT 'orders' AS rel, 'o_orderkey' AS key, count(*) = count(DISTINCT o_orderkey) AS skew_free FROM orders
UNION ALL SELECT 'part', 'p_partkey', count(*) = count(DISTINCT p_partkey) FROM part UNION ALL SELECT 'supplier', 's_suppkey', count(*) = count(DISTINCT s_suppkey) FROM supplier
UNION ALL SELECT 'customer', 'c_custkey', count(*) = count(DISTINCT c_custkey) FROM customer UNION ALL SELECT 'events', 'event_id', count(*) = count(DISTINCT event_id) FROM events
UNION ALL SELECT 'lineitem', 'l_linenumber', (SELECT max(c) * 64 <= sum(c) FROM (SELECT count(*) AS c FROM lineitem GROUP BY l_linenumber))
UNION ALL SELECT 'lineitem', 'l_orderkey', (SELECT max(c) * 64 <= sum(c) FROM (SELECT count(*) AS c FROM lineitem GROUP BY l_orderkey))""")
def skew_verdicts(spark: SparkSession, sf_dir: str) -> DataFrame:
    keys = [("orders", "o_orderkey"), ("part", "p_partkey"), ("supplier", "s_suppkey"), ("customer", "c_custkey"), ("events", "event_id"), ("lineitem", "l_linenumber"), ("lineitem", "l_orderkey")]
    rows = [(t, k, skew_verdict(table(spark, sf_dir, t), k, 64).skew_free) for t, k in keys]
    return spark.createDataFrame(rows, "rel string, key string, skew_free boolean").groupBy("rel", "key").agg(F.bool_and("skew_free").alias("skew_free"))


# Two-way band join of urgent and low-priority orders.
BAND_SQL = """SELECT a.o_orderkey AS l_id, b.o_orderkey AS r_id FROM orders a JOIN orders b ON date_diff('day', DATE '1970-01-01', CAST(b.o_orderdate AS DATE)) - date_diff('day', DATE '1970-01-01', CAST(a.o_orderdate AS DATE)) BETWEEN 0 AND 1
WHERE a.o_orderpriority = '1-URGENT' AND b.o_orderpriority = '5-LOW'"""
BAND = Band(0, 1)


def _band_inputs(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    orders = table(spark, sf_dir, "orders").withColumn("day", F.unix_date(F.to_date("o_orderdate")))
    return orders.where("o_orderpriority = '1-URGENT'").select(F.col("o_orderkey").alias("l_id"), F.col("day").alias("l_day")), orders.where("o_orderpriority = '5-LOW'").select(F.col("o_orderkey").alias("r_id"), F.col("day").alias("r_day"))


for _name, _kind in (("band_mbucket", MBucket), ("band_equiweight", EquiWeight)):

    @query(_name, BAND_SQL)
    def _band(spark: SparkSession, sf_dir: str, kind=_kind) -> DataFrame:
        left, right = _band_inputs(spark, sf_dir)
        plan = kind.plan(left, "l_day", right, "r_day", BAND, 16)
        return plan.join(*_band_inputs(cube_session(spark, max(len(plan.regions), 1)), sf_dir)).select("l_id", "r_id")


# Lines shipped before an order of the lowest priority was made: an inequality, whose results pile up in one corner of the matrix.
OPEN_SQL = """SELECT b.o_orderkey AS r_id, count(*) AS n FROM orders a JOIN orders b ON date_diff('day', DATE '1970-01-01', CAST(b.o_orderdate AS DATE)) - date_diff('day', DATE '1970-01-01', CAST(a.o_orderdate AS DATE)) >= 2000
WHERE a.o_orderpriority = '1-URGENT' AND b.o_orderpriority = '5-LOW' GROUP BY b.o_orderkey"""
for _name, _kind in (("inequality_mbucket", MBucket), ("inequality_equiweight", EquiWeight)):

    @query(_name, OPEN_SQL)
    def _open(spark: SparkSession, sf_dir: str, kind=_kind) -> DataFrame:
        plan = kind.plan(*(x for side in zip(_band_inputs(spark, sf_dir), ("l_day", "r_day")) for x in side), Band(2000, None), 16)
        return plan.join(*_band_inputs(cube_session(spark, max(len(plan.regions), 1)), sf_dir)).groupBy("r_id").agg(F.count("*").alias("n"))


@query("output_by_region")
def output_by_region(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Joined rows of each region under both range schemes, for the inequality above."""
    out = None
    for name, kind in (("mbucket", MBucket), ("equiweight", EquiWeight)):
        plan = kind.plan(*(x for side in zip(_band_inputs(spark, sf_dir), ("l_day", "r_day")) for x in side), Band(2000, None), 16)
        joined = plan.join(*_band_inputs(cube_session(spark, max(len(plan.regions), 1)), sf_dir), keep_cell=True)
        part = metrics.output_load(joined, "region").select(F.lit(name).alias("scheme"), "region", "n")
        out = part if out is None else out.unionByName(part)
    return out


@query("band_onebucket", BAND_SQL)
def band_onebucket(spark: SparkSession, sf_dir: str) -> DataFrame:
    def graph_of(s):
        left, right = _band_inputs(s, sf_dir)
        return MultiwayQuery().relation("a", left, "l_id").relation("b", right, "r_id").theta("r_day - l_day BETWEEN 0 AND 1", "a", "b").graph()

    graph = graph_of(spark)
    cube = RandomCube.plan(graph, {r.name: float(r.df.count()) for r in graph.relations}, 16)
    return cube_join(graph_of(cube_session(spark, cube.cells)), cube).select("l_id", "r_id")


@query("output_skew")
def output_skew(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Results of the fullest region under both range schemes on a band join whose keys pile up."""
    lines = table(spark, sf_dir, "lineitem").select((line_id() % 100003).alias("u"))
    left = lines.select(F.expr("100003 div (u + 1)").alias("a"))
    right = lines.select(F.expr("100003 div (100003 - u)").alias("b"))
    band, rows = Band(0, 2), []
    for name, kind in (("mbucket", MBucket), ("equiweight", EquiWeight)):
        plan = kind.plan(left, "a", right, "b", band, 16)
        results = plan.results if kind.w_out else join_distribution(left, "a", right, "b", band, plan.l_ends, plan.r_ends)
        rows.append((name, len(plan.regions), plan.greatest_output(results)))
    return spark.createDataFrame(rows, "scheme string, regions int, greatest_output double")


# Adaptive one-bucket: orders come first, then lineitem floods.
RATIOS = (1, 4, 16, 64)
ADAPTIVE_DIMS_SQL = f"""WITH n AS (SELECT ratio, greatest(count(*) FILTER (uid % 64 = 0), 1) AS r, greatest(count(*) FILTER (uid % 64 < ratio), 1) AS s
FROM (SELECT {LINE_ID} AS uid FROM lineitem), (SELECT unnest({list(RATIOS)}) AS ratio) GROUP BY ratio), d AS (SELECT unnest([1, 2, 4, 8, 16, 32, 64]) AS a)
SELECT CAST(ratio AS INTEGER) AS ratio, CAST(a AS INTEGER) AS a, CAST(64 // a AS INTEGER) AS b
FROM (SELECT *, row_number() OVER (PARTITION BY ratio ORDER BY r / CAST(a AS DOUBLE) + s / CAST(64 // a AS DOUBLE), a) AS k FROM n, d) WHERE k = 1"""


@query("adaptive_dims", ADAPTIVE_DIMS_SQL)
def adaptive_dims(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The matrix for one side of a 64th of the lines and another of 1 to 64 times as many, by their counts."""
    slot = table(spark, sf_dir, "lineitem").select((line_id() % 64).alias("slot"))
    n = slot.agg(F.count_if(F.col("slot") == 0).alias("r"), *(F.count_if(F.col("slot") < ratio).alias(f"s{ratio}") for ratio in RATIOS)).first()
    return spark.createDataFrame([(ratio, *shape(n.r, n[f"s{ratio}"], 64, True)) for ratio in RATIOS], "ratio int, a int, b int")


ADAPTIVE_SQL = "SELECT o_orderkey, " + LINE_ID + " AS task FROM orders JOIN lineitem ON o_orderkey = l_orderkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R'"


def flooded(spark: SparkSession, sf_dir: str) -> list[tuple[DataFrame, DataFrame]]:
    """Orders in the first batch, then lines: sizes go from even to many times as many."""
    orders = table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_orderkey").alias("id"), F.col("o_orderkey").alias("key"))
    lines = table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select(line_id().alias("id"), F.col("l_orderkey").alias("key"))
    part = lambda lo, hi: lines.where((F.pmod("id", F.lit(16)) >= lo) & (F.pmod("id", F.lit(16)) < hi))
    return [(orders if i == 0 else orders.limit(0), part(*cut)) for i, cut in enumerate([(0, 1), (1, 3), (3, 7), (7, 11), (11, 16)])]


def _online(spark: SparkSession, sf_dir: str, adaptive: bool) -> OnlineTwoWay:
    layout, change, _ = following_sizes(16)
    run = OnlineTwoWay(spark, layout, change if adaptive else None)
    for r, s in flooded(spark, sf_dir):
        run.batch(r, s)
    return run


@query("adaptive_onebucket", ADAPTIVE_SQL)
def adaptive_onebucket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The matrix follows the sizes; state migrates while results go on."""
    return _online(spark, sf_dir, True).results().select(F.col("r_id").alias("o_orderkey"), F.col("s_id").alias("task"))


@query("fixed_onebucket", ADAPTIVE_SQL)
def fixed_onebucket(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Baseline: the matrix that was right for the first batch stays."""
    return _online(spark, sf_dir, False).results().select(F.col("r_id").alias("o_orderkey"), F.col("s_id").alias("task"))


@query("migration_report")
def migration_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each step of each migration: the new matrix, rows sent from either side, and rows received by then."""
    log = _online(spark, sf_dir, True).log
    return spark.createDataFrame([tuple(x.values()) for x in log], "epoch int, step int, batch int, a int, b int, moved_r long, moved_s long, received long")


SWITCH_SQL = f"SELECT s_suppkey, {LINE_ID} AS task FROM supplier JOIN lineitem ON s_suppkey = l_suppkey WHERE l_returnflag = 'R'"


def sorted_slices(spark: SparkSession, sf_dir: str, slices: int = 4) -> list[tuple[DataFrame, DataFrame]]:
    """Suppliers first, then lines by ranges of the supplier: arrival in order of the key."""
    top = table(spark, sf_dir, "supplier").agg(F.max("s_suppkey")).first()[0] + 1
    suppliers = table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("id"), F.col("s_suppkey").alias("key"))
    lines = table(spark, sf_dir, "lineitem").where("l_returnflag = 'R'").select(line_id().alias("id"), F.col("l_suppkey").alias("key"))
    parts = [lines.where((F.col("key") * slices >= i * top) & (F.col("key") * slices < (i + 1) * top)) for i in range(slices)]
    return [(suppliers if i == 0 else suppliers.limit(0), part) for i, part in enumerate(parts)]


def switching(spark: SparkSession, sf_dir: str) -> OnlineTwoWay:
    layout, change, _ = leaving_hash(16, 2, 8)
    run = OnlineTwoWay(spark, layout, change)
    for r, s in sorted_slices(spark, sf_dir):
        run.batch(r, s)
    return run


@query("scheme_switch", SWITCH_SQL)
def scheme_switch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hash partitioning until the measured loads of a batch are uneven, then a random matrix, without stopping the join."""
    return switching(spark, sf_dir).results().select(F.col("r_id").alias("s_suppkey"), F.col("s_id").alias("task"))


@query("delta_join", "SELECT o_orderkey, l_suppkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE o_orderpriority = '1-URGENT' GROUP BY o_orderkey, l_suppkey")
def delta_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same join grown in two batches by the delta rule: what the first gave, and its change by the second."""
    one = F.lit(1).alias("_m")
    jobs = table(spark, sf_dir, "orders").where("o_orderpriority = '1-URGENT'").select("o_orderkey", one)
    tasks = table(spark, sf_dir, "lineitem").select(line_id().alias("task"), "l_orderkey", "l_suppkey", one)
    machines = table(spark, sf_dir, "supplier").select("s_suppkey", one)
    graph = MultiwayQuery().relation("jobs", jobs, "o_orderkey").relation("tasks", tasks, "task").relation("machines", machines, "s_suppkey").equi("o_orderkey", "l_orderkey").equi("l_suppkey", "s_suppkey").graph()
    cut = lambda df, k, i: df.where(F.pmod(F.xxhash64(k), F.lit(2)) == i)
    keys = {"jobs": "o_orderkey", "tasks": "task", "machines": "s_suppkey"}
    every = {"jobs": jobs, "tasks": tasks, "machines": machines}
    first = {n: cut(df, keys[n], 0) for n, df in every.items()}
    second = {n: cut(df, keys[n], 1) for n, df in every.items()}
    empty = {n: df.limit(0) for n, df in every.items()}
    total = delta_plan(graph, first, empty, first).unionByName(delta_plan(graph, second, first, every))
    return total.groupBy("o_orderkey", "l_suppkey").agg(F.sum("_m").cast("bigint").alias("n")).where("n <> 0")


__all__ = ["Axis", "Cube", "EXAMPLE"]

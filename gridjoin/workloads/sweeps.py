"""Schemes over number, sizes and skew of relations and over machines, frozen ranges, and joins whose selectivity fluctuates."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin import metrics
from gridjoin.adaptive.reorder import ReorderingJoin
from gridjoin.functions import mix
from gridjoin.plans import PhysicalChoice, run_demo
from gridjoin.registry import query
from gridjoin.routing import base_cell, routed_counts, routed_sql
from gridjoin.schemes import Cube, HashCube, MixedCube, RandomCube
from gridjoin.schemes.ranges import bucket_of
from gridjoin.sources import LINE_ID, SKEWED_SQL, line_id, table
from gridjoin.workloads import skew
from gridjoin.workloads.schemes import EQUAL, _Names, example_graph, shown

MACHINES = (4, 16, 64, 256)
PLANS = {"hash": lambda g, s, p, free: HashCube.plan(g, s, p), "random": lambda g, s, p, free: RandomCube.plan(g, s, p), "mixed": MixedCube.plan}


def _scaled(scheme: str, p: int) -> Cube:
    return PLANS[scheme](_Names(), EQUAL, p, {"r_y"})


def _scaling_sql(scheme: str, p: int) -> str:
    cube = _scaled(scheme, p)
    return f"""SELECT '{scheme}' AS scheme, {p} AS machines, '{shown(cube)}' AS dims, routed, max_load, cells_used, max_load / h AS load_in_h, max_load * cells_used / CAST(routed AS DOUBLE) AS skew_degree
FROM (WITH c AS ({routed_sql(_Names(), cube)}), l AS (SELECT cell, sum(n) AS load FROM c GROUP BY cell)
SELECT CAST(sum(load) AS BIGINT) AS routed, CAST(max(load) AS BIGINT) AS max_load, count(*) AS cells_used, CAST((SELECT count(*) FROM r) AS DOUBLE) AS h FROM l)"""


@query("scaling_in_machines", f"WITH {SKEWED_SQL} " + " UNION ALL ".join(_scaling_sql(s, p) for s in PLANS for p in MACHINES))
def scaling_in_machines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fullest cell of the skewed chain as machines are added: the hash cube stops at the heavy key, the mixed cube goes on.
    Quotients are not rounded: a tie of the last digit would fall differently in other engines."""
    h = table(spark, sf_dir, "lineitem").count()
    graph, out = example_graph(spark, sf_dir, True), None
    for scheme in PLANS:
        for p in MACHINES:
            cube = _scaled(scheme, p)
            one = metrics.load_summary(routed_counts(graph, cube), h).select(F.lit(scheme).alias("scheme"), F.lit(p).alias("machines"), F.lit(shown(cube)).alias("dims"), "routed", "max_load", "cells_used", (F.col("max_load") / float(max(h, 1))).alias("load_in_h"), (F.col("max_load") * F.col("cells_used") / F.col("routed")).alias("skew_degree"))
            out = one if out is None else out.unionByName(one)
    return out


@dataclass(frozen=True)
class _Member:
    name: str
    row_id: str = "uid"


@dataclass(frozen=True)
class Case:
    """A chain of n relations on 64 machines: the first is 1/ratio of the others' size, the last key has zipf exponent z."""

    n: int
    ratio: int
    z: int

    theta = ()

    @property
    def relations(self) -> list[_Member]:
        return [_Member(f"r{i}") for i in range(self.n)]

    @property
    def classes(self) -> dict[str, dict[str, str]]:
        """Key i joins relations i and i + 1; only the last key is skewed, and each relation draws it anew."""
        last = self.n - 2
        return {f"k{i}": {f"r{j}": f"z_{j}" if i == last and self.z else "uid" for j in (i, i + 1)} for i in range(self.n - 1)}

    def relation(self, name: str) -> _Member:
        return _Member(name)

    def touched_by_theta(self) -> set[str]:
        return set()

    def cube(self, scheme: str) -> Cube:
        sizes = {f"r{i}": 1.0 if i else 1.0 / self.ratio for i in range(self.n)}
        free = {f"k{i}" for i in range(self.n - 1) if i < self.n - 2 or not self.z}
        return PLANS[scheme](self, sizes, 64, free)


SWEEP = [Case(n, 1, z) for n in (2, 3, 4) for z in (0, 1, 2)] + [Case(3, ratio, z) for ratio in (10, 100) for z in (0, 2)]
# A number in [0, PRIME) of each row, one for each relation, that its skewed key is made of.
DRAW = "((uid % 2147483647) * {0} + 11) % 2147483647"
FACTORS = (48271, 69621, 16807, 39373)


def _zipf(draw: str, z: int, div: str) -> str:
    """Key k with a share of about 1 / (16 k): a power of two at random and a number below it; or of about 1 / (k (k + 1))."""
    return f"(CAST(1 AS BIGINT) << CAST({draw} % 16 AS INT)) + ({draw} {div} 16) % (CAST(1 AS BIGINT) << CAST({draw} % 16 AS INT))" if z == 1 else f"100003 {div} ({draw} % 100003 + 1)"


def _rows_sql(case: Case) -> str:
    def one(i: int) -> str:
        key = _zipf("(" + DRAW.format(FACTORS[i]) + ")", case.z, "//") if case.z else "uid"
        return f"r{i} AS (SELECT uid, {key} AS z_{i} FROM (SELECT {LINE_ID} AS uid FROM lineitem){f' WHERE uid % {case.ratio} = 0' if not i and case.ratio > 1 else ''})"

    return ", ".join(one(i) for i in range(case.n))


def _sweep_sql(case: Case, scheme: str) -> str:
    cube = case.cube(scheme)
    return f"""SELECT {case.n} AS relations, {case.ratio} AS ratio, {case.z} AS zipf, '{scheme}' AS scheme, '{shown(cube)}' AS dims, routed, max_load, round(max_load * {cube.cells} / CAST(routed AS DOUBLE), 4) AS skew_degree, round(routed / rows_in, 4) AS replication
FROM (WITH {_rows_sql(case)}, c AS ({routed_sql(case, cube)}), l AS (SELECT cell, sum(n) AS load FROM c GROUP BY cell)
SELECT CAST(sum(load) AS BIGINT) AS routed, CAST(max(load) AS BIGINT) AS max_load, CAST({' + '.join(f'(SELECT count(*) FROM r{i})' for i in range(case.n))} AS DOUBLE) AS rows_in FROM l)"""


def _key(case: Case, i: int) -> Column:
    return F.expr(_zipf("(" + DRAW.format(FACTORS[i]) + ")", case.z, "div")) if case.z else F.col("uid")


@query("scheme_sweep", " UNION ALL ".join(f"({_sweep_sql(c, s)})" for c in SWEEP for s in PLANS))
def scheme_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Replication and skew degree of the cubes over number, sizes and skew of relations. A row's first cells under all schemes of
    a case are counted in one pass, and only the counts are copied."""
    lines = table(spark, sf_dir, "lineitem").select(line_id().alias("uid"))
    counted, shapes = None, []
    for k, case in enumerate(SWEEP):
        cubes = {s: case.cube(s) for s in PLANS}
        shapes += [(k, s, f"r{i}", case.n, case.ratio, case.z, shown(c), c.cells, c.offsets(f"r{i}")) for s, c in cubes.items() for i in range(case.n)]
        rows = lines.select("uid", *(_key(case, i).alias(f"z_{i}") for i in range(case.n)))
        firsts = []
        for s, c in cubes.items():
            for i in range(case.n):
                part = F.struct(F.lit(s).alias("scheme"), F.lit(f"r{i}").alias("rel"), base_cell(case, c, f"r{i}").alias("base"))
                firsts.append(F.when(F.col("uid") % case.ratio == 0, part) if not i and case.ratio > 1 else part)
        one = rows.select(F.explode(F.array(*firsts)).alias("x")).where("x IS NOT NULL").select(F.lit(k).alias("k"), "x.*")
        counted = one if counted is None else counted.unionByName(one)
    counted = counted.groupBy("k", "scheme", "rel", "base").agg(F.count("*").alias("n"))
    shape = spark.createDataFrame(shapes, "k int, scheme string, rel string, relations int, ratio int, zipf int, dims string, cells int, offsets array<int>")
    placed = counted.join(F.broadcast(shape), ["k", "scheme", "rel"]).select("*", F.explode(F.transform("offsets", lambda o: o + F.col("base"))).alias("cell"))
    names = ["relations", "ratio", "zipf", "scheme", "dims", "cells"]
    size = F.size("offsets")
    load = placed.groupBy(*names, "cell").agg(F.sum("n").alias("load"), F.sum(F.col("n") / size).alias("own"))
    out = load.groupBy(*names).agg(F.sum("load").cast("bigint").alias("routed"), F.max("load").cast("bigint").alias("max_load"), F.sum("own").alias("own"))
    return out.select(*names[:-1], "routed", "max_load", F.round(F.col("max_load") * F.col("cells") / F.col("routed"), 4).alias("skew_degree"), F.round(F.col("routed") / F.round("own"), 4).alias("replication"))


# Ranges that were right for the first batch, never moved again.
FROZEN_SQL = f"""WITH f AS (SELECT {skew.FLIP_BATCH} AS batch, {skew.FLIP_KEY} AS k FROM (SELECT *, {LINE_ID} AS uid FROM lineitem)),
q AS (SELECT k, CAST({skew.CELLS} * (rank() OVER (ORDER BY k) - 1) // count(*) OVER () AS INTEGER) AS cell FROM f WHERE batch = 0),
e AS (SELECT list(k) AS ends FROM (SELECT max(k) AS k FROM q GROUP BY cell ORDER BY k DESC OFFSET 1))
SELECT CAST(batch AS BIGINT) AS batch, count(*) AS active_cells, round({skew.CELLS} * max(n) / CAST(sum(n) AS DOUBLE), 4) AS skew
FROM (SELECT batch, len(list_filter(ends, lambda x: x < k)) AS cell, count(*) AS n FROM f, e GROUP BY ALL) GROUP BY batch"""


@query("skew_flip_frozen", FROZEN_SQL)
def skew_flip_frozen(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Baseline: an offline scheme whose statistics are those of the first batch, while the heavy key moves."""
    rows = skew.flip_stream(spark, sf_dir)
    ends = skew.quantile_ends(rows.where("batch = 0"), "k", skew.CELLS)
    return metrics.temporal_skew(rows.select("batch", bucket_of("k", ends).alias("cell")), skew.CELLS)


# A chain R(y) - S(y, z) - T(z) whose selectivities swap: R floods first, then T.
_S = "l_returnflag = 'R' AND l_quantity >= 49"
SWAP_SQL = f"""WITH s AS (SELECT l_suppkey AS y, l_partkey AS z FROM lineitem WHERE {_S}),
r AS (SELECT c_custkey % (SELECT max(s_suppkey) FROM supplier) + 1 AS y FROM customer), t AS (SELECT p_partkey AS z FROM part UNION ALL SELECT l_partkey FROM lineitem WHERE l_linenumber <= 3)
SELECT s.z, count(*) AS n FROM s JOIN r USING (y) JOIN t ON s.z = t.z GROUP BY s.z"""


def swapping(spark: SparkSession, sf_dir: str) -> list[dict[str, DataFrame]]:
    """Batches of R, S and T: few R rows with all parts, then all customers as R, then lines as T."""
    top = table(spark, sf_dir, "supplier").agg(F.max("s_suppkey")).first()[0] or 1
    r = table(spark, sf_dir, "customer").select((F.col("c_custkey") % top + 1).alias("r_y"), (F.col("c_custkey") % 64).alias("b"))
    lines = table(spark, sf_dir, "lineitem")
    s = lines.where(_S).select(F.col("l_suppkey").alias("s_y"), F.col("l_partkey").alias("s_z"), (mix(line_id()) % 5).alias("b"))
    t0 = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("t_z"))
    t1 = lines.where("l_linenumber <= 3").select(F.col("l_partkey").alias("t_z"))
    cut = lambda df, at: df.where(at).drop("b")
    none, few = F.lit(False), F.col("b") == 0
    return [
        {"r": cut(r, few), "s": cut(s, F.col("b") == 0), "t": t0},
        {"r": cut(r, none), "s": cut(s, F.col("b") == 1), "t": t0.limit(0)},
        {"r": cut(r, ~few), "s": cut(s, F.col("b") == 2), "t": t0.limit(0)},
        {"r": cut(r, none), "s": cut(s, F.col("b") == 3), "t": t1},
        {"r": cut(r, none), "s": cut(s, F.col("b") == 4), "t": t0.limit(0)},
    ]


def reordered(spark: SparkSession, sf_dir: str, adaptive: bool = True) -> ReorderingJoin:
    run = ReorderingJoin(spark, ("r_y", "s_y", "s_z", "t_z"), adaptive)
    for batch in swapping(spark, sf_dir):
        run.batch(batch)
    return run


for _name, _adaptive in (("reordering_pipeline", True), ("fixed_order_pipeline", False)):

    @query(_name, SWAP_SQL)
    def _reordering(spark: SparkSession, sf_dir: str, adaptive=_adaptive) -> DataFrame:
        """A pipeline that keeps the smaller intermediate relation, or the one it began with, while selectivities swap."""
        return reordered(spark, sf_dir, adaptive).results().groupBy(F.col("s_z").alias("z")).agg(F.count("*").alias("n"))


@query("reordering_report")
def reordering_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each batch of both pipelines: order, rows of the intermediate relation, rows read to build it anew, base rows stored (all that
    a cube keeps)."""
    rows = [(name, *x) for name, on in (("adaptive", True), ("fixed", False)) for x in reordered(spark, sf_dir, on).log]
    return spark.createDataFrame(rows, "pipeline string, batch int, order string, intermediate long, rebuilt long, stored long")


DEMO = "SELECT s_suppkey, count(*) AS failures FROM jobs, tasks, machines WHERE o_orderkey = l_orderkey AND l_suppkey = s_suppkey AND o_orderpriority = '1-URGENT' AND l_returnflag = 'R' GROUP BY s_suppkey"
DEMO_IDS = {"jobs": "o_orderkey", "tasks": "task", "machines": "s_suppkey"}
DEMO_CHOICES = [PhysicalChoice("pipeline")] + [PhysicalChoice(s, local, 8, {"o_orderkey"}) for s in ("hash", "random", "mixed") for local in ("merge", "indexed")] + [PhysicalChoice("hash", "views", 8)]


def demo_tables(sf_dir: str):
    """Reads jobs, tasks and machines with a session."""
    return lambda s: {
        "jobs": table(s, sf_dir, "orders").select("o_orderkey", "o_orderpriority"),
        "tasks": table(s, sf_dir, "lineitem").select(line_id().alias("task"), "l_orderkey", "l_suppkey", "l_returnflag"),
        "machines": table(s, sf_dir, "supplier").select("s_suppkey"),
    }


_ROWS_OUT = "(SELECT count(*) FROM (SELECT l_suppkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN supplier ON l_suppkey = s_suppkey WHERE o_orderpriority = '1-URGENT' AND l_returnflag = 'R' GROUP BY l_suppkey))"


@query("demo_runs", " UNION ALL ".join(f"SELECT '{c.scheme}' AS scheme, '{c.local}' AS local, {_ROWS_OUT} AS rows_out" for c in DEMO_CHOICES))
def demo_runs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The failing-machines statement under each scheme and local join; plans.run_demo gives the measures beside the rows."""
    return run_demo(spark, DEMO, demo_tables(sf_dir), DEMO_IDS, DEMO_CHOICES).select("scheme", "local", "rows_out")

"""Sizing, schemes, routing, placement and measures."""

import itertools
from math import prod

import pytest
from pyspark.sql import functions as F

from gridjoin import metrics
from gridjoin.functions import coordinate
from gridjoin.local.native import cube_join, delta_plan, pipeline_join
from gridjoin.query import MultiwayQuery, UnsupportedJoin
from gridjoin.routing import murmur_codes, routed_counts
from gridjoin.schemes import HashCube, HashPartition, MixedCube, OneBucket, RandomCube, choose_scheme
from gridjoin.session import cube_session
from gridjoin.sizing import best_dims, copies, load
from gridjoin.workloads import schemes as W

OWN = {"hash": {"r": (0,), "s": (0, 1), "t": (1,)}, "random": {"r": (0,), "s": (1,), "t": (2,)}, "mixed": {"r": (0,), "s": (0,), "t": (1,)}}
EQUAL = {"r": 1.0, "s": 1.0, "t": 1.0}


@pytest.mark.parametrize("scheme,dims,most,times", [("hash", (8, 8), 0.265625, 17 / 3), ("random", (4, 4, 4), 0.75, 16), ("mixed", (9, 7), 0.365079, 23 / 3)])
def test_worked_example(scheme, dims, most, times):
    got = best_dims(OWN[scheme], EQUAL, 64)
    assert got == dims and round(load(got, OWN[scheme], EQUAL), 6) == most
    assert sum(copies(got, OWN[scheme], r) for r in "rst") / 3 == pytest.approx(times)


def test_worked_example_ratios():
    skewed = load((8, 8), OWN["hash"], EQUAL, {(1, "s"): lambda d: 0.5, (1, "t"): lambda d: 0.5})
    assert skewed == 0.6875
    assert 0.75 / 0.36 == pytest.approx(2.08, abs=0.01) and round(skewed, 2) / 0.36 == pytest.approx(1.92, abs=0.01)


def test_best_dims_is_the_brute_force_answer():
    for sizes in itertools.product((1, 3, 50), repeat=3):
        sizes = dict(zip("rst", map(float, sizes)))
        for p in (1, 2, 7, 16, 36):
            got = best_dims(OWN["hash"], sizes, p)
            best = min(load(d, OWN["hash"], sizes) for d in itertools.product(range(1, p + 1), repeat=2) if prod(d) <= p)
            assert load(got, OWN["hash"], sizes) == pytest.approx(best) and prod(got) <= p


def test_best_dims_for_many_machines():
    dims = best_dims(OWN["random"], EQUAL, 4096)
    assert prod(dims) <= 4096 and load(dims, OWN["random"], EQUAL) <= 3 / 16 * 1.02


def _graph(spark, r, s, t, size=0):
    def frame(rows, schema):
        return spark.createDataFrame(rows, schema)

    return MultiwayQuery().relation("r", frame(r, "r_id long, r_y long"), "r_id").relation("s", frame(s, "s_id long, s_y long, s_z long"), "s_id").relation("t", frame(t, "t_id long, t_z long"), "t_id").equi("r_y", "s_y").equi("s_z", "t_z").graph()


R = [(i, i % 5) for i in range(30)] + [(99, None), (100, -3), (5, 0), (5, 0)]
S = [(i, i % 7, i % 3) for i in range(40)] + [(98, None, 1), (97, -3, None), (96, -3, 2)]
T = [(i, 0 if i < 20 else i % 4) for i in range(30)] + [(97, None), (96, 2**62)]


def _brute():
    return sorted((r[0], s[0], t[0]) for r in R for s in S for t in T if r[1] is not None and r[1] == s[1] and s[2] is not None and s[2] == t[1])


@pytest.mark.parametrize("p", [1, 2, 7, 12])
def test_every_scheme_gives_the_plain_join(spark, p):
    g = _graph(spark, R, S, T)
    sizes = {"r": 34.0, "s": 43.0, "t": 32.0}
    for cube in (HashCube.plan(g, sizes, p), RandomCube.plan(g, sizes, p), MixedCube.plan(g, sizes, p, {"r_y"}), MixedCube.plan(g, sizes, p, set()), MixedCube.plan(g, sizes, p, {"s_z"})):
        got = cube_join(_graph(cube_session(spark, cube.cells), R, S, T), cube)
        assert sorted((x.r_id, x.s_id, x.t_id) for x in got.select("r_id", "s_id", "t_id").collect()) == _brute(), cube.explain()
    assert sorted((x.r_id, x.s_id, x.t_id) for x in pipeline_join(g).select("r_id", "s_id", "t_id").collect()) == _brute()


def test_empty_relations(spark):
    cube = HashCube.plan(_graph(spark, R, S, T), {"r": 34.0, "s": 43.0, "t": 1.0}, 4)
    assert cube_join(_graph(cube_session(spark, cube.cells), R, S, []), cube).count() == 0


def test_one_shuffle_for_each_relation_and_one_cell_for_each_output(spark, sf):
    g = W.chain_graph(spark, sf)
    cube = HashCube.plan(g, {"orders": 1500.0, "lines": 6000.0, "part": 200.0}, 12)
    joined = cube_join(W.chain_graph(cube_session(spark, cube.cells), sf), cube, keep_cell=True)
    assert metrics.count_exchanges(joined) == 3
    per = metrics.producers_per_output(joined, list(W.OUT)).agg(F.max("producers")).first()[0]
    assert per == 1
    placed = joined.select("cell_code", F.spark_partition_id().alias("at")).distinct().collect()
    codes = murmur_codes(cube.cells)
    assert all(codes[x["at"]] == x.cell_code for x in placed)


def test_routing_is_counted_and_deterministic(spark, sf):
    for scheme, cube in W.EXAMPLE.items():
        g = W.example_graph(spark, sf, True)
        counts = routed_counts(g, cube)
        n = 6000
        assert counts.agg(F.sum("n")).first()[0] == sum(n * cube.copies(r) for r in "rst"), scheme
        again = routed_counts(g, cube).exceptAll(counts).count()
        assert again == 0


def test_loads_follow_the_prediction(spark):
    rows = {(r.scheme, r.data): r for r in W.load_table(spark, "/root/testdata/sf0.01").collect()}
    assert rows["hash", "uniform"].load_in_h == pytest.approx(0.2656, rel=0.06)
    assert rows["mixed", "skewed"].load_in_h == pytest.approx(0.3651, rel=0.06)
    assert rows["random", "skewed"].load_in_h == pytest.approx(0.75, rel=0.03)
    assert rows["mixed", "skewed"].load_in_h < rows["hash", "skewed"].load_in_h < rows["random", "skewed"].load_in_h
    assert rows["hash", "uniform"].load_in_h < rows["mixed", "uniform"].load_in_h
    assert rows["hash", "skewed"].skew_degree > 2


def test_special_cases(spark):
    g = _graph(spark, R, S, T)
    sizes = {"r": 1.0, "s": 1.0, "t": 1.0}
    assert MixedCube.plan(g, sizes, 64, {"r_y", "s_z"}).dims == HashCube.plan(g, sizes, 64).dims
    assert [d for d in MixedCube.plan(g, sizes, 64, set()).dims if d > 1] == [4, 4, 4] and RandomCube.plan(g, sizes, 64).dims == (4, 4, 4)
    assert choose_scheme(g, sizes, 64, {"r_y", "s_z"}).scheme == "hash"
    assert choose_scheme(g, sizes, 64, {"r_y"}).scheme == "mixed"
    assert choose_scheme(g, sizes, 64, {"r_y", "s_z"}, temporal_skew=True).scheme == "random"
    assert "one-bucket" in MixedCube.plan(g, sizes, 64, {"r_y"}).explain()
    two = MultiwayQuery().relation("r", g.relation("r").df, "r_id").relation("s", g.relation("s").df, "s_id").equi("r_y", "s_y").graph()
    assert HashPartition.plan(two, {"r": 1.0, "s": 1.0}, 16).dims == (16,)
    assert OneBucket.plan(two, {"r": 1.0, "s": 1.0}, 64).dims == (8, 8)
    assert OneBucket.plan(two, {"r": 1.0, "s": 16.0}, 64).dims == (2, 32)


def test_refusals(spark):
    g = MultiwayQuery().relation("r", spark.range(3).toDF("a"), "a").relation("s", spark.range(3).toDF("b"), "b").theta("a < b", "r", "s").graph()
    with pytest.raises(UnsupportedJoin):
        HashCube.plan(g, {"r": 1.0, "s": 1.0}, 4)
    f = spark.range(3).select(F.col("id").cast("double").alias("x"))
    with pytest.raises(UnsupportedJoin):
        MultiwayQuery().relation("r", f, "x").relation("s", spark.range(3).toDF("b"), "b").equi("x", "b").graph()


def test_axes_are_independent(spark):
    cells = spark.range(20000).select((coordinate(F.col("id") * 4, 8, 0) * 8 + coordinate(F.col("id") * 4, 8, 1)).alias("c")).groupBy("c").count().collect()
    assert len(cells) == 64 and max(r["count"] for r in cells) < 1.3 * 20000 / 64


def test_delta_rule_handles_deletions(spark):
    g0 = _graph(spark, R, S, T)
    frames = {n: g0.relation(n).df.withColumn("_m", F.lit(1)) for n in "rst"}
    g = MultiwayQuery().relation("r", frames["r"], "r_id").relation("s", frames["s"], "s_id").relation("t", frames["t"], "t_id").equi("r_y", "s_y").equi("s_z", "t_z").graph()
    none = {n: df.limit(0) for n, df in frames.items()}
    gone = {n: df.withColumn("_m", F.lit(-1)) for n, df in frames.items()}
    total = delta_plan(g, frames, none, frames).unionByName(delta_plan(g, gone, frames, none))
    assert total.groupBy("r_id", "s_id", "t_id").agg(F.sum("_m").alias("m")).where("m <> 0").count() == 0
    assert delta_plan(g, frames, none, frames).count() == len(_brute())


def test_measures():
    assert metrics.replication_factor(30, 10) == 3
    assert metrics.network_factor([(10, 5), (5, 2)], 10, 2) == pytest.approx(22 / 12)

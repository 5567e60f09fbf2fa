"""Online local joins, range matrices, adaptivity and plans."""

import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridjoin.adaptive.controller import PeriodicRange, SchemeController, assign_parallelism, utilisation
from gridjoin.adaptive.one_bucket import Controller, migration_plan, shape
from gridjoin.adaptive.skew import check_independence, skew_verdict
from gridjoin.local.cells import cube_local_join, cube_online_join, envelope
from gridjoin.local.online import IndexedLocalJoin, LocalGraph, NestedLoopLocalJoin, SortedIndex, ViewTreeLocalJoin
from gridjoin.plans import Component, PhysicalChoice, fuse, greedy_order, sql
from gridjoin.query import MultiwayQuery
from gridjoin.schemes import HashCube, RandomCube
from gridjoin.schemes.ranges import Band, EquiWeight, MBucket, candidates, join_distribution, tile
from gridjoin.workloads import schemes as W

CHAIN = {"r": ["r_id", "r_y"], "s": ["s_id", "s_y", "s_z"], "t": ["t_id", "t_z"]}
EQUI = [("r_y", "s_y"), ("s_z", "t_z")]


def _stream(seed, n, deletions=False):
    r = random.Random(seed)
    out, live = [], []
    for i in range(n):
        if deletions and live and r.random() < 0.3:
            rel, row = live.pop(r.randrange(len(live)))
            out.append((rel, row, -1))
            continue
        rel = r.choice("rst")
        row = {"r": (i, r.randint(0, 3)), "s": (i, r.randint(0, 3), r.randint(0, 2)), "t": (i, r.randint(0, 2))}[rel]
        out.append((rel, row, 1))
        live.append((rel, row))
    return out, live


def _result(join, stream):
    total = {}
    for rel, row, m in stream:
        for combo, k in join.on_delta(rel, row, m):
            key = tuple(sorted(combo.items()))
            total[key] = total.get(key, 0) + k
    return {k: v for k, v in total.items() if v}


@settings(max_examples=25, deadline=None)
@given(st.integers(0, 10_000), st.booleans())
def test_local_joins_agree_with_deletions(seed, deletions):
    stream, live = _stream(seed, 40, deletions)
    rows = {n: [row for rel, row in live if rel == n] for n in "rst"}
    want = {}
    for r in rows["r"]:
        for s in rows["s"]:
            for t in rows["t"]:
                if r[1] == s[1] and s[2] == t[1]:
                    want[("r", r), ("s", s), ("t", t)] = 1
    for kind in (NestedLoopLocalJoin, IndexedLocalJoin, ViewTreeLocalJoin):
        assert _result(kind(LocalGraph(CHAIN, EQUI)), stream) == want


def test_view_tree_nodes_and_probes():
    g = LocalGraph(CHAIN, EQUI)
    views = ViewTreeLocalJoin(g)
    assert sorted(map(sorted, views.nodes)) == sorted([["r"], ["s"], ["t"], ["r", "s"], ["s", "t"]])
    stream, _ = _stream(1, 3000)
    views, indexed, nested = ViewTreeLocalJoin(g), IndexedLocalJoin(g), NestedLoopLocalJoin(g)
    outs = [sum(len(j.on_delta(*x)) for x in stream[:400]) for j in (views, indexed, nested)]
    assert len(set(outs)) == 1 and views.probes < indexed.probes < nested.probes


def test_counting_views_fold_rows():
    g = LocalGraph(CHAIN, EQUI)
    stream, _ = _stream(3, 300)
    whole, folded = ViewTreeLocalJoin(g), ViewTreeLocalJoin(g, keep={"r_y", "s_y", "s_z", "t_z"})
    a = sum(m for x in stream for _, m in whole.on_delta(*x))
    b = sum(m for x in stream for _, m in folded.on_delta(*x))
    assert a == b and folded.stored() < whole.stored() / 10


def test_theta_and_self_contained_views():
    g = LocalGraph({"a": ["x"], "b": ["y"]}, [], [(("a", "b"), lambda c: c["a"][0] < c["b"][0])])
    for kind in (NestedLoopLocalJoin, IndexedLocalJoin, ViewTreeLocalJoin):
        join = kind(g)
        got = [len(join.on_delta(rel, (v,))) for rel, v in (("a", 3), ("b", 5), ("b", 1), ("a", 0))]
        assert got == [0, 1, 0, 2]


def test_sorted_index():
    index = SortedIndex()
    for v in (5, 1, 3, 3):
        index.add(v, (v,))
    index.remove(3, (3,))
    assert index.between(2, 5) == [(3,), (5,)]


@pytest.mark.parametrize("local", ["nested", "indexed", "views"])
def test_local_join_in_cells(spark, local):
    q = MultiwayQuery().relation("r", spark.createDataFrame([(i, i % 4) for i in range(12)], "r_id long, r_y long"), "r_id").relation("s", spark.createDataFrame([(i, i % 4, i % 3) for i in range(12)], "s_id long, s_y long, s_z long"), "s_id").relation("t", spark.createDataFrame([(i, i % 3) for i in range(6)], "t_id long, t_z long"), "t_id")
    g = q.equi("r_y", "s_y").equi("s_z", "t_z").graph()
    cube = HashCube.plan(g, {"r": 12.0, "s": 12.0, "t": 6.0}, 8)
    got = sorted((x.r_id, x.s_id, x.t_id) for x in cube_local_join(g, cube, local).collect())
    assert got == sorted((r, s, t) for r in range(12) for s in range(12) for t in range(6) if r % 4 == s % 4 and s % 3 == t % 3)


@pytest.mark.parametrize("local", ["indexed", "views"])
def test_other_predicates_hold_in_cells(spark, local):
    rows = {"a": spark.range(20).select(F.col("id").alias("a_id"), (F.col("id") % 5).alias("a_k"), (F.col("id") % 7).alias("a_v")), "b": spark.range(15).select(F.col("id").alias("b_id"), (F.col("id") % 5).alias("b_k"), (F.col("id") % 4).alias("b_v"))}
    for condition, keep in (("a_k = b_k AND a_v < b_v", lambda a, b: a % 5 == b % 5 and a % 7 < b % 4), ("b_v - a_v >= 1", lambda a, b: b % 4 - a % 7 >= 1)):
        for scheme in ("random", "auto"):
            got = sql(spark, f"SELECT a_id, b_id FROM a, b WHERE {condition}", rows, {"a": "a_id", "b": "b_id"}, PhysicalChoice(scheme, local, 4))
            assert sorted((r.a_id, r.b_id) for r in got.collect()) == sorted((a, b) for a in range(20) for b in range(15) if keep(a, b))


def test_online_join_filters_by_other_predicates(spark, tmp_path):
    a, b = spark.range(6).toDF("a_id"), spark.range(6).toDF("b_id")
    g = MultiwayQuery().relation("a", a, "a_id").relation("b", b, "b_id").theta("a_id < b_id", "a", "b").graph()
    rows = envelope(g, RandomCube.plan(g, {"a": 6.0, "b": 6.0}, 4))
    rows.write.parquet(str(tmp_path / "rows"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "rows"))
    run = cube_online_join(stream, g).writeStream.format("memory").queryName("held").option("checkpointLocation", str(tmp_path / "log")).trigger(availableNow=True).start()
    assert run.awaitTermination(120)
    assert sorted((r.a_id, r.b_id) for r in spark.table("held").collect()) == [(i, j) for i in range(6) for j in range(i + 1, 6)]


def test_views_need_fewer_probes(spark, sf):
    from gridjoin.workloads.cluster import local_work

    work = {r.local: r for r in local_work(spark, sf).collect()}
    assert work["folded_views"].probes <= work["views"].probes and work["folded_views"].stored <= work["views"].stored


def test_savings_of_views_grow_with_relations():
    ratio = []
    for n in (2, 3, 4, 5):
        names = [f"r{i}" for i in range(n)]
        rels = {r: [f"a{i}", f"b{i}"] for i, r in enumerate(names)}
        g = LocalGraph(rels, [(f"b{i}", f"a{i + 1}") for i in range(n - 1)])
        keep = {a for attrs in rels.values() for a in attrs} - {"a0", f"b{n - 1}"}
        views, indexed = ViewTreeLocalJoin(g, keep), IndexedLocalJoin(g)
        r = random.Random(2)
        for i in range(60 * n):
            row = (r.randint(0, 2), r.randint(0, 2))
            name = r.choice(names)
            assert sum(m for _, m in views.on_delta(name, row)) == sum(m for _, m in indexed.on_delta(name, row))
        ratio.append(indexed.probes / views.probes)
    assert ratio == sorted(ratio) and ratio[-1] > 2 * ratio[0]


def test_tiles_are_disjoint_and_cover():
    r = np.random.default_rng(1)
    rows, columns = r.integers(1, 50, 20).astype(float), r.integers(1, 50, 20).astype(float)
    mask = np.abs(np.subtract.outer(np.arange(20), np.arange(20))) <= 2
    results = r.integers(0, 500, (20, 20)).astype(float)
    for p in (1, 4, 9, 40):
        seen = np.zeros((20, 20), int)
        regions = tile(rows, columns, results, mask, p)
        for x in regions:
            seen[x.r0 : x.r1, x.s0 : x.s1] += 1
        assert len(regions) <= p and seen.max() == 1 and (seen[mask] == 1).all()
    assert tile(rows, columns, results, np.zeros((20, 20), bool), 4) == []


def test_empty_regions_get_no_cell():
    left, right = np.array([[5, 0, 9], [5, 10, 19]]), np.array([[5, 0, 9], [5, 100, 109], [0, 0, 0]])
    assert candidates(left, right, Band(0, 3)).tolist() == [[True, False, False], [False, False, False]]


def test_equal_weight_bounds_output_better(spark):
    rows = {r.scheme: r for r in W.output_skew(spark, "/root/testdata/sf0.01").collect()}
    assert rows["equiweight"].greatest_output <= rows["mbucket"].greatest_output


def test_results_of_bucket_pairs_are_exact(spark):
    left, right = [1] * 50 + [2] * 16 + list(range(3, 40)) + [None], [1] * 30 + [3] * 9 + list(range(5, 30)) + [None]
    a, b = spark.createDataFrame([(v,) for v in left], "a long"), spark.createDataFrame([(v,) for v in right], "b long")
    want = np.zeros((3, 3))
    for x in left[:-1]:
        for y in right[:-1]:
            want[(x > 1) + (x > 10), (y > 1) + (y > 10)] += 0 <= y - x <= 2
    assert np.array_equal(join_distribution(a, "a", b, "b", Band(0, 2), [1, 10], [1, 10]), want)


def test_quantile_ranges_fit_any_number_of_keys(spark):
    from gridjoin.workloads import skew

    for keys in (40, 1000, 12345):
        rows = spark.range(keys * 3).select((F.col("id") % keys + 1).alias("k"))
        n = [r["count"] for r in rows.groupBy(skew.bucket_of("k", skew.quantile_ends(rows, "k", 8)).alias("c")).count().collect()]
        assert len(n) == 8 and max(n) - min(n) <= 3
    heavy = spark.createDataFrame([(5,)] * 90 + [(v,) for v in range(6, 16)], "k long")
    assert skew.quantile_ends(heavy, "k", 8) == [5]


def test_range_plans_take_open_bands_and_nulls(spark):
    left = spark.createDataFrame([(i, i % 10 if i else None) for i in range(40)], "a_id long, a long")
    right = spark.createDataFrame([(i, i % 7) for i in range(30)], "b_id long, b long")
    want = sum(1 for i in range(1, 40) for j in range(30) if j % 7 - i % 10 >= 2)
    for kind in (MBucket, EquiWeight):
        assert kind.plan(left, "a", right, "b", Band(2, None), 6, 8).join(left, right).count() == want


def test_adaptive_matrix():
    assert [shape(1, s, 64) for s in (1, 2, 4, 16, 64)] == [(8, 8), (7, 9), (4, 16), (2, 32), (1, 64)]
    c = Controller(64)
    for _ in range(200):
        c.batch(0 if c.s else 100, 100)
        assert c.distance() < 2.1
    assert (c.a, c.b) == (1, 64) or c.b > c.a
    assert sum(x["moved"] for x in c.log) <= 64 * c.r


def test_only_rows_whose_line_changes_move(spark):
    ids = spark.range(4000).toDF("id")
    assert migration_plan(ids, "id", 8, 8).count() == 0
    assert migration_plan(ids, "id", 8, 4).count() == 0  # halving merges neighbours under one owner


def test_skew_verdicts(spark):
    df = spark.range(1000).select((F.col("id") % 100).alias("even"), F.when(F.col("id") < 500, 0).otherwise(F.col("id")).alias("hot"), "id")
    assert skew_verdict(df, "even", 8).skew_free and not skew_verdict(df, "hot", 8).skew_free
    assert skew_verdict(df, "hot", 8, unique=True).skew_free and not skew_verdict(df, "even", 8, zipfian=True).skew_free
    assert skew_verdict(df.limit(0), "even", 8).skew_free
    assert check_independence(df, "id", "even") == 1.0


def test_controller_and_readjustment(spark):
    c = SchemeController()
    assert c.decide([10, 11, 9]) == "keep" and c.decide([30, 0, 0]) == "random"
    p = PeriodicRange(4)
    p.observe(spark.range(100).toDF("k"), "k")
    assert len(p.ends) == 3 and spark.range(100).toDF("k").groupBy(p.cell("k")).count().count() == 4


def test_plans(spark):
    assert fuse([("scan", "hash(y)", 4), ("filter", "hash(y)", 4), ("agg", "hash(m)", 2)]) == [Component(("scan", "filter"), "hash(y)", 4), Component(("agg",), "hash(m)", 2)]
    q = MultiwayQuery()
    for n in "abc":
        q.relation(n, spark.range(1).toDF(f"{n}_k"), f"{n}_k")
    g = q.equi("a_k", "b_k").equi("b_k", "c_k").graph()
    assert greedy_order(g, {"a": 1000.0, "b": 10.0, "c": 10.0})[:2] == ["b", "c"]
    tasks = assign_parallelism({"x": 80.0, "y": 15.0, "z": 5.0}, 20)
    assert sum(tasks.values()) <= 20 and min(tasks.values()) >= 1 and tasks["x"] > tasks["y"]
    assert utilisation({"x": 8.0, "y": 1.0}, {"x": 1, "y": 1}, 10.0) == {"x": (0.8, "balanced"), "y": (0.1, "idle")}


def test_statements_are_read_from_the_analysed_plan(spark):
    t = {"a": spark.range(30).select(F.col("id").alias("a_id"), (F.col("id") % 5).alias("a_k"), F.concat(F.lit("x and y "), F.col("id") % 3).alias("a_t")), "b": spark.range(20).select(F.col("id").alias("b_id"), (F.col("id") % 5).alias("b_k"), (F.col("id") % 7).alias("b_v"))}
    ids = {"a": "a_id", "b": "b_id"}
    for text in (
        "SELECT a_id, b_id FROM a, b WHERE a_k = b_k AND b_v BETWEEN 2 AND 4 AND a_t = 'x and y 1'",
        "SELECT a.a_id, b_id AS other FROM a JOIN b ON a.a_k = b.b_k WHERE a_id - b_id BETWEEN -3 AND 3 OR b_v = 1",
        "SELECT a_t, count(*) AS n, max(b_v) AS top FROM a JOIN b ON a_k = b_k AND a_id < b_id + 4 GROUP BY a_t",
        "SELECT a_k, b_v FROM a, b WHERE a_k = b_k GROUP BY a_k, b_v",
        "SELECT a_id FROM a LEFT JOIN b ON a_k = b_k AND b_v > 5 WHERE b_id IS NULL",
    ):
        for choice in (PhysicalChoice("random", "merge", 4), PhysicalChoice("mixed", "indexed", 4, {"a_k"})):
            got = sql(spark, text, t, ids, choice)
            want = spark.sql(text)
            assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())), text


def test_replication_buys_resilience(spark):
    """The principle, as measured: what copies more stays more even, and cubes keep no intermediate relations."""
    from gridjoin.workloads import skew

    rows = {r.scheme: r for r in skew.resilience_report(spark, "/root/testdata/sf0.01").collect()}
    for measure in ("data_skew", "temporal_skew", "fluctuation"):
        assert rows["hash"][measure] > 2 and rows["one_bucket"][measure] < 1.4 and rows["random_cube"][measure] < 1.4
        assert rows["mixed_cube"][measure] < rows["hash_cube"][measure]
    assert rows["range"].temporal_skew > 2 and rows["range"].fluctuation > 2
    assert rows["hash"].copies < rows["one_bucket"].copies < rows["random_cube"].copies and rows["hash_cube"].copies < rows["mixed_cube"].copies < rows["random_cube"].copies
    assert rows["hash_cube"].intermediates == 0 < rows["one_bucket"].intermediates
    span = {(r.scheme, r.arrival): r.makespan / r.work for r in skew.temporal_join_makespan(spark, "/root/testdata/sf0.01").collect()}
    assert span["hash", "sorted"] > 0.7 and span["hash", "shuffled"] < 0.25  # one busy cell of eight, or all of them
    assert abs(span["onebucket", "sorted"] - span["onebucket", "shuffled"]) < 0.05

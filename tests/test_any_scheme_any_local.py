"""Every scheme with every local join, online joins with changing layouts, and range regions, against the plain join."""

import datetime
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from gridjoin.adaptive.matrix import Layout, OnlineTwoWay, following_sizes, leaving_hash
from gridjoin.functions import PRIME
from gridjoin.local.cells import Window
from gridjoin.local.native import anti_join, left_join, semi_join
from gridjoin.local.online import IndexedLocalJoin, LocalGraph, NestedLoopLocalJoin, ViewTreeLocalJoin
from gridjoin.plans import PhysicalChoice
from gridjoin.query import Gap, MultiwayQuery, UnsupportedJoin, gap_of
from gridjoin.schemes import HashCube
from gridjoin.schemes.ranges import Band, EquiWeight, MBucket
from gridjoin.session import cube_session

DAY = datetime.date(2024, 1, 1)


def _data(seed):
    r = random.Random(seed)
    pick = lambda n: None if r.random() < 0.1 else r.randint(0, n)
    day = lambda: None if r.random() < 0.1 else DAY + datetime.timedelta(r.randint(0, 6))
    a = [(i, pick(4), pick(4), day()) for i in range(14)]
    b = [(i, pick(4), pick(3), day()) for i in range(12)]
    c = [(i, pick(3), pick(9)) for i in range(9)]
    return a + a[:3], b + b[:2], c + c[:2]  # rows repeat, with their ids


SCHEMAS = ("a_id long, a_k int, a_l int, a_d date", "b_id long, b_k int, b_m int, b_d date", "c_id long, c_m int, c_v int")
# Equalities (the second graph has two columns of one relation in a class) and other conditions of each form.
GRAPHS = [
    ([("a_k", "b_k"), ("b_m", "c_m")], [("a_d <= b_d", "ab"), ("c_v - a_l BETWEEN 0 AND 3", "ac")]),
    ([("a_k", "b_k"), ("a_l", "b_k"), ("b_m", "c_m")], []),
    ([("b_m", "c_m")], [("a_l < b_k", "ab")]),
    ([("a_k", "b_k"), ("b_m", "c_m")], [("a_d < b_d", "ab"), ("a_l + b_k <> c_v", "abc"), ("c_v >= 2", "c")]),
]


def _graph(spark, rows, form):
    equi, theta = form
    q = MultiwayQuery()
    for name, own, schema in zip("abc", rows, SCHEMAS):
        q.relation(name, spark.createDataFrame(own, schema), f"{name}_id", size=len(own))
    for x, y in equi:
        q.equi(x, y)
    for text, names in theta:
        q.theta(text, *names)
    return q.graph()


def _plain(spark, rows, form):
    for name, own, schema in zip("abc", rows, SCHEMAS):
        spark.createDataFrame(own, schema).createOrReplaceTempView(f"t_{name}")
    where = " AND ".join([f"{x} = {y}" for x, y in form[0]] + [t for t, _ in form[1]])
    return sorted(map(repr, spark.sql(f"SELECT * FROM t_a, t_b, t_c WHERE {where}").collect()))


def _columns(df):
    return df.select("a_id", "a_k", "a_l", "a_d", "b_id", "b_k", "b_m", "b_d", "c_id", "c_m", "c_v")


@pytest.mark.parametrize("form", GRAPHS)
def test_every_scheme_with_every_local_join(spark, form):
    rows = _data(len(form[1]))
    want, sizes = _plain(spark, rows, form), {"a": 17.0, "b": 14.0, "c": 11.0}
    assert want
    for scheme in ("hash", "random", "mixed", "pipeline") if not form[1] else ("random", "mixed", "pipeline"):
        for local in ("merge", "shuffle_hash", "nested", "indexed", "views") if scheme != "pipeline" else ("merge",):
            choice = PhysicalChoice(scheme, local, 6, {"b_m"})
            graph = _graph(cube_session(spark, 4), rows, form)
            assert sorted(map(repr, _columns(choice.run(graph, sizes)).collect())) == want, (scheme, local)


@pytest.mark.parametrize("form", GRAPHS[:2])
def test_semi_anti_and_left_joins(spark, form):
    rows = _data(7)
    sizes = {"a": 17.0, "b": 14.0, "c": 11.0}
    plan = lambda: (lambda g: (g, PhysicalChoice("random" if form[1] else "hash", p=4).cube(g, sizes)))(_graph(cube_session(spark, 4), rows, form))
    _plain(spark, rows, form)
    on = " AND ".join([f"{x} = {y}" for x, y in form[0]] + [t for t, _ in form[1]])
    exists = f"EXISTS (SELECT 1 FROM t_b, t_c WHERE {on})"
    semi, anti, left = semi_join(*plan(), "a"), anti_join(*plan(), "a"), left_join(*plan(), "a")
    assert sorted(map(repr, semi.collect())) == sorted(map(repr, spark.sql(f"SELECT * FROM t_a WHERE {exists}").collect()))
    assert sorted(map(repr, anti.collect())) == sorted(map(repr, spark.sql(f"SELECT * FROM t_a WHERE NOT {exists}").collect()))
    assert left.count() == spark.sql(f"SELECT * FROM t_a LEFT JOIN (SELECT * FROM t_b, t_c) ON {on}").count()


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10_000), st.sampled_from(["x < y", "y - x BETWEEN -1 AND 2", "x >= y + 2", "y - x > 1", "x <= y"]))
def test_ordered_indexes_agree_with_all_pairs(seed, text):
    gap, r = gap_of(text), random.Random(seed)
    g = LocalGraph({"a": ["p", "x"], "b": ["q", "y"]}, [], gaps=[gap])
    holds = lambda x, y: x is not None and y is not None and eval(text.replace("y - x BETWEEN -1 AND 2", "-1 <= y - x <= 2"), {}, {"x": x, "y": y})  # noqa: E731, S307
    live, joins = [], [NestedLoopLocalJoin(g), IndexedLocalJoin(g), ViewTreeLocalJoin(g)]
    totals = [{} for _ in joins]
    for i in range(40):
        if live and r.random() < 0.25:
            rel, row, m = (*live.pop(r.randrange(len(live))), -1)
        else:
            rel, row, m = r.choice("ab"), (r.randint(0, 3), None if r.random() < 0.1 else r.randint(0, 6)), 1
            live.append((rel, row))
        for join, total in zip(joins, totals):
            for combo, n in join.on_delta(rel, row, m):
                key = (combo["a"], combo["b"])
                total[key] = total.get(key, 0) + n
    want = {}
    for a in (x for rel, x in live if rel == "a"):
        for b in (x for rel, x in live if rel == "b"):
            if holds(a[1], b[1]):
                want[a, b] = want.get((a, b), 0) + 1
    assert all({k: v for k, v in t.items() if v} == want for t in totals)


def test_forms_of_conditions():
    assert gap_of("a.b < c") is None and gap_of("f(a) < b") is None and gap_of("a <> b") is None
    assert gap_of("b - a BETWEEN -2 AND 5") == Gap("a", "b", -2, 5)
    assert gap_of("a > b").holds(1, 2) and not gap_of("a > b").holds(2, 2) and not gap_of("a > b").holds(None, 2)


@pytest.mark.parametrize("kind", [MBucket, EquiWeight])
def test_a_region_is_a_partition(spark, kind):
    rows = [(i, (i * 7) % 40) for i in range(200)]
    both = lambda s: (s.createDataFrame(rows, "a_id long, a long"), s.createDataFrame(rows, "b_id long, b long"))
    for band in (Band(0, 3), Band(10, None), Band(None, -10)):
        plan = kind.plan(both(spark)[0], "a", both(spark)[1], "b", band, 6, 12)
        joined = plan.join(*both(cube_session(spark, len(plan.regions))), keep_cell=True)
        want = sum(1 for _, x in rows for _, y in rows if (band.low is None or y - x >= band.low) and (band.high is None or y - x <= band.high))
        at = joined.select("region", F.spark_partition_id().alias("p")).distinct().collect()
        assert joined.count() == want
        assert len(at) == len({r.region for r in at}) == len({r.p for r in at}) > 1


def test_open_bands_are_weighed(spark):
    left = spark.range(400).select((F.col("id") % 50).alias("a"))
    right = spark.range(400).select((F.col("id") % 50).alias("b"))
    for band in (Band(5, None), Band(None, -5)):
        plan = EquiWeight.plan(left, "a", right, "b", band, 8, 10)
        want = 64 * sum(1 for x in range(50) for y in range(50) if (y - x >= 5 if band.low else y - x <= -5))
        assert abs(plan.results.sum() - want) < 0.05 * want
        even = MBucket.plan(left, "a", right, "b", band, 8, 10)
        assert plan.greatest_output() <= even.greatest_output(plan.results)


def test_windows():
    w = Window(70, 10)
    for a in range(0, 200, 3):
        for b in range(0, 200, 7):
            assert w.share(a, b) == any(k * 10 <= a < k * 10 + 70 and k * 10 <= b < k * 10 + 70 for k in range(-10, 30))
    assert all(any(k * 10 <= t < k * 10 + 70 and k * 10 + 70 == w.end(t) for k in range(30)) for t in range(100))


def test_layouts_name_machines_so_that_little_moves(spark):
    ids = spark.range(3000).select("id", (F.col("id") % 97).alias("key"))
    old, new = Layout.matrix(4, 4), Layout.matrix(4, 4).reshaped(2, 8)
    assert sorted(new.machines) == list(range(16)) and old.reshaped(2, 8).reshaped(4, 4).lines("r") == old.lines("r")
    needs = ids.select(F.size(F.array_except(new.of("r"), old.of("r"))).alias("r"), F.size(F.array_except(new.of("s"), old.of("s"))).alias("s")).agg(F.sum("r"), F.sum("s")).first()
    assert tuple(needs) == (4 * 3000, 0)  # each machine receives its partner's half; the other side only discards
    for layout in (old, new, Layout.hashed(16), Layout.matrix(1, 16)):
        for side in "rs":
            for x in ids.limit(50).withColumn("m", layout.of(side)).collect():
                assert [m for m in range(16) if layout.holds(m, side, x.id, x.key)] == sorted(x.m)
    assert PRIME > 2**30


def test_online_joins_stay_whole_while_layouts_change(spark):
    r = [(i, i % 11) for i in range(60)] + [(3, 3), (None, 1)]
    s = [(1000 + i, i % 13) for i in range(300)] + [(1001, None)]
    want = sorted((a, b) for a, k in r for b, j in s if a is not None and k == j)
    frame = lambda rows: spark.createDataFrame(rows, "id long, key long")
    batches = [(r[:40], s[:30]), ([], s[30:120]), (r[40:50], s[120:200]), (r[50:], s[200:240]), ([], s[240:])]
    for layout, change in (following_sizes(16)[:2], leaving_hash(16, 4, 4)[:2], (Layout.matrix(4, 4), None)):
        run = OnlineTwoWay(spark, layout, change, chunks=2)
        for x, y in batches:
            run.batch(frame(x), frame(y))
        assert sorted((x.r_id, x.s_id) for x in run.results().collect()) == want
        if change is None:
            assert not run.log
        else:
            assert run.log and {x["step"] for x in run.log} == {0, 1}


def test_online_joins_refuse_what_they_cannot_keep(spark):
    from gridjoin.local.cells import cube_online_join

    g = MultiwayQuery().relation("a", spark.range(3).toDF("x"), "x").relation("b", spark.range(3).toDF("y"), "y").graph()
    with pytest.raises(UnsupportedJoin):
        cube_online_join(spark.range(1), g)
    assert HashCube.plan(g, {"a": 1.0, "b": 1.0}, 4).cells == 1

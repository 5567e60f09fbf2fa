"""Compiled statements, the demonstration loop, and pipelines that change their order."""

from collections import Counter

from gridjoin.adaptive.reorder import ReorderingJoin
from gridjoin.plans import PhysicalChoice, compile_statement, run_demo
from gridjoin.workloads.sweeps import DEMO, DEMO_IDS, SWEEP, demo_tables


def test_components(spark, sf):
    plan = compile_statement(spark, DEMO, demo_tables(sf)(spark), DEMO_IDS, PhysicalChoice("hash", "merge", 8, budget=16))
    names = [c.operators for c in plan.components]
    assert ("scan jobs", "filter jobs", "project jobs") in names and ("scan machines", "project machines") in names
    assert plan.components[-2].operators[-1] == "partial aggregate" and plan.components[-2].parallelism == plan.cube.cells
    assert plan.components[-1].operators == ("aggregate",)
    assert "hash cube" in plan.explain() and len(plan.preview(2)) == 2
    assert plan.run().rdd.getNumPartitions() <= plan.components[-1].parallelism
    assert compile_statement(spark, "SELECT 1 AS x", {}, {}) is None


def test_demo(spark, sf):
    rows = run_demo(spark, DEMO, demo_tables(sf), DEMO_IDS, [PhysicalChoice("pipeline"), PhysicalChoice("hash", "merge", 8), PhysicalChoice("random", "indexed", 8)]).collect()
    assert len({r.rows_out for r in rows}) == 1 and rows[0].max_load is None
    assert rows[2].replication > rows[1].replication >= 1 and rows[2].skew_degree < 1.5
    assert all(r.seconds > 0 and r.rows_per_second > 0 and 0 <= (r.local_share or 0) <= 1 for r in rows)


def _batches(spark, data):
    schema = {"r": "r_y long", "s": "s_y long, s_z long", "t": "t_z long"}
    return [{k: spark.createDataFrame(batch.get(k, []), schema[k]) for k in schema} for batch in data]


def test_reordering_is_exact(spark):
    data = [
        {"r": [(1,), (2,), (None,)], "s": [(1, 7), (2, 8), (None, 7)], "t": [(7,), (8,), (7,), (9,)]},
        {"r": [(1,)] * 20, "s": [(1, 7), (1, 7)]},
        {"t": [(8,), (None,)] + [(7,)] * 60, "s": [(3, 7), (2, None)]},
        {"r": [(3,)], "t": [(9,)], "s": [(3, 9)]},
    ]
    every = {k: [x for b in data for x in b.get(k, [])] for k in "rst"}
    want = Counter((y, y, z, z) for y, z in every["s"] for (a,) in every["r"] for (b,) in every["t"] if a == y and b == z and y is not None and z is not None)
    for adaptive in (True, False):
        run = ReorderingJoin(spark, ("r_y", "s_y", "s_z", "t_z"), adaptive)
        for batch in _batches(spark, data):
            run.batch(batch)
        assert Counter(tuple(r) for r in run.results().collect()) == want
        orders = [x[1] for x in run.log]
        assert orders == (["rs", "st", "rs", "rs"] if adaptive else ["rs"] * 4)
        assert [x[3] > 0 for x in run.log] == ([False, True, True, False] if adaptive else [False] * 4)


def test_sweep_covers_number_size_and_skew():
    assert {c.n for c in SWEEP} == {2, 3, 4} and {c.ratio for c in SWEEP} == {1, 10, 100} and {c.z for c in SWEEP} == {0, 1, 2}
    for c in SWEEP:
        hashed, mixed, rand = (c.cube(s) for s in ("hash", "mixed", "random"))
        assert hashed.predicted_load() <= mixed.predicted_load() + 1e-9 and mixed.predicted_load() <= rand.predicted_load() + 1e-9

"""What the reviewed queries did wrong on larger tables, in small."""

import pandas as pd
from pyspark.sql import functions as F

from gridjoin.adaptive.matrix import JOIN, Layout, _Machine
from gridjoin.local import cells
from gridjoin.local.native import cube_join
from gridjoin.query import MultiwayQuery
from gridjoin.schemes import HashCube, RandomCube
from gridjoin.session import cube_session
from gridjoin.workloads import schemes, skew


def test_slices_do_not_depend_on_the_order_of_arrival(spark):
    rows = [(key, uid) for uid in range(40) for key in (3, 1, 2)]  # three rows to a uid, two to a slice
    slices = []
    for arrived in (rows, rows[::-1]):
        got = skew.in_slices(spark.createDataFrame(arrived, "key long, uid long").coalesce(1), [F.col("uid")], 2, blocks=4).collect()
        slices.append(sorted((r.uid, r.key, r.slice) for r in got))
    assert slices[0] == slices[1]


class _State:
    """Keyed state that counts how often it is asked."""

    def __init__(self):
        self.held, self.calls = {}, 0

    def iterator(self):
        self.calls += 1
        return iter([(k, v) for k, v in self.held.items()])

    def updateValue(self, key, value):
        self.calls += 1
        self.held[key] = value

    def clear(self):
        self.held = {}


def test_machines_ask_their_state_once_for_many_keys():
    states = []

    class Handle:
        def getMapState(self, *_):
            states.append(_State())
            return states[-1]

    machine = _Machine([Layout.matrix(1, 1)])
    machine.init(Handle())
    want, met = set(), set()
    for batch in range(2):
        rows = [(0, JOIN, 0, side, batch * 5000 + i, i) for i in range(1000) for side in "rs"]
        step = pd.DataFrame(rows, columns=["machine", "action", "epoch", "side", "id", "key"])
        for out in machine.handleInputRows((0, 0), iter([step[:700], step[700:]]), None):
            got = set(zip(out.r_id, out.s_id))
            assert not got & met
            met |= got
    want = {(a * 5000 + i, b * 5000 + i) for i in range(1000) for a in range(2) for b in range(2)}
    assert met == want
    assert sum(s.calls for s in states) < 20


def test_bands_meet_in_strips_inside_cells(spark):
    own = cube_session(spark, 6)
    left = [(i, i % 23 - 11) for i in range(90)] + [(90, None)]
    right = [(i, i % 31 - 15) for i in range(80)] + [(80, None)]
    for text, low, high in (("y_v - x_v BETWEEN 0 AND 1", 0, 1), ("y_v - x_v BETWEEN -3 AND 2", -3, 2)):
        for names in ("xy", "yx"):
            frames = {"x": own.createDataFrame(left, "x_id long, x_v int"), "y": own.createDataFrame(right, "y_id long, y_v int")}
            q = MultiwayQuery()
            for n in names:
                q.relation(n, frames[n], f"{n}_id")
            graph = q.theta(text, "x", "y").graph()
            out = cube_join(graph, RandomCube.plan(graph, {"x": 91.0, "y": 81.0}, 6)).select("x_id", "y_id")
            assert "__strip_l" in out._jdf.queryExecution().executedPlan().toString()
            want = sorted((a, b) for a, v in left for b, w in right if v is not None and w is not None and low <= w - v <= high)
            assert sorted(map(tuple, out.collect())) == want


def test_dims_follow_the_sizes_of_the_tables(spark, tmp_path):
    """Lines whose identity is a multiple of 64 only: both sides are alike, whatever the ratio."""
    lines = spark.range(64).select((F.col("id") * 64).alias("l_orderkey"), *(F.lit(0).cast("bigint").alias(f"l_{k}") for k in ("partkey", "suppkey")), F.lit(0).alias("l_linenumber"))
    lines.write.parquet(f"{tmp_path}/lineitem.parquet")
    assert {(r.ratio, r.a, r.b) for r in schemes.adaptive_dims(spark, str(tmp_path)).collect()} == {(k, 8, 8) for k in (1, 4, 16, 64)}


def test_best_dims_count_the_rows_that_can_join(spark, tmp_path):
    """Half of the lines lack an order, so that r and s shrink, and without supplier or part no relation but r has a row left."""
    lines = spark.range(200).select(F.when(F.col("id") % 2 == 0, F.col("id")).alias("l_orderkey"), F.lit(1).cast("bigint").alias("l_partkey"), F.lit(None).cast("bigint").alias("l_suppkey"), F.lit(1).alias("l_linenumber"))
    lines.write.parquet(f"{tmp_path}/lineitem.parquet")
    hashed = {r.scheme: r for r in schemes.best_dims_table(spark, str(tmp_path)).collect()}["hash"]
    assert hashed.dims == "64" and hashed.replication == 1


def test_cells_join_sets_of_rows(spark, monkeypatch):
    """Equality joins do not go through Python row by row; rows that repeat count as often as they come, and nulls meet nothing."""
    rows = {"a": [(i, i % 5) for i in range(20)] + [(3, 3), (99, None)], "b": [(i, i % 5, None if i % 9 == 0 else i % 4) for i in range(30)] * 2, "c": [(i, i % 4, None) for i in range(9)]}
    types = {"a": "a_id long, a_k int", "b": "b_id long, b_k long, b_m int", "c": "c_id long, c_m int, c_v string"}
    q = MultiwayQuery()
    for n, own in rows.items():
        q.relation(n, spark.createDataFrame(own, types[n]), f"{n}_id")
    graph = q.equi("a_k", "b_k").equi("b_m", "c_m").graph()
    want = sorted(repr((*a, *b, *c)) for a in rows["a"] for b in rows["b"] for c in rows["c"] if a[1] is not None and a[1] == b[1] and b[2] is not None and b[2] == c[1])
    shape = cells._Shape(graph)
    monkeypatch.setattr(cells._Shape, "arrivals", None)
    cell = cells.envelope(graph, HashCube.plan(graph, {n: 1.0 for n in rows}, 1)).toArrow()
    for local in ("indexed", "views"):
        assert sorted(repr(tuple(r.values())) for r in shape.as_sets(local, cell).to_pylist()) == want


def test_online_cells_ask_their_state_once_for_many_keys(spark):
    q = MultiwayQuery()
    for n, columns in (("a", "a_id long, a_k int"), ("b", "b_id long, b_k long, b_v string")):
        q.relation(n, spark.createDataFrame([], columns), f"{n}_id")
    shape = cells._Shape(q.equi("a_k", "b_k").graph())
    for local in ("indexed", "views"):
        state = _State()
        cell = cells._CellSets(shape, local)
        cell.init(type("Handle", (), {"getMapState": lambda *_: state}))
        met = []
        for batch in range(2):
            rows = [("a", {"a_id": batch * 5000 + i, "a_k": i}, None) for i in range(1000)] + [("b", None, {"b_id": batch * 5000 + i, "b_k": i, "b_v": None}) for i in range(1000)]
            step = pd.DataFrame(rows, columns=["rel", "r_a", "r_b"])
            for out in cell.handleInputRows((0,), iter([step[:700], step[700:]]), None):
                met += zip(out.a_id, out.b_id, out.a_k)
        assert sorted(met) == sorted((a * 5000 + i, b * 5000 + i, i) for i in range(1000) for a in range(2) for b in range(2))
        assert state.calls < 20

"""What the reviewed queries of the third round did wrong on larger tables, in small."""

import pandas as pd
import pyarrow as pa
import pytest
from pyspark.sql.pandas.serializers import TransformWithStateInPandasSerializer

from gridjoin.local import cells
from gridjoin.query import MultiwayQuery
from gridjoin.schemes import HashCube
from gridjoin.streaming import queries
from gridjoin.workloads.cluster import failing_graph


class _State:
    def __init__(self):
        self.held = {}

    def iterator(self):
        return iter(list(self.held.items()))

    def updateValue(self, key, value):
        self.held[key] = value


@pytest.mark.parametrize("local", ("indexed", "views"))
def test_online_cells_give_columns_that_spark_takes(spark, local):
    """A batch of a cell with more results than the join gives in one piece (32,768): Spark's writer takes no column in pieces."""
    q = MultiwayQuery()
    for n, columns in (("a", "a_id long, a_k int"), ("b", "b_id long, b_k long, b_v string")):
        q.relation(n, spark.createDataFrame([], columns), f"{n}_id")
    shape = cells._Shape(q.equi("a_k", "b_k").graph())
    cell, met = cells._CellSets(shape, local), []
    cell.init(type("Handle", (), {"getMapState": lambda *_, own=_State(): own}))
    writer = TransformWithStateInPandasSerializer("UTC", True, True, 10_000, 2**31 - 1, False)
    for batch in range(2):
        rows = [("a", {"a_id": batch * 1000 + i, "a_k": 1}, None) for i in range(200)] + [("b", None, {"b_id": batch * 1000 + i, "b_k": 1, "b_v": f"v{i}"}) for i in range(300)]
        step = pd.DataFrame(rows, columns=["rel", "r_a", "r_b"])
        for out in cell.handleInputRows((0,), iter([step[:250], step[250:]]), None):
            sent = writer._create_batch([(out, pa.struct(list(shape.arrow)))])
            met += zip(*(c.to_pylist() for c in sent.column(0).flatten()))
    a, b = ([batch * 1000 + i for batch in range(2) for i in range(n)] for n in (200, 300))
    assert sorted(met) == sorted((x, 1, y, 1, f"v{y % 1000}") for x in a for y in b)


def test_online_cells_hold_a_bounded_number_of_rows(spark, sf):
    """Eight cells of a table of 60 times sf0.1 held 1.8 million rows each; small tables keep their cube."""
    graph, sizes = failing_graph(spark, sf)
    assert queries.online_cube(graph, sizes) == HashCube.plan(graph, sizes, 8)
    for times in (1e4, 1e6):
        large = {n: k * times for n, k in sizes.items()}
        assert HashCube.plan(graph, large, 8).predicted_load() > queries.CELL >= queries.online_cube(graph, large).predicted_load()


def test_online_queries_give_the_same_rows_in_more_cells(spark, sf, monkeypatch):
    cubes, plan = [], queries.online_cube
    monkeypatch.setattr(queries, "CELL", 100)
    monkeypatch.setattr(queries, "online_cube", lambda *a: cubes.append(plan(*a)) or cubes[-1])
    more = {local: sorted(map(tuple, queries._online(spark, sf, local).collect())) for local in ("indexed", "views")}
    want = failing_graph(spark, sf)[0]
    jobs, tasks, machines = (r.df for r in want.relations)
    joined = jobs.join(tasks, jobs.o_orderkey == tasks.l_orderkey).join(machines, tasks.l_suppkey == machines.s_suppkey)
    want = sorted(map(tuple, joined.groupBy("s_suppkey").count().collect()))
    assert want and more == {"indexed": want, "views": want}
    assert all(c.cells > 8 for c in cubes)


def test_online_cells_keep_no_more_state_stores_than_the_session_asks_for(spark, sf, monkeypatch):
    caller, seen, join = spark.newSession(), [], queries.cube_online_join
    monkeypatch.setattr(queries, "cube_online_join", lambda rows, *a: seen.append(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))) or join(rows, *a))
    for asked in (3, 100):
        caller.conf.set("spark.sql.shuffle.partitions", asked)
        assert queries._online(caller, sf, "views").count()
    assert seen == [3, 16]

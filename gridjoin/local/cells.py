"""A private online local join for each cell of a cube, over whole groups or batch by batch with kept state."""

from __future__ import annotations

import pickle
from collections import defaultdict
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Row
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.streaming import StatefulProcessor

from gridjoin.local.online import LOCALS, IndexedLocalJoin, LocalGraph, ViewTreeLocalJoin
from gridjoin.local.sets import SetJoin
from gridjoin.query import JoinGraph, UnsupportedJoin, gap_of
from gridjoin.routing import fan_out
from gridjoin.schemes import Cube


def envelope(graph: JoinGraph, cube: Cube, arrival: str | None = None, time: dict[str, str] | None = None) -> DataFrame:
    """All relations' routed rows in one table: cell, rel, ord and a struct of each relation's columns (null for the others), so
    every value keeps its type. time names each relation's event time, which becomes the column ts."""
    out = None
    for r in graph.relations:
        routed = fan_out(graph, cube, r.name)
        order = F.col(arrival or r.row_id)
        order = order.cast("bigint") if dict(routed.dtypes)[arrival or r.row_id] in ("tinyint", "smallint", "int", "bigint") else F.xxhash64(order)
        more = [F.col(time[r.name]).cast("timestamp").alias("ts")] if time else []
        part = routed.select("cell", F.lit(r.name).alias("rel"), order.alias("ord"), *more, F.struct(*r.df.columns).alias(f"r_{r.name}"))
        out = part if out is None else out.unionByName(part, allowMissingColumns=True)
    return out


@dataclass(frozen=True)
class Window:
    """Windows of `length` that begin every `slide` (the same for tumbling ones); both in milliseconds."""

    length: int
    slide: int

    def end(self, t: int) -> int:
        """End of the last window that holds time t."""
        return t // self.slide * self.slide + self.length

    def share(self, a: int, b: int) -> bool:
        """Whether one window holds both."""
        return max(a, b) < self.end(min(a, b))


def _plain(v):
    return tuple(map(_plain, v)) if isinstance(v, list) else v


class _Shape:
    """What a cell's task must know of the graph. Plain values, so it travels."""

    def __init__(self, graph: JoinGraph):
        self.columns = {r.name: list(r.df.columns) for r in graph.relations}
        fields = [f for r in graph.relations for f in r.df.schema.fields]
        self.schema = T.StructType([T.StructField(f.name, f.dataType) for f in fields])
        self.arrow = to_arrow_schema(self.schema)
        self.equi = [(a, b) for m in graph.classes.values() for a, b in zip(list(m.values()), list(m.values())[1:])]
        self.gaps = [g for text, _ in graph.theta if (g := gap_of(text)) and {g.left, g.right} <= set(graph.owner)]
        self.rest = [text for text, _ in graph.theta if not (g := gap_of(text)) or not {g.left, g.right} <= set(graph.owner)]
        self.keys = {c for m in graph.classes.values() for c in m.values()} | {c for g in self.gaps for c in (g.left, g.right)}

        self.fields = {r.name: to_arrow_schema(r.df.schema) for r in graph.relations}
        plain = self.local()
        self.key_types = [self._key_type([self.fields[r].field(i).type for r, i in c.items()]) for c in plain.classes]
        linked = {r for c in plain.classes for r in c} == set(self.columns) and len(plain.components(frozenset(self.columns))) == 1
        self.sets = not plain.theta and not plain.same and None not in self.key_types and linked and len(self.columns) > 1

    @staticmethod
    def _key_type(types: list[pa.DataType]) -> pa.DataType | None:
        """The type in which a key's columns meet as sets; None if they must meet row by row."""
        if all(map(pa.types.is_integer, types)):
            return pa.int64()
        simple = pa.types.is_string(types[0]) or pa.types.is_date(types[0]) or pa.types.is_timestamp(types[0]) or pa.types.is_boolean(types[0])
        return types[0] if simple and len(set(types)) == 1 else None

    def named(self, graph: LocalGraph, rel: str, rows: pa.Table, first: int = 0) -> pa.Table:
        """Keys of a relation's rows and their numbers, for joins of sets."""
        keys = {f"k{i}": rows.column(c[rel]).cast(t) for i, (c, t) in enumerate(zip(graph.classes, self.key_types)) if rel in c}
        return pa.table(keys | {f"n{rel}": pa.array(np.arange(first, first + rows.num_rows))})

    def taken(self, found: pa.Table, rows: dict[str, pa.Table]) -> pa.Table:
        """Results of a join of sets with their columns."""
        parts = {rel: rows[rel].take(found.column(f"n{rel}")) for rel in self.columns}
        return pa.table([c for rel in self.columns for c in parts[rel].columns], schema=self.arrow)

    def as_sets(self, local: str, cell: pa.Table) -> pa.Table:
        """What results() gives, by a join of sets."""
        graph = self.local()
        join, rows, out = SetJoin(graph, local), {}, []
        for rel in self.columns:
            own = cell.column(f"r_{rel}").filter(pc.equal(cell.column("rel"), rel))
            rows[rel] = pa.table([pa.chunked_array(x, f.type) for x, f in zip(zip(*(c.flatten() for c in own.chunks)), self.fields[rel])], schema=self.fields[rel]) if own.num_chunks and len(own) else self.fields[rel].empty_table()
            if rows[rel].num_rows and (found := join.on_set(rel, self.named(graph, rel, rows[rel]))) is not None:
                out.append(found)
        return self.taken(pa.concat_tables(out), rows) if out else self.arrow.empty_table()

    def local(self, theta: list = ()) -> LocalGraph:
        return LocalGraph(self.columns, self.equi, theta, self.gaps)

    def arrivals(self, cell: pa.Table) -> Iterator[tuple[str, tuple]]:
        """(relation, row) in order of arrival."""
        cell = cell.sort_by([("ord", "ascending"), ("rel", "ascending")]).combine_chunks()
        rows = {}
        for rel, names in self.columns.items():
            column = cell.column(f"r_{rel}").combine_chunks()
            column = column.chunk(0) if isinstance(column, pa.ChunkedArray) else column
            rows[rel] = zip(*(map(_plain, column.field(i).to_pylist()) for i in range(len(names))))
            rows[rel] = list(rows[rel])
        for i, rel in enumerate(cell.column("rel").to_pylist()):
            yield rel, rows[rel][i]

    def flat(self, combo: dict[str, tuple]) -> list:
        return [v for r in self.columns for v in combo[r]]

    def results(self, join, cell: pa.Table) -> pa.Table:
        got = []
        for rel, row in self.arrivals(cell):
            for combo, m in join.on_delta(rel, row):
                got += [self.flat(combo)] * m
        columns = list(zip(*got)) if got else [()] * len(self.arrow)
        return pa.table([pa.array(c, f.type) for c, f in zip(columns, self.arrow)], schema=self.arrow)


def _holding(joined: DataFrame, shape: _Shape) -> DataFrame:
    """Results for which the predicates hold that are neither equalities nor bounded differences."""
    for text in shape.rest:
        joined = joined.where(F.expr(text))
    return joined


def cube_local_join(graph: JoinGraph, cube: Cube, local: str = "views", arrival: str | None = None) -> DataFrame:
    """The join of all relations by an online local join in every cell. Cells meet by equalities and by bounded differences of two
    columns (inequalities and bands, by ordered indexes); any other predicate filters what they give.

    A cell's rows are one group in memory: choose the cube so that the predicted load of a cell fits a task.
    """
    shape = _Shape(graph)

    def run(cell: pa.Table) -> pa.Table:
        if shape.sets and local in ("indexed", "views"):
            return shape.as_sets(local, cell)
        return shape.results(LOCALS[local](shape.local()), cell)

    return _holding(envelope(graph, cube, arrival).groupBy("cell").applyInArrow(run, shape.schema), shape)


class _Buckets(dict):
    """Buckets of a view or an index that are read from keyed state when they are first touched, and written back if changed."""

    def __init__(self, name: str, state):
        super().__init__()
        self.name, self.state, self.before = name, state, {}

    def __missing__(self, key):
        found = self.state.getValue((f"{self.name}{key!r}",))
        self.before[key] = found[0] if found else None
        self[key] = bucket = defaultdict(int, pickle.loads(found[0]) if found else {})
        return bucket

    def get(self, key, default=None):
        return self[key]

    def flush(self) -> None:
        for key, bucket in self.items():
            after = pickle.dumps(dict(bucket), 5) if bucket else None
            if after is None and self.before[key] is not None:
                self.state.removeKey((f"{self.name}{key!r}",))
            elif after is not None and after != self.before[key]:
                self.state.updateValue((f"{self.name}{key!r}",), (after,))
        self.clear()
        self.before.clear()


class _KeyedIndexes(IndexedLocalJoin):
    """Hash indexes only: multiplicities live in the buckets, so that a batch touches the keys it brings."""

    def _store(self, rel, row, m):
        for i, c in enumerate(self.graph.classes):
            if rel in c:
                bucket = self.index[rel, i][row[c[rel]]]
                bucket[row] += m
                if not bucket[row]:
                    del bucket[row]


class _CellJoin(StatefulProcessor):
    """The local join of one cell, whose views or indexes are keyed state: a batch reads and writes the buckets of its keys only.

    With a window, rows leave as deletions when the watermark passes the end of their last window; results carry _m of +1 or -1.
    """

    def __init__(self, shape: _Shape, local: str, window: Window | None, times: dict[str, int]):
        self.shape, self.local, self.window, self.times = shape, local, window, times

    def init(self, handle) -> None:
        self.handle = handle
        self.state = handle.getMapState("buckets", "k string", "v binary")
        self.due = handle.getMapState("due", "k bigint", "v binary")

    def _join(self):
        theta = []
        if self.window:
            names = list(self.shape.columns)
            at = {r: self.shape.columns[r].index(c) for r, c in self.times.items()}
            ms = lambda v: int(v.timestamp() * 1000) if hasattr(v, "timestamp") else int(v)
            for i, a in enumerate(names):
                for b in names[i + 1 :]:
                    theta.append(((a, b), lambda c, a=a, b=b: self.window.share(ms(c[a][at[a]]), ms(c[b][at[b]]))))
        graph = self.shape.local(theta)
        if self.local == "indexed":
            join = _KeyedIndexes(graph)
            join.index = {k: _Buckets(f"{k[0]}/{k[1]}/", self.state) for k in join.index}
            stores = list(join.index.values())
        else:
            join = ViewTreeLocalJoin(graph, keep_all=False)
            views = {k: _Buckets(f"{sorted(k[0])}/{k[1]}/", self.state) for k in join.views}
            join.views, join.readers = views, {n: [(r, views[m, r]) for m, r in views if m == n] for n in join.nodes}
            stores = list(views.values())
        return join, stores

    def _out(self, found):
        named = Row(*(c for cs in self.shape.columns.values() for c in cs), *["_m"] * bool(self.window))
        for combo, m in found:
            row = self.shape.flat(combo)
            yield from [named(*row, m)] if self.window else [named(*row)] * m

    def handleInputRows(self, key, rows, timerValues):
        join, stores = self._join()
        late = timerValues.getCurrentWatermarkInMs() if self.window else None
        leaving: dict[int, list] = {}
        for row in sorted(rows, key=lambda r: (r.ord, r.rel)):
            own = row[f"r_{row.rel}"]
            values = tuple(_plain(own[c]) for c in self.shape.columns[row.rel])
            if self.window:
                end = self.window.end(int(row.ts.timestamp() * 1000))
                if end <= late:
                    continue
                leaving.setdefault(end, []).append((row.rel, values))
            yield from self._out(join.on_delta(row.rel, values))
        for store in stores:
            store.flush()
        for end, own in leaving.items():
            if self.due.containsKey((end,)):
                own = pickle.loads(self.due.getValue((end,))[0]) + own
            else:
                self.handle.registerTimer(end)
            self.due.updateValue((end,), (pickle.dumps(own, 5),))

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo):
        join, stores = self._join()
        end = expiredTimerInfo.getExpiryTimeInMs()
        if self.due.containsKey((end,)):
            for rel, values in pickle.loads(self.due.getValue((end,))[0]):
                yield from self._out(join.on_delta(rel, values, -1))
            self.due.removeKey((end,))
        for store in stores:
            store.flush()

    def close(self) -> None:
        pass


class _CellSets(StatefulProcessor):
    """The local join of one cell for equalities, a batch at a time: relations and views are keyed state in pieces of Arrow tables. A
    batch reads a cell's pieces once and adds its own, so a cell's rows must fit a task."""

    PIECE = 1 << 16

    def __init__(self, shape: _Shape, local: str):
        self.shape, self.local = shape, local

    def init(self, handle) -> None:
        self.state = handle.getMapState("pieces", "k string", "v binary")

    def _kept(self, nodes: int) -> dict[str, list[pa.Table]]:
        """Pieces of each relation (r<number>) and view (v<number>) in the order in which they came."""
        found: dict[str, dict[int, pa.Table]] = {f"{kind}{i}": {} for kind, n in (("r", len(self.shape.columns)), ("v", nodes)) for i in range(n)}
        for (name,), (data,) in self.state.iterator():
            of, at = name.split("/")
            found[of][int(at)] = pa.ipc.open_stream(bytes(data)).read_all()
        return {of: [x for _, x in sorted(own.items())] for of, own in found.items()}

    def _keep(self, of: str, at: int, rows: pa.Table) -> int:
        for i in range(0, rows.num_rows, self.PIECE):
            out = pa.BufferOutputStream()
            with pa.ipc.new_stream(out, rows.schema) as writer:
                writer.write_table(rows.slice(i, self.PIECE))
            self.state.updateValue((f"{of}/{at}",), (out.getvalue().to_pybytes(),))
            at += 1
        return at

    def _arrived(self, rows: Iterator[pd.DataFrame]) -> dict[str, pa.Table]:
        """The batch's rows of each relation; only one piece of the batch at a time is held as Python objects."""
        found = {rel: [fields.empty_table()] for rel, fields in self.shape.fields.items()}
        for piece in rows:
            for rel, own in piece.groupby("rel", sort=False):
                fields = self.shape.fields[rel]
                found[rel].append(pa.table(pa.array(own[f"r_{rel}"].tolist(), pa.struct(list(fields))).flatten(), schema=fields))
        return {rel: pa.concat_tables(own).combine_chunks() for rel, own in found.items()}

    def handleInputRows(self, key, rows, timerValues):
        join, arrived = SetJoin(self.shape.local(), self.local), self._arrived(rows)
        kept = self._kept(len(join.nodes))
        at = {of: len(own) for of, own in kept.items()}
        for i, node in enumerate(join.nodes):
            join.stored[node] = list(kept[f"v{i}"])
        base, found = {}, []
        for i, (rel, fields) in enumerate(self.shape.fields.items()):
            new, old = arrived[rel], pa.concat_tables([fields.empty_table(), *kept[f"r{i}"]])
            base[rel] = pa.concat_tables([old, new])
            self._keep(f"r{i}", at[f"r{i}"], new)
            if new.num_rows and (out := join.on_set(rel, self.shape.named(join.graph, rel, new, old.num_rows))) is not None:
                found.append(out)
        for node, grown in join.grown:
            of = f"v{join.nodes.index(node)}"
            at[of] = self._keep(of, at[of], grown)
        for out in found:
            for i in range(0, out.num_rows, self.PIECE):
                # each column as one array: what joins give in several, pandas passes on so, and Spark's writer takes one only
                yield self.shape.taken(out.slice(i, self.PIECE), base).combine_chunks().to_pandas(types_mapper=pd.ArrowDtype)

    def close(self) -> None:
        pass


def cube_online_join(rows: DataFrame, graph: JoinGraph, local: str = "views", window: Window | None = None, times: dict[str, str] | None = None) -> DataFrame:
    """The join over a stream of an envelope: every cell keeps its local join as keyed state, and a batch's new rows give the
    results they complete. Cells are groups, so several may share a task and the cube can change without touching state partitions.

    With a window (and times, each relation's event time column; rows must have a watermark on ts), results are rows that share a
    window, and when rows expire their results come again with _m = -1: the sum of _m is the join of what is alive.
    """
    if local not in ("views", "indexed"):
        raise UnsupportedJoin("online joins keep views or indexes")
    shape = _Shape(graph)
    if shape.local().components(frozenset(shape.columns)) != [frozenset(shape.columns)] or local == "indexed" and any(not any(r in m for m in graph.classes.values()) for r in shape.columns):
        raise UnsupportedJoin("online joins need connected relations, and keyed indexes a key in each")
    spark = rows.sparkSession
    spark.conf.set("spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    schema = T.StructType([*shape.schema.fields, T.StructField("_m", T.IntegerType())]) if window else shape.schema
    if shape.sets and not window:
        return _holding(rows.groupBy("cell").transformWithStateInPandas(_CellSets(shape, local), schema, "append", "None"), shape)
    out = rows.groupBy("cell").transformWithState(_CellJoin(shape, local, window, times or {}), schema, "append", "EventTime" if window else "None")
    return _holding(out, shape)


def local_join_work(graph: JoinGraph, cube: Cube, arrival: str | None = None) -> DataFrame:
    """local, probes, stored: look-ups that each online local join makes over all cells for the same arrivals, and entries it
    keeps; folded views keep join keys and multiplicities only."""
    shape = _Shape(graph)

    def run(cell: pa.Table) -> pa.Table:
        g = shape.local()
        joins = {"indexed": LOCALS["indexed"](g), "views": LOCALS["views"](g), "folded_views": LOCALS["views"](g, keep=shape.keys)}
        for rel, row in shape.arrivals(cell):
            for join in joins.values():
                join.on_delta(rel, row)
        kept = lambda j: j.stored() if hasattr(j, "stored") else sum(map(len, j.rows.values()))
        return pa.table({"local": list(joins), "probes": [j.probes for j in joins.values()], "stored": [kept(j) for j in joins.values()]})

    rows = envelope(graph, cube, arrival).groupBy("cell").applyInArrow(run, "local string, probes long, stored long")
    return rows.groupBy("local").agg(F.sum("probes").alias("probes"), F.sum("stored").alias("stored"))

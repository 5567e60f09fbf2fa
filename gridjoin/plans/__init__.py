"""Logical and physical plans: components, join order, and the SQL front end."""

from __future__ import annotations

import re
import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from gridjoin import metrics
from gridjoin.adaptive.controller import assign_parallelism
from gridjoin.local.cells import cube_local_join
from gridjoin.local.native import cube_join, pipeline_join
from gridjoin.query import JoinGraph, Relation
from gridjoin.routing import placed, routed_counts
from gridjoin.schemes import Cube, HashCube, MixedCube, RandomCube, choose_scheme
from gridjoin.session import cube_session


@dataclass(frozen=True)
class Component:
    """Operators that share a partitioning and run in one stage."""

    operators: tuple[str, ...]
    partitioning: str
    parallelism: int = 1


def fuse(operators: list[tuple[str, str, int]]) -> list[Component]:
    """Neighbouring (name, partitioning, parallelism) of the same partitioning become one component."""
    out: list[Component] = []
    for name, partitioning, parallelism in operators:
        if out and out[-1].partitioning == partitioning:
            last = out[-1]
            out[-1] = Component((*last.operators, name), partitioning, max(last.parallelism, parallelism))
        else:
            out.append(Component((name,), partitioning, parallelism))
    return out


def greedy_order(graph: JoinGraph, sizes: dict[str, float], selectivity: dict[frozenset, float] | None = None) -> list[str]:
    """Cheapest next: starts with the pair of least estimated result, adds the neighbour that keeps the result least."""
    names = [r.name for r in graph.relations]
    factor = lambda a, b: (selectivity or {}).get(frozenset((a, b)), 1.0 / max(sizes[a], sizes[b], 1.0))
    pairs = [(sizes[a] * sizes[b] * factor(a, b), sizes[a] + sizes[b], a, b) for a in names for b in graph.neighbours(a) if a < b]
    if not pairs:
        return names
    rows, _, a, b = min(pairs)
    out = [a, b]
    while len(out) < len(names):
        near = [(rows * sizes[c] * min((factor(c, o) for o in out if o in graph.neighbours(c)), default=1.0), c) for c in names if c not in out]
        near = [x for x in near if graph.neighbours(x[1]) & set(out)] or near
        rows, c = min(near)
        out.append(c)
    return out


@dataclass
class PhysicalChoice:
    """Scheme, local join and number of cells: the whole physical decision for a multi-way join. budget: tasks of all other
    components together, the session's parallelism if 0."""

    scheme: str = "auto"
    local: str = "merge"
    p: int = 16
    skew_free: set[str] = field(default_factory=set)
    budget: int = 0

    def cube(self, graph: JoinGraph, sizes: dict[str, float]) -> Cube:
        if self.scheme == "hash":
            return HashCube.plan(graph, sizes, self.p)
        if self.scheme == "random":
            return RandomCube.plan(graph, sizes, self.p)
        if self.scheme == "mixed":
            return MixedCube.plan(graph, sizes, self.p, self.skew_free)
        return choose_scheme(graph, sizes, self.p, self.skew_free)

    def run(self, graph: JoinGraph, sizes: dict[str, float]) -> DataFrame:
        if self.scheme == "pipeline":
            return pipeline_join(graph)
        cube = self.cube(graph, sizes)
        if self.local in ("merge", "shuffle_hash"):
            return cube_join(graph, cube, self.local)
        return cube_local_join(graph, cube, self.local)


def cheaper_plan(graph: JoinGraph, cube: Cube, intermediates: list[float]) -> str:
    """Cube or pipeline, by the rows each would move: copies once, or inputs and every intermediate relation."""
    moved = sum(cube.sizes[r] * cube.copies(r) for r in cube.sizes)
    return "cube" if moved <= sum(cube.sizes.values()) + sum(intermediates) else "pipeline"


def _items(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]


def _kind(node) -> str:
    return node.getClass().getSimpleName()


def _conjuncts(e) -> list:
    return _conjuncts(e.left()) + _conjuncts(e.right()) if _kind(e) == "And" else [e]


def _columns(e) -> set[str]:
    return {e.name()} if _kind(e) == "AttributeReference" else {c for x in _items(e.children()) for c in _columns(x)}


def _text(e, names: list[str]) -> str:
    """The expression's SQL without the names of tables (outside of quoted text)."""
    qualifier = re.compile(r"\b(?:" + "|".join(map(re.escape, names)) + r")\.")
    return "".join(x if i % 2 else qualifier.sub("", x) for i, x in enumerate(re.split(r"('(?:[^'\\]|\\.)*')", e.sql())))


@dataclass
class Logical:
    """What a statement asks for, as read from Spark's analysed plan: tables, conjuncts, and the items above the join."""

    tables: list[str]
    conjuncts: list
    items: list
    groups: list | None


def read_plan(spark: SparkSession, text: str, tables: dict[str, DataFrame]) -> Logical | None:
    """The statement if it is a selection or an aggregation over inner joins of distinct tables, else None."""
    for n, df in tables.items():
        df.createOrReplaceTempView(n)
    node = spark.sql(text)._jdf.queryExecution().analyzed()
    if _kind(node) == "Project":
        items, groups = _items(node.projectList()), None
    elif _kind(node) == "Aggregate":
        items, groups = _items(node.aggregateExpressions()), _items(node.groupingExpressions())
        if any(_kind(g) != "AttributeReference" for g in groups):
            return None
    else:
        return None
    found, conjuncts, todo = [], [], [node.child()]
    while todo:
        node = todo.pop()
        if _kind(node) == "Filter":
            conjuncts += _conjuncts(node.condition())
            todo.append(node.child())
        elif _kind(node) == "Join" and node.joinType().toString() in ("Inner", "Cross"):
            conjuncts += _conjuncts(node.condition().get()) if node.condition().isDefined() else []
            todo += [node.right(), node.left()]
        elif _kind(node) == "SubqueryAlias" and node.alias() in tables:
            found.append(node.alias())
        else:
            return None
    columns = [c for n in found for c in tables[n].columns]
    if len(found) < 2 or len(set(found)) < len(found) or len(set(columns)) < len(columns):
        return None
    return Logical(found, conjuncts, items, groups)


@dataclass
class Physical:
    """A compiled statement: the join graph, its cube (None for a pipeline of two-way joins) and components with their tasks."""

    asked: Logical
    graph: JoinGraph
    sizes: dict[str, float]
    choice: PhysicalChoice
    cube: Cube | None
    components: list[Component]

    def joined(self) -> DataFrame:
        if self.cube is None:
            return pipeline_join(self.graph)
        if self.choice.local in ("merge", "shuffle_hash"):
            return cube_join(self.graph, self.cube, self.choice.local)
        return cube_local_join(self.graph, self.cube, self.choice.local)

    def run(self) -> DataFrame:
        """The result. The grouping is a component of its own and gets the tasks that the plan assigns to it."""
        asked, names, joined = self.asked, self.asked.tables, self.joined()
        items = [(F.expr(_text(x, names)), x.name(), _kind(x)) for x in asked.items]
        if asked.groups is None:
            return joined.select(*(e.alias(n) for e, n, _ in items))
        keys = [g.name() for g in asked.groups]
        made = [e.alias(n) for e, n, kind in items if kind != "AttributeReference"]
        grouped = joined.groupBy(*keys).agg(*made) if made else joined.select(*keys).distinct()
        if keys:
            grouped = grouped.coalesce(self.components[-1].parallelism)
        return grouped.select(*(n for _, n, _ in items))

    def preview(self, n: int = 10) -> list:
        """The first n rows that come."""
        return self.run().limit(n).collect()

    def explain(self) -> str:
        rows = [f"{' > '.join(c.operators)}  [{c.partitioning}, {c.parallelism} tasks]" for c in self.components]
        return "\n".join(rows + ([self.cube.explain()] if self.cube else []))


def _components(asked: Logical, graph: JoinGraph, sizes: dict[str, float], cube: Cube | None, filtered: set[str], local: str, budget: int) -> list[Component]:
    """Sources first, then the join, then what is above it. Neighbours that share a partitioning are one component, and tasks are
    dealt in proportion to the rows that a component receives."""
    steps: list[tuple[str, str, int]] = []
    work: dict[str, float] = {}
    for r in graph.relations:
        ops = [f"scan {r.name}"] + [f"filter {r.name}"] * (r.name in filtered) + [f"project {r.name}"]
        steps += [(o, f"files of {r.name}", 1) for o in ops]
        work[f"files of {r.name}"] = sizes[r.name]
    if cube is None:
        order, rows = graph.order(), 0.0
        for i, name in enumerate(order[1:], 1):
            rows = max(rows, sizes[order[i - 1]])
            steps.append((f"join {name}", f"key of {name}", 1))
            work[f"key of {name}"] = rows + sizes[name]
    else:
        steps.append((f"{local} join of {', '.join(graph.order())}", f"{cube.scheme} cube", cube.cells))
        work[f"{cube.scheme} cube"] = sum(sizes[r] * cube.copies(r) for r in sizes)
    top = f"{cube.scheme} cube" if cube else steps[-1][1]
    if asked.groups is None:
        steps.append(("project", top, 1))
    else:
        keys = ", ".join(g.name() for g in asked.groups)
        steps += [("partial aggregate", top, 1), ("aggregate", f"hash of ({keys})" if keys else "one task", 1)]
        work[steps[-1][1]] = max(sizes.values(), default=0.0)
    tasks = assign_parallelism(work, max(budget, len(work)))
    tasks = {k: 1 if k == "one task" else cube.cells if cube and k == f"{cube.scheme} cube" else n for k, n in tasks.items()}
    return [Component(c.operators, c.partitioning, tasks[c.partitioning]) for c in fuse(steps)]


def compile_statement(spark: SparkSession, text: str, tables: dict[str, DataFrame], row_ids: dict[str, str], choice: PhysicalChoice | None = None) -> Physical | None:
    """Spark parses and analyses the text. Conjuncts over one relation are pushed to it, equalities of two columns become key
    classes, the rest other predicates; the greedy order decides which relations meet first. None if the statement is of
    another form. tables must be read through session.cube_session(spark, cells) for a cube to keep its placement.
    """
    asked, choice = read_plan(spark, text, tables), choice or PhysicalChoice()
    if asked is None:
        return None
    names = asked.tables
    owner = {c: n for n in names for c in tables[n].columns}
    filters: dict[str, list[str]] = {n: [] for n in names}
    equi, theta, none = [], [], []
    for part in asked.conjuncts:
        used = sorted({owner[c] for c in _columns(part)})
        sides = _items(part.children())
        if not used:
            none.append(_text(part, names))
        elif len(used) == 1:
            filters[used[0]].append(_text(part, names))
        elif _kind(part) == "EqualTo" and all(_kind(x) == "AttributeReference" for x in sides):
            equi.append((sides[0].name(), sides[1].name()))
        else:
            theta.append((_text(part, names).strip(), tuple(used)))
    inputs = {n: tables[n].where(" AND ".join(filters[n] + none)) if filters[n] + none else tables[n] for n in names}
    sizes = {n: float(df.count()) for n, df in inputs.items()}
    theta = [(re.sub(r"^\((.*)\)$", r"\1", t), u) for t, u in theta]
    graph_of = lambda order: JoinGraph([Relation(n, inputs[n], row_ids[n], int(sizes[n])) for n in order], equi, theta)
    graph = graph_of(names)
    graph = graph_of(greedy_order(graph, sizes))
    cube = None if choice.scheme == "pipeline" else choice.cube(graph, sizes)
    components = _components(asked, graph, sizes, cube, {n for n in names if filters[n] + none}, choice.local, choice.budget or spark.sparkContext.defaultParallelism)
    return Physical(asked, graph, sizes, choice, cube, components)


def sql(spark: SparkSession, text: str, tables: dict[str, DataFrame], row_ids: dict[str, str], choice: PhysicalChoice | None = None) -> DataFrame:
    """Runs a selection or aggregation over inner joins as a multi-way join; other statements go to Spark as they are."""
    plan = compile_statement(spark, text, tables, row_ids, choice)
    return spark.sql(text) if plan is None else plan.run()


def run_demo(spark: SparkSession, text: str, tables, row_ids: dict[str, str], choices: list[PhysicalChoice]) -> DataFrame:
    """The demonstration loop: one statement under each choice of scheme, local join and machines, with what a user watches.

    tables(session) reads the inputs. A row for each choice: rows in and out, fullest cell, skew degree, replication and network
    factor, seconds, rows a second, and the share of time left when the same rows are only routed taken off (the local share).
    """
    rows = []
    for choice in choices:
        plan = compile_statement(spark, text, tables(spark), row_ids, choice)
        if plan is None:
            raise ValueError("not a selection or aggregation over inner joins of distinct tables")
        cells = plan.cube.cells if plan.cube else 0
        s = cube_session(spark, cells) if cells else spark
        plan = compile_statement(s, text, tables(s), row_ids, choice)
        start = time.perf_counter()
        made = plan.run().count()
        seconds = time.perf_counter() - start
        n_in = int(sum(plan.sizes.values()))
        measured = (None,) * 5
        if plan.cube:
            start = time.perf_counter()
            for r in plan.graph.relations:
                placed(plan.graph, plan.cube, r.name, cells).write.format("noop").mode("overwrite").save()
            moved = time.perf_counter() - start
            load = metrics.load_summary(routed_counts(plan.graph, plan.cube), max(n_in, 1)).first()
            routed = int(load.routed or 0)
            measured = (int(load.max_load or 0), float(load.skew_degree or 1.0), round(metrics.replication_factor(routed, n_in), 4), round(metrics.network_factor([(routed, made)], n_in, made), 4), round(max(0.0, 1 - moved / seconds), 4))
        rows.append((choice.scheme, choice.local, cells, n_in, made, *measured, round(seconds, 4), round(n_in / seconds, 1), plan.explain()))
    return spark.createDataFrame(rows, "scheme string, local string, cells int, rows_in long, rows_out long, max_load long, skew_degree double, replication double, network_factor double, local_share double, seconds double, rows_per_second double, plan string")

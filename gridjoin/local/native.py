"""Joins inside cells with Spark's own join operators."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridjoin.query import JoinGraph, gap_of
from gridjoin.routing import placed
from gridjoin.schemes import Cube


def _in_strips(graph: JoinGraph, done: list[str], new: str, left: DataFrame, right: DataFrame) -> tuple[DataFrame, DataFrame, bool]:
    """Both sides with a strip as wide as a band over whole numbers that joins them, so that a cell need not compare all its pairs: a
    row of the band's left column is copied to the two or three strips that its partners can lie in."""
    for text, names in graph.theta:
        gap = gap_of(text)
        if new not in names or not set(names) <= {*done, new} or not gap or gap.low is None or gap.high is None or gap.low > gap.high:
            continue
        if {gap.left, gap.right} <= set(right.columns) or not {gap.left, gap.right} & set(right.columns) or not {gap.left, gap.right} <= set(graph.owner):
            continue
        types = dict(left.dtypes) | dict(right.dtypes)
        if not {types[gap.left], types[gap.right]} <= {"tinyint", "smallint", "int", "bigint"}:
            continue
        width = max(1, gap.high - gap.low)
        at = lambda c, n=0: F.expr(f"(cast(`{c}` as bigint) + {n}) div {width}")
        spread, single = F.explode(F.sequence(at(gap.left, gap.low), at(gap.left, gap.high))), at(gap.right)
        mine, other = (single, spread) if gap.right in right.columns else (spread, single)
        return left.withColumn("__strip_l", other), right.withColumn("__strip_r", mine), True
    return left, right, False


def cube_join(graph: JoinGraph, cube: Cube, hint: str = "merge", keep_cell: bool = False) -> DataFrame:
    """The join of all relations, each shuffled once: cells meet by their code, and intermediate results never move.

    Needs inputs read through session.cube_session(spark, cube.cells). Bag semantics, inner joins.
    """
    order = graph.order()
    first = order[0]
    out = placed(graph, cube, first, cube.cells)
    for i, name in enumerate(order[1:], 1):
        out, right, strips = _in_strips(graph, order[:i], name, out, placed(graph, cube, name, cube.cells))
        right = right.hint(hint)
        on = F.col(f"cell_{first}") == F.col(f"cell_{name}")
        if strips:
            on = on & (F.col("__strip_l") == F.col("__strip_r"))
        for condition in graph.conditions(order[:i], name):
            on = on & condition
        out = out.join(right, on).drop(f"cell_{name}", "__strip_l", "__strip_r")
    return out.withColumnRenamed(f"cell_{first}", "cell_code") if keep_cell else out.drop(f"cell_{first}")


def pipeline_join(graph: JoinGraph, hint: str | None = None) -> DataFrame:
    """Baseline: two-way joins one after the other, each shuffling what came before."""
    order = graph.order()
    out = graph.relation(order[0]).df
    for i, name in enumerate(order[1:], 1):
        on = F.lit(True)
        for condition in graph.conditions(order[:i], name):
            on = on & condition
        right = graph.relation(name).df
        out = out.join(right.hint(hint) if hint else right, on)
    return out


def _matched(graph: JoinGraph, cube: Cube, rel: str, how: str) -> DataFrame:
    """Whether a row occurs in some result depends on its join columns only (on all columns, if another predicate or a filter within the relation may read them),
    so rows are decided by these values, after all cells: no cell sees all partners of a copied row."""
    df = graph.whole.get(rel, graph.relation(rel).df)
    columns = df.columns if rel in graph.touched_by_theta() or rel in graph.whole else sorted({m[rel] for m in graph.classes.values() if rel in m}) or df.columns
    found = cube_join(graph, cube).select(*columns).distinct().toDF(*(f"__{c}" for c in columns))
    on = F.lit(True)
    for c in columns:
        on = on & F.col(c).eqNullSafe(F.col(f"__{c}"))
    return df.join(found, on, how)


def semi_join(graph: JoinGraph, cube: Cube, rel: str) -> DataFrame:
    """Rows of one relation that occur in some result, as often as the relation holds them."""
    return _matched(graph, cube, rel, "left_semi")


def anti_join(graph: JoinGraph, cube: Cube, rel: str) -> DataFrame:
    """Rows of one relation that occur in no result."""
    return _matched(graph, cube, rel, "left_anti")


def left_join(graph: JoinGraph, cube: Cube, rel: str) -> DataFrame:
    """The join, and the rows of one relation that occur in no result with nulls for all other columns."""
    return cube_join(graph, cube).unionByName(anti_join(graph, cube, rel), allowMissingColumns=True)


def delta_plan(graph: JoinGraph, deltas: dict[str, DataFrame], old: dict[str, DataFrame], new: dict[str, DataFrame]) -> DataFrame:
    """Change of the join when each relation changes by its delta (a column _m of +1 or -1 in every input).

    Relation i's delta meets the new state of relations before it and the old state of those after it, so a result made of
    several rows of one batch is produced once.
    """
    names, parts = [r.name for r in graph.relations], []
    for i, name in enumerate(names):
        if name not in deltas:
            continue
        inputs = {n: (new if j < i else old)[n] for j, n in enumerate(names) if j != i} | {name: deltas[name]}
        order = [name]
        while len(order) < len(names):
            order.append(next((n for n in names if n not in order and graph.neighbours(n) & set(order)), next(n for n in names if n not in order)))
        out = inputs[name].withColumnRenamed("_m", "_m0")
        for k, other in enumerate(order[1:], 1):
            on = F.lit(True)
            for condition in graph.conditions(order[:k], other):
                on = on & condition
            out = out.join(inputs[other].withColumnRenamed("_m", f"_m{k}"), on)
        product = F.col("_m0")
        for k in range(1, len(order)):
            product = product * F.col(f"_m{k}")
        columns = [c for r in graph.relations for c in r.df.columns if c != "_m"]
        parts.append(out.select(*columns, product.alias("_m")))
    total = parts[0]
    for part in parts[1:]:
        total = total.unionByName(part)
    return total

"""Rows to cells: coordinates, copies, and one shuffle that puts each cell in a partition of its own."""

from __future__ import annotations

from functools import lru_cache

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridjoin.functions import coordinate, coordinate_sql
from gridjoin.query import JoinGraph
from gridjoin.schemes import Cube


@lru_cache
def murmur_codes(p: int) -> tuple[int, ...]:
    """For each cell a number that Spark's hash partitioner puts into the partition of that cell."""
    mask = 0xFFFFFFFF

    def hashed(value: int) -> int:  # Murmur3 of one 32-bit integer, seed 42
        k = value * 0xCC9E2D51 & mask
        k = (k << 15 | k >> 17) & mask
        h = 42 ^ (k * 0x1B873593 & mask)
        h = (h << 13 | h >> 19) & mask
        h = (h * 5 + 0xE6546B64) & mask
        h ^= 4
        for shift, factor in ((16, 0x85EBCA6B), (13, 0xC2B2AE35)):
            h = (h ^ h >> shift) * factor & mask
        h ^= h >> 16
        return h - (1 << 32) if h >> 31 else h

    out: dict[int, int] = {}
    value = 0
    while len(out) < p:
        out.setdefault(hashed(value) % p, value)
        value += 1
    return tuple(out[i] for i in range(p))


def base_cell(graph: JoinGraph, cube: Cube, rel: str) -> Column:
    """The first cell that a row of the relation goes to; the others lie at the relation's offsets from it. Random coordinates come
    from the row's identity, never from a random number, so a task that runs again places its rows as before."""
    base: Column = F.lit(0)
    for i in cube.owners[rel]:
        axis, stride = cube.axes[i], cube.strides()[i]
        if axis.size > 1:
            key = graph.classes[axis.name][rel] if axis.kind == "hash" else graph.relation(rel).row_id
            base = base + coordinate(F.col(key), axis.size, i) * stride
    return base


def cells_of(graph: JoinGraph, cube: Cube, rel: str) -> Column:
    """All cells that a row of the relation goes to."""
    base, offsets = base_cell(graph, cube, rel), cube.offsets(rel)
    return F.array(base) if len(offsets) == 1 else F.transform(F.array(*(F.lit(o) for o in offsets)), lambda o: o + base)


def joinable(graph: JoinGraph, rel: str) -> DataFrame:
    """The relation without rows whose join key is null: they cannot match."""
    df = graph.relation(rel).df
    keys = [m[rel] for m in graph.classes.values() if rel in m]
    return df.where(" AND ".join(f"{k} IS NOT NULL" for k in keys)) if keys else df


def fan_out(graph: JoinGraph, cube: Cube, rel: str) -> DataFrame:
    """The relation's rows with a column cell, a row for each copy."""
    return joinable(graph, rel).withColumn("cell", F.explode(cells_of(graph, cube, rel)))


def placed(graph: JoinGraph, cube: Cube, rel: str, p: int) -> DataFrame:
    """fan_out() with one partition for each cell; the column is called cell_<relation> and holds the cell's code."""
    codes = F.array(*(F.lit(c) for c in murmur_codes(p)))
    out = fan_out(graph, cube, rel).withColumn(f"cell_{rel}", F.element_at(codes, F.col("cell") + 1)).drop("cell")
    return out.repartition(p, f"cell_{rel}")


def routed_counts(graph: JoinGraph, cube: Cube) -> DataFrame:
    """cell, rel, n: rows that each cell receives. Rows are counted by their first cell and only the counts are copied."""
    first, offsets = None, None
    for r in graph.relations:
        part = joinable(graph, r.name).select(F.lit(r.name).alias("rel"), base_cell(graph, cube, r.name).alias("base"))
        first = part if first is None else first.unionByName(part)
        own = F.array(*(F.lit(o) for o in cube.offsets(r.name)))
        offsets = F.when(F.col("rel") == r.name, own) if offsets is None else offsets.when(F.col("rel") == r.name, own)
    counted = first.groupBy("rel", "base").agg(F.count("*").alias("n"))
    placed = counted.select(F.explode(F.transform(offsets, lambda o: o + F.col("base"))).alias("cell"), "rel", "n")
    return placed.groupBy("cell", "rel").agg(F.sum("n").alias("n"))


def routed_sql(graph: JoinGraph, cube: Cube) -> str:
    """SQL for routed_counts() over tables of the relations' names."""
    out = []
    for r in graph.relations:
        base = " + ".join(["0"] + [f"{coordinate_sql(graph.classes[cube.axes[i].name][r.name] if cube.axes[i].kind == 'hash' else r.row_id, cube.axes[i].size, i)} * {cube.strides()[i]}" for i in cube.owners[r.name] if cube.axes[i].size > 1])
        offsets = ", ".join(map(str, cube.offsets(r.name)))
        out.append(f"SELECT CAST({base} + o AS INTEGER) AS cell, '{r.name}' AS rel, count(*) AS n FROM {r.name}, (SELECT unnest([{offsets}]) AS o) GROUP BY 1")
    return " UNION ALL ".join(out)

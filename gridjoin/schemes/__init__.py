"""Partitioning schemes as cubes of cells: hash axes for join keys, random axes for relations."""

from __future__ import annotations

from dataclasses import dataclass
from itertools import product
from math import prod

from gridjoin.query import JoinGraph, UnsupportedJoin
from gridjoin.sizing import best_dims, copies, load, routed


@dataclass(frozen=True)
class Axis:
    kind: str  # "hash" on a key class, "random" on one relation
    name: str
    size: int = 1


@dataclass(frozen=True)
class Cube:
    """Axes with sizes, and the axes each relation owns; other axes it is copied along.

    Every coordinate of a result is fixed by an owner, and owners of a hash axis agree on it, so exactly one cell sees all
    parts of a result, whatever the predicates are.
    """

    scheme: str
    axes: tuple[Axis, ...]
    owners: dict[str, tuple[int, ...]]
    sizes: dict[str, float]

    @property
    def dims(self) -> tuple[int, ...]:
        return tuple(a.size for a in self.axes)

    @property
    def cells(self) -> int:
        return prod(self.dims)

    def strides(self) -> tuple[int, ...]:
        return tuple(prod(self.dims[i + 1 :]) for i in range(len(self.axes)))

    def offsets(self, rel: str) -> list[int]:
        """Cells to add to a row's own coordinates: one for each copy."""
        free = [(s, d) for i, (s, d) in enumerate(zip(self.strides(), self.dims)) if i not in self.owners[rel]]
        return sorted(sum(s * j for (s, _), j in zip(free, at)) for at in product(*(range(d) for _, d in free)))

    def copies(self, rel: str) -> int:
        return copies(self.dims, self.owners, rel)

    def predicted_load(self, shares: dict | None = None) -> float:
        return load(self.dims, self.owners, self.sizes, shares)

    def predicted_replication(self) -> float:
        return routed(self.dims, self.owners, self.sizes) / max(sum(self.sizes.values()), 1)

    def explain(self) -> str:
        axes = " x ".join(f"{a.kind}({a.name})={a.size}" for a in self.axes) or "one cell"
        hashed = {a.name for a in self.axes if a.kind == "hash" and a.size > 1}
        random = {a.name for a in self.axes if a.kind == "random" and a.size > 1}
        rows = [f"{self.scheme}: {axes}, {self.cells} cells, load {self.predicted_load():.1f}, replication {self.predicted_replication():.3f}"]
        rows += [f"  {r}: own {[self.axes[a].name for a in own] or 'none (broadcast)'}, {self.copies(r)} copies" for r, own in self.owners.items()]
        if hashed and random:
            rows.append(f"  relations hashed on {sorted(hashed)} form one side of a one-bucket join with {sorted(random)} on the other")
        return "\n".join(rows)


def _cube(scheme: str, graph: JoinGraph, sizes: dict[str, float], p: int, axes: list[tuple[str, str, set[str]]], shares: dict | None = None) -> Cube:
    owners = {r.name: tuple(i for i, (_, _, own) in enumerate(axes) if r.name in own) for r in graph.relations}
    dims = best_dims(owners, sizes, p, shares)
    return Cube(scheme, tuple(Axis(k, n, d) for (k, n, _), d in zip(axes, dims)), owners, dict(sizes))


class HashCube:
    """One axis for each join key; equality predicates only."""

    @staticmethod
    def plan(graph: JoinGraph, sizes: dict[str, float], p: int, shares: dict | None = None) -> Cube:
        if graph.theta:
            raise UnsupportedJoin("the hash cube takes equality predicates only")
        return _cube("hash", graph, sizes, p, [("hash", k, set(m)) for k, m in graph.classes.items()], shares)


class RandomCube:
    """One axis for each relation; any predicate, blind to skew."""

    @staticmethod
    def plan(graph: JoinGraph, sizes: dict[str, float], p: int) -> Cube:
        return _cube("random", graph, sizes, p, [("random", r.name, {r.name}) for r in graph.relations])


class MixedCube:
    """Hash axes for keys free of skew, random axes for relations that a skewed key or another predicate touches.

    skew_free names key classes (by any of their columns).
    """

    @staticmethod
    def plan(graph: JoinGraph, sizes: dict[str, float], p: int, skew_free: set[str]) -> Cube:
        good = {k: m for k, m in graph.classes.items() if skew_free & {k, *m.values()}}
        rough = {r for k, m in graph.classes.items() if k not in good for r in m} | graph.touched_by_theta()
        axes = [("hash", k, set(m)) for k, m in good.items()] + [("random", r.name, {r.name}) for r in graph.relations if r.name in rough]
        if not axes:
            axes = [("random", r.name, {r.name}) for r in graph.relations]
        return _cube("mixed", graph, sizes, p, axes)


class HashPartition:
    """Two relations, one key class: the hash cube of two relations."""

    @staticmethod
    def plan(graph: JoinGraph, sizes: dict[str, float], p: int) -> Cube:
        if len(graph.relations) != 2 or len(graph.classes) != 1:
            raise UnsupportedJoin("two relations with one key class")
        return HashCube.plan(graph, sizes, p)


class OneBucket:
    """Two relations, any predicate: the random cube of two relations."""

    @staticmethod
    def plan(graph: JoinGraph, sizes: dict[str, float], p: int) -> Cube:
        if len(graph.relations) != 2:
            raise UnsupportedJoin("two relations")
        return RandomCube.plan(graph, sizes, p)


def choose_scheme(graph: JoinGraph, sizes: dict[str, float], p: int, skew_free: set[str], temporal_skew: bool = False) -> Cube:
    """Random placement when arrival order is skewed, else the cheapest scheme that the verdicts allow."""
    if temporal_skew:
        return RandomCube.plan(graph, sizes, p)
    every = {k for k in graph.classes}
    verdict = {k for k, m in graph.classes.items() if skew_free & {k, *m.values()}}
    if verdict == every and not graph.theta:
        return HashCube.plan(graph, sizes, p)
    return MixedCube.plan(graph, sizes, p, skew_free)

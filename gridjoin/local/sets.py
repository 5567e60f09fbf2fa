"""Online local joins that take a set of arrivals at a time: the same stored relations and views as local.online, as Arrow tables."""

from __future__ import annotations

from itertools import combinations

import pyarrow as pa

from gridjoin.local.online import LocalGraph


class SetJoin:
    """Equality joins of connected relations. on_set() joins all new rows of one relation with what is stored of the others: rows of
    one relation never meet each other, so results are those of row by row arrival.

    Tables name rows by number: a column k<class> for each key class and n<relation> for each relation.
    """

    def __init__(self, graph: LocalGraph, local: str):
        self.graph, self.views = graph, local == "views"
        names = sorted(graph.relations)
        sizes = range(1, len(names)) if self.views else (1,)
        self.nodes = [n for size in sizes for n in map(frozenset, combinations(names, size)) if len(graph.components(n)) == 1]
        self.stored: dict[frozenset, list[pa.Table]] = {n: [] for n in self.nodes}
        self.grown: list[tuple[frozenset, pa.Table]] = []  # what the last sets added

    def _meet(self, out: pa.Table, part: frozenset) -> pa.Table | None:
        if not self.stored[part]:
            return None
        other = pa.concat_tables(self.stored[part])
        keys = [c for c in out.column_names if c in other.column_names]
        return out.join(other, keys, join_type="inner", use_threads=False)

    def _extend(self, rel: str, out: pa.Table, rest: frozenset) -> pa.Table | None:
        met, left = {rel}, set(rest)
        while left:
            if self.views:
                part = self.graph.components(frozenset(left))[0]
            else:
                part = frozenset([next(r for r in sorted(left) if self.graph.adjacent(r) & met)])
            out = self._meet(out, part)
            if out is None or not out.num_rows:
                return None
            met, left = met | part, left - part
        return out.select(sorted(out.column_names))  # the same columns in the same order, whichever relation grew

    def on_set(self, rel: str, new: pa.Table) -> pa.Table | None:
        """Results that the new rows complete; they are stored."""
        every = frozenset(self.graph.relations)
        out = self._extend(rel, new, every - {rel})
        for node in self.nodes:
            if rel in node and (grown := self._extend(rel, new, node - {rel})) is not None:
                self.stored[node].append(grown)
                self.grown.append((node, grown))
        return out

"""Online local joins of one cell: a row comes, meets what is stored, is stored. Plain Python, one instance for each cell."""

from __future__ import annotations

import bisect
from collections import defaultdict
from collections.abc import Callable, Iterator
from itertools import combinations, product

Row = tuple
Theta = Callable[[dict[str, Row]], bool]


class LocalGraph:
    """relations: attribute names of each; classes: for each join key the position of its attribute in each relation.

    theta: predicates (relations, test); gaps: pairs of attributes whose difference is bounded, which ordered indexes can use.
    Rows that differ in two attributes of one key class belong to no result (same).
    """

    def __init__(self, relations: dict[str, list[str]], equi: list[tuple[str, str]], theta: list[tuple[tuple[str, ...], Theta]] = (), gaps: list = ()):
        self.relations, self.theta, self.gaps = relations, list(theta), []
        at = {a: (r, i) for r, attrs in relations.items() for i, a in enumerate(attrs)}
        groups: list[set[str]] = []
        for a, b in equi:
            hit = [g for g in groups if a in g or b in g]
            groups = [g for g in groups if g not in hit] + [{a, b}.union(*hit)]
        self.classes, self.same = [], []
        for g in groups:
            members: dict[str, int] = {}
            for a in sorted(g):
                r, i = at[a]
                if members.setdefault(r, i) != i:
                    self.same.append((r, members[r], i))
            if len(members) > 1:
                self.classes.append(members)
        for gap in gaps:
            (lr, li), (rr, ri) = at[gap.left], at[gap.right]
            test = lambda c, gap=gap, lr=lr, li=li, rr=rr, ri=ri: gap.holds(c[lr][li], c[rr][ri])
            self.theta.append(((lr, rr) if lr != rr else (lr,), test))
            if lr != rr:
                self.gaps.append((gap, lr, li, rr, ri))

    def possible(self, rel: str, row: Row) -> bool:
        """Whether the row can be part of a result."""
        return all(row[i] == row[j] and row[i] is not None for r, i, j in self.same if r == rel) and all(test({rel: row}) for names, test in self.theta if set(names) == {rel})

    def adjacent(self, rel: str) -> set[str]:
        near = {o for c in self.classes if rel in c for o in c} | {o for names, _ in self.theta if rel in names for o in names}
        return near - {rel}

    def components(self, rels: frozenset) -> list[frozenset]:
        left, out = set(rels), []
        while left:
            part, grow = set(), {min(left)}
            while grow:
                part |= grow
                grow = {o for r in grow for o in self.adjacent(r)} & left - part
            out.append(frozenset(part))
            left -= part
        return sorted(out, key=sorted)

    def key(self, rel: str, row: Row, other: frozenset) -> tuple:
        """Values of the keys that rel shares with a set of relations."""
        return tuple(row[c[rel]] for c in self.classes if rel in c and any(o in c for o in other))

    def key_of(self, combo: dict[str, Row], rel: str) -> tuple:
        """The same values taken from the other side."""
        return tuple(next(combo[o][c[o]] for o in sorted(combo) if o in c) for c in self.classes if rel in c and any(o in c for o in combo))

    def fits(self, combo: dict[str, Row], new: str) -> bool:
        """Whether predicates that involve `new` hold for the relations present."""
        for c in self.classes:
            if new in c and any(combo[o][c[o]] != combo[new][c[new]] or combo[o][c[o]] is None for o in combo if o in c):
                return False
        return all(test({n: combo[n] for n in names}) for names, test in self.theta if new in names and set(names) <= set(combo))


class NestedLoopLocalJoin:
    """Stores rows and compares with all of them."""

    def __init__(self, graph: LocalGraph):
        self.graph, self.probes = graph, 0
        self.rows: dict[str, dict[Row, int]] = {r: defaultdict(int) for r in graph.relations}

    def _candidates(self, rel: str, combo: dict[str, Row]) -> Iterator[tuple[Row, int]]:
        yield from self.rows[rel].items()

    def on_delta(self, rel: str, row: Row, m: int = 1) -> list[tuple[dict[str, Row], int]]:
        if not self.graph.possible(rel, row):
            return []
        order = [rel]
        while len(order) < len(self.graph.relations):
            rest = [r for r in self.graph.relations if r not in order]
            order.append(next((r for r in rest if self.graph.adjacent(r) & set(order)), rest[0]))
        found = [({rel: row}, m)]
        for other in order[1:]:
            grown = []
            for combo, n in found:
                for candidate, k in self._candidates(other, combo):
                    self.probes += 1
                    if k and self.graph.fits(new := {**combo, other: candidate}, other):
                        grown.append((new, n * k))
            found = grown
        self._store(rel, row, m)
        return found

    def _store(self, rel: str, row: Row, m: int) -> None:
        self.rows[rel][row] += m
        if not self.rows[rel][row]:
            del self.rows[rel][row]


class SortedIndex:
    """Rows in order of one value, for inequality and band predicates."""

    def __init__(self):
        self.keys: list = []
        self.rows: list = []

    def add(self, key, row) -> None:
        at = bisect.bisect_right(self.keys, key)
        self.keys.insert(at, key)
        self.rows.insert(at, row)

    def remove(self, key, row) -> None:
        at = bisect.bisect_left(self.keys, key)
        while self.rows[at] != row:
            at += 1
        del self.keys[at], self.rows[at]

    def between(self, low, high) -> list:
        """Rows from low to high; None leaves an end open."""
        return self.rows[0 if low is None else bisect.bisect_left(self.keys, low) : len(self.keys) if high is None else bisect.bisect_right(self.keys, high)]


class IndexedLocalJoin(NestedLoopLocalJoin):
    """A hash index for each relation and key, an ordered one for each bounded difference; nothing but base rows is stored."""

    def __init__(self, graph: LocalGraph):
        super().__init__(graph)
        self.index: dict[tuple[str, int], dict] = {(r, i): defaultdict(dict) for i, c in enumerate(graph.classes) for r in c}
        # (relation, its attribute, the other relation and attribute) -> rows in order of the attribute
        self.ordered = {(g, r): SortedIndex() for g, (_, lr, _, rr, _) in enumerate(graph.gaps) for r in (lr, rr)}

    def _candidates(self, rel, combo):
        for i, c in enumerate(self.graph.classes):
            if rel in c and (o := next((o for o in combo if o in c), None)):
                yield from list(self.index[rel, i].get(combo[o][c[o]], {}).items())
                return
        for g, (gap, lr, li, rr, ri) in enumerate(self.graph.gaps):
            if rel == rr and lr in combo or rel == lr and rr in combo:
                value = combo[lr][li] if rel == rr else combo[rr][ri]
                if value is None:
                    return
                shift = lambda n: None if n is None else value + n if n else value
                low, high = (shift(gap.low), shift(gap.high)) if rel == rr else (shift(gap.high and -gap.high), shift(gap.low and -gap.low))
                for row in dict.fromkeys(self.ordered[g, rel].between(low, high)):
                    yield row, self.rows[rel][row]
                return
        yield from list(self.rows[rel].items())

    def _store(self, rel, row, m):
        before = self.rows[rel].get(row, 0)
        super()._store(rel, row, m)
        n = self.rows[rel].get(row, 0)
        for i, c in enumerate(self.graph.classes):
            if rel in c:
                bucket = self.index[rel, i][row[c[rel]]]
                if n:
                    bucket[row] = n
                else:
                    bucket.pop(row, None)
        for g, (_, lr, li, rr, ri) in enumerate(self.graph.gaps):
            for r, i in {(lr, li), (rr, ri)}:
                if r == rel and row[i] is not None and bool(before) != bool(n):
                    (self.ordered[g, rel].add if n else self.ordered[g, rel].remove)(row[i], row)


class ViewTreeLocalJoin:
    """Keeps every connected proper sub-join, so that a row meets the rest of the query in one probe per part.

    keep: attributes that views retain; with the join attributes only, rows fold into multiplicities and the join becomes a
    count (or, over kept group columns, a grouped count). Deletions are rows of negative multiplicity. keep_all also keeps, for
    stored(), the plain list of every view that no row probes.
    """

    def __init__(self, graph: LocalGraph, keep: set[str] | None = None, keep_all: bool = True):
        self.graph, self.probes = graph, 0
        names = sorted(graph.relations)
        self.nodes = [n for size in range(1, len(names)) for n in map(frozenset, combinations(names, size)) if len(graph.components(n)) == 1]
        self.views: dict[tuple[frozenset, str], dict] = {(n, r): defaultdict(lambda: defaultdict(int)) for n in self.nodes for r in names if r not in n and graph.adjacent(r) & n}
        probed = {part for r in names for node in [frozenset(names), *self.nodes] if r in node for part in graph.components(node - {r}) if (part, r) not in self.views}
        self.bare: dict[frozenset, dict] = {n: defaultdict(int) for n in self.nodes if n in probed or keep_all}
        self.readers = {n: [(r, self.views[m, r]) for m, r in self.views if m == n] for n in self.nodes}
        self.keep = keep

    def _project(self, rel: str, row: Row) -> Row:
        return row if self.keep is None else tuple(v if a in self.keep else None for a, v in zip(self.graph.relations[rel], row))

    def _extend(self, rel: str, row: Row, rest: frozenset) -> list[tuple[dict[str, Row], int]]:
        parts = []
        for part in self.graph.components(rest):
            self.probes += 1
            if (part, rel) in self.views:
                stored = self.views[part, rel].get(self.graph.key(rel, row, part), {})
            else:
                stored = self.bare[part]
            parts.append([(dict(combo), n) for combo, n in stored.items()])
        out = []
        for pick in product(*parts):
            combo, n = {rel: row}, 1
            for c, k in pick:
                combo |= c
                n *= k
            if self.graph.fits(combo, rel):
                out.append((combo, n))
        return out

    def on_delta(self, rel: str, row: Row, m: int = 1) -> list[tuple[dict[str, Row], int]]:
        if not self.graph.possible(rel, row):
            return []
        row = self._project(rel, row)
        every = frozenset(self.graph.relations)
        out = [(combo, n * m) for combo, n in self._extend(rel, row, every - {rel})]
        for node in self.nodes:
            if rel in node:
                for combo, n in self._extend(rel, row, node - {rel}) if len(node) > 1 else [({rel: row}, 1)]:
                    self._add(node, combo, n * m)
        return out

    def _add(self, node: frozenset, combo: dict[str, Row], m: int) -> None:
        name = tuple(sorted(combo.items()))
        if node in self.bare:
            self.bare[node][name] += m
            if not self.bare[node][name]:
                del self.bare[node][name]
        for other, view in self.readers[node]:
            bucket = view[self.graph.key_of(combo, other)]
            bucket[name] += m
            if not bucket[name]:
                del bucket[name]

    def stored(self) -> int:
        return sum(map(len, self.bare.values()))


LOCALS = {"nested": NestedLoopLocalJoin, "indexed": IndexedLocalJoin, "views": ViewTreeLocalJoin}

"""Join graphs: relations, key classes from equality predicates, and other predicates."""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


class UnsupportedJoin(ValueError):
    pass


@dataclass(frozen=True)
class Relation:
    """A named input. Column names are unique over the graph; row_id names the column that tells its rows apart."""

    name: str
    df: DataFrame
    row_id: str
    size: int = 0
    unique: tuple[str, ...] = ()


#: column - column compared with a whole number, the form in which local joins can use an ordered index.
_COLUMN, _NUMBER = r"`?([A-Za-z_]\w*)`?", r"([+-]?\s*\d+)"
_SIDES = re.compile(rf"\s*{_COLUMN}\s*(<=|>=|<|>)\s*{_COLUMN}\s*(?:([+-])\s*(\d+))?\s*")
_GAP = re.compile(rf"\s*{_COLUMN}\s*-\s*{_COLUMN}\s*(<=|>=|<|>)\s*{_NUMBER}\s*")
_BETWEEN = re.compile(rf"(?i)\s*{_COLUMN}\s*-\s*{_COLUMN}\s+BETWEEN\s+{_NUMBER}\s+AND\s+{_NUMBER}\s*")


@dataclass(frozen=True)
class Gap:
    """right - left lies between low and high (None leaves a side open); a strict side excludes its bound.

    Without a difference (both bounds 0 or open) the columns need an order only, so dates and text will do.
    """

    left: str
    right: str
    low: int | None = None
    high: int | None = None
    strict: bool = False

    def holds(self, left, right) -> bool:
        if left is None or right is None:
            return False
        if self.low is not None and (right < left + self.low if self.low else right < left) or self.high is not None and (right > left + self.high if self.high else right > left):
            return False
        return not self.strict or (self.low is None or right != (left + self.low if self.low else left)) and (self.high is None or right != (left + self.high if self.high else left))


def gap_of(text: str) -> Gap | None:
    """The condition as a Gap, or None if it has another form."""
    whole = lambda v: int(v.replace(" ", ""))
    if m := _BETWEEN.fullmatch(text):
        return Gap(m[2], m[1], whole(m[3]), whole(m[4]))
    if m := _GAP.fullmatch(text):
        n, strict = whole(m[4]), m[3] in ("<", ">")
        return Gap(m[2], m[1], n, None, strict) if m[3][0] == ">" else Gap(m[2], m[1], None, n, strict)
    if m := _SIDES.fullmatch(text):
        n, strict = int((m[4] or "+") + (m[5] or "0")) if m.lastindex and m.lastindex >= 5 else 0, m[2] in ("<", ">")
        return Gap(m[3], m[1], n, None, strict) if m[2][0] == ">" else Gap(m[3], m[1], None, n, strict)
    return None


@dataclass
class JoinGraph:
    """equi: pairs of columns that are equal; theta: SQL conditions over columns of named relations.

    If an equality class holds several columns of one relation, their equality is a filter on that relation.
    """

    relations: list[Relation]
    equi: list[tuple[str, str]] = field(default_factory=list)
    theta: list[tuple[str, tuple[str, ...]]] = field(default_factory=list)

    def __post_init__(self):
        self.owner = {c: r.name for r in self.relations for c in r.df.columns}
        up: dict[str, str] = {}

        def root(c: str) -> str:
            while up.setdefault(c, c) != c:
                c = up[c]
            return c

        for a, b in self.equi:
            if a not in self.owner or b not in self.owner:
                raise UnsupportedJoin(f"unknown column in {a} = {b}")
            for c in (a, b):
                kind = dict(next(r for r in self.relations if r.name == self.owner[c]).df.dtypes)[c]
                if kind in ("double", "float"):
                    raise UnsupportedJoin(f"equality on floating-point column {c}: cast it first")
            x, y = sorted((root(a), root(b)))
            up[y] = x
        self.whole: dict[str, DataFrame] = {}  # relations that such a filter cuts, as they were
        self.classes: dict[str, dict[str, str]] = {}
        for c in sorted(up):
            members = self.classes.setdefault(root(c), {})
            first = members.setdefault(self.owner[c], c)
            if first != c:
                self.whole.setdefault(self.owner[c], self.relation(self.owner[c]).df)
                self.relations = [replace(r, df=r.df.where(F.col(first) == F.col(c))) if r.name == self.owner[c] else r for r in self.relations]
        self.classes = {k: m for k, m in self.classes.items() if len(m) > 1}

    def relation(self, name: str) -> Relation:
        return next(r for r in self.relations if r.name == name)

    def touched_by_theta(self) -> set[str]:
        return {name for _, names in self.theta for name in names}

    def neighbours(self, name: str) -> set[str]:
        near = {o for members in self.classes.values() if name in members for o in members}
        near |= {o for _, names in self.theta if name in names for o in names}
        return near - {name}

    def order(self) -> list[str]:
        """Relations so that each but the first meets an earlier one, smaller sizes first."""
        left = sorted(self.relations, key=lambda r: (-r.size, r.name))
        out = [left.pop(0).name]
        while left:
            met = [r for r in left if self.neighbours(r.name) & set(out)] or left
            nxt = min(met, key=lambda r: (r.size, r.name))
            left.remove(nxt)
            out.append(nxt.name)
        return out

    def conditions(self, done: list[str], new: str) -> list:
        """Predicates that become decidable when `new` joins the relations done."""
        out = []
        for members in self.classes.values():
            if new in members and (old := next((o for o in done if o in members), None)):
                out.append(F.col(members[old]) == F.col(members[new]))
        return out + [F.expr(text) for text, names in self.theta if new in names and set(names) <= {*done, new}]


class MultiwayQuery:
    """Functional builder: relation(), equi(), theta(), where(), then graph()."""

    def __init__(self):
        self._relations: list[Relation] = []
        self._equi: list[tuple[str, str]] = []
        self._theta: list[tuple[str, tuple[str, ...]]] = []

    def relation(self, name: str, df: DataFrame, row_id: str, unique: tuple[str, ...] = (), where: str | None = None, size: int = 0) -> MultiwayQuery:
        self._relations.append(Relation(name, df.where(where) if where else df, row_id, size, unique))
        return self

    def equi(self, left: str, right: str) -> MultiwayQuery:
        self._equi.append((left, right))
        return self

    def theta(self, condition: str, *names: str) -> MultiwayQuery:
        self._theta.append((condition, names))
        return self

    def graph(self) -> JoinGraph:
        return JoinGraph(self._relations, self._equi, self._theta)

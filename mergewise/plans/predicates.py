"""Selection predicates on integrated attributes: comparisons with constants, and disjunctions on one attribute."""

from __future__ import annotations

import operator
from dataclasses import dataclass, field
from typing import Any

from pyspark.sql import functions as F
from pyspark.sql.column import Column

_OPS = {"=": operator.eq, "<>": operator.ne, "<": operator.lt, "<=": operator.le, ">": operator.gt, ">=": operator.ge}


@dataclass(frozen=True)
class Pred:
    """attribute op constant. op: = <> < <= > >= in between always. side qualifies an attribute in a neighbourhood join."""

    attr: str
    op: str
    value: Any = None
    side: str | None = None

    def column(self, c: Column) -> Column:
        if self.op == "in":
            return c.isin(list(self.value))
        if self.op == "between":
            return c.between(*self.value)
        if self.op == "always":
            return F.lit(True)
        return _OPS[self.op](c, F.lit(self.value))

    def holds(self, v) -> bool:
        if self.op == "in":
            return v in self.value
        if self.op == "between":
            return self.value[0] <= v <= self.value[1]
        return self.op == "always" or _OPS[self.op](v, self.value)

    def __str__(self) -> str:
        return f"{self.attr} {self.op} {self.value}"


@dataclass(frozen=True)
class Or:
    """Disjunction of predicates on one attribute."""

    parts: tuple[Pred, ...]

    @property
    def attr(self) -> str:
        names = {p.attr for p in self.parts}
        if len(names) != 1:
            raise ValueError("a disjunction across attributes goes through any_of()")
        return names.pop()

    side = None

    def column(self, c: Column) -> Column:
        out = self.parts[0].column(c)
        for p in self.parts[1:]:
            out = out | p.column(c)
        return out

    def holds(self, v) -> bool:
        return any(p.holds(v) for p in self.parts)

    def __str__(self) -> str:
        return " or ".join(map(str, self.parts))


def by_attribute(preds) -> dict[str, list]:
    """Predicates of a conjunction by attribute, so that one attribute contributes one factor."""
    out: dict[str, list] = {}
    for p in preds:
        out.setdefault(p.attr, []).append(p)
    return out


def all_of(preds, c: Column) -> Column:
    out = preds[0].column(c)
    for p in preds[1:]:
        out = out & p.column(c)
    return out


@dataclass(frozen=True)
class Domain:
    """An attribute's values: an explicit list, or a numeric range (lo, hi)."""

    values: tuple | None = None
    lo: float | None = None
    hi: float | None = None

    @property
    def size(self) -> int | None:
        return len(self.values) if self.values is not None else None

    def share(self, preds) -> float:
        """Share of the domain that satisfies all predicates."""
        if self.values is not None:
            return sum(all(p.holds(v) for p in preds) for v in self.values) / max(1, len(self.values))
        if self.lo is None or self.hi is None:
            raise ValueError("an unknown value needs a registered domain")
        cuts = sorted({self.lo, self.hi, *(x for p in preds for q in (p.parts if isinstance(p, Or) else (p,)) for x in (q.value if q.op in ("in", "between") else (q.value,)) if q.op != "always" and self.lo < x < self.hi)})
        width = sum(b - a for a, b in zip(cuts, cuts[1:]) if all(p.holds((a + b) / 2) for p in preds))
        return width / (self.hi - self.lo)


@dataclass(frozen=True)
class Pairs:
    """Distances (x, y, d) of an unordered domain, in both directions; values without a distance are apart, a value is at 0 from itself."""

    distances: tuple

    @property
    def values(self) -> tuple:
        return tuple(sorted({v for x, y, _ in self.distances for v in (x, y)}))

    def distance(self, a, b) -> float:
        return 0.0 if a == b else min((d for x, y, d in self.distances if {x, y} == {a, b}), default=float("inf"))

    def near(self, bound: float) -> dict:
        """For each value the values within the bound."""
        out = {v: {v} for v in self.values}
        for x, y, d in self.distances:
            if d <= bound:
                out[x].add(y)
                out[y].add(x)
        return {v: sorted(xs) for v, xs in out.items()}


@dataclass(frozen=True)
class Path:
    """Ordered nominal domain with gaps between neighbours; distance adds up the gaps in between."""

    values: tuple
    gaps: tuple
    positions: dict = field(init=False, hash=False, compare=False, repr=False, default_factory=dict)

    def __post_init__(self):
        at = 0.0
        for i, v in enumerate(self.values):
            at += self.gaps[i - 1] if i else 0.0
            self.positions[v] = at

    @property
    def longest(self) -> float:
        return float(sum(self.gaps))

    def distance(self, a, b) -> float:
        return abs(self.positions[a] - self.positions[b])

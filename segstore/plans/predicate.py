"""Value predicates: comparisons of a column with a constant, and / or / not of them.

Every predicate can be evaluated on values (true or false), on value ranges (surely true, surely false, neither), as a
probability of uniform ranges, and can name the positions where a line makes it change.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..functions.bounds import ErrorBound


@dataclass(frozen=True)
class Range:
    lo: Column
    hi: Column
    exact: Column | None = None  # True where lo = hi is the stored value itself


class Predicate:
    def __and__(self, other):
        return And(self, other)

    def __or__(self, other):
        return Or(self, other)

    def __invert__(self):
        return Not(self)


@dataclass(frozen=True)
class Cmp(Predicate):
    col: str
    op: str
    const: float

    def __post_init__(self):
        if self.op not in (">", ">=", "<", "<=", "="):
            raise ValueError(f"no such comparison: {self.op}")

    def columns(self) -> list[str]:
        return [self.col]

    def atoms(self) -> list[Cmp]:
        return [self]

    def value(self, get: Callable[[str], Column]) -> Column:
        v, c = get(self.col), F.lit(float(self.const))
        return {">": v > c, ">=": v >= c, "<": v < c, "<=": v <= c, "=": v == c}[self.op]

    def sure(self, get: Callable[[str], Range]) -> tuple[Column, Column]:
        r, c = get(self.col), F.lit(float(self.const))
        if self.op == "=":
            return (r.lo == c) & (r.hi == c), (c < r.lo) | (c > r.hi)
        return {">": (r.lo > c, r.hi <= c), ">=": (r.lo >= c, r.hi < c), "<": (r.hi < c, r.lo >= c), "<=": (r.hi <= c, r.lo > c)}[self.op]

    def chance(self, get: Callable[[str], Range]) -> Column:
        yes, no = self.sure(get)
        r, c = get(self.col), F.lit(float(self.const))
        share = (r.hi - c) / (r.hi - r.lo) if self.op in (">", ">=") else (c - r.lo) / (r.hi - r.lo) if self.op in ("<", "<=") else F.lit(0.0)
        return F.when(yes, 1.0).when(no, 0.0).otherwise(share)


@dataclass(frozen=True)
class And(Predicate):
    a: Predicate
    b: Predicate

    def columns(self):
        return list(dict.fromkeys(self.a.columns() + self.b.columns()))

    def atoms(self):
        return self.a.atoms() + self.b.atoms()

    def value(self, get):
        return self.a.value(get) & self.b.value(get)

    def sure(self, get):
        (x, nx), (y, ny) = self.a.sure(get), self.b.sure(get)
        return x & y, nx | ny

    def conjuncts(self) -> list[Predicate]:
        out = []
        for p in (self.a, self.b):
            out += p.conjuncts() if isinstance(p, And) else [p]
        return out

    def chance(self, get):
        """Comparisons of one column are folded to an interval first; different columns are independent."""
        by: dict[str, list[Cmp]] = {}
        rest: list[Predicate] = []
        for p in self.conjuncts():
            if isinstance(p, Cmp) and p.op != "=":
                by.setdefault(p.col, []).append(p)
            else:
                rest.append(p)
        out = None
        for col, ps in by.items():
            if len(ps) == 1:
                part = ps[0].chance(get)
            else:
                r = get(col)
                low, high = r.lo, r.hi
                yes, no = F.lit(True), F.lit(False)
                for p in ps:
                    y, n = p.sure(get)
                    yes, no = yes & y, no | n
                    if p.op in (">", ">="):
                        low = F.greatest(low, F.lit(float(p.const)))
                    else:
                        high = F.least(high, F.lit(float(p.const)))
                part = F.when(yes, 1.0).when(no, 0.0).otherwise(F.greatest(F.lit(0.0), (high - low) / (r.hi - r.lo)))
            out = part if out is None else out * part
        for p in rest:
            out = p.chance(get) if out is None else out * p.chance(get)
        return out


@dataclass(frozen=True)
class Or(Predicate):
    a: Predicate
    b: Predicate

    columns, atoms = And.columns, And.atoms

    def value(self, get):
        return self.a.value(get) | self.b.value(get)

    def sure(self, get):
        (x, nx), (y, ny) = self.a.sure(get), self.b.sure(get)
        return x | y, nx & ny

    def chance(self, get):
        return 1 - (1 - self.a.chance(get)) * (1 - self.b.chance(get))


@dataclass(frozen=True)
class Not(Predicate):
    a: Predicate

    def columns(self):
        return self.a.columns()

    def atoms(self):
        return self.a.atoms()

    def value(self, get):
        return ~self.a.value(get)

    def sure(self, get):
        x, nx = self.a.sure(get)
        return nx, x

    def chance(self, get):
        return 1 - self.a.chance(get)


def crossings(pred: Predicate, model: Callable[[str], Column], bound_of: Callable[[str], ErrorBound], s: Column, e: Column, detailed: bool, extra: tuple[str, ...] = ()) -> Column:
    """Positions inside (s, e) at which a predicate can change along the lines: four around each crossing, so that
    every piece between two of them is of one truth value whatever the rounding of the division."""
    wanted: list[tuple[str, float]] = []
    for atom in pred.atoms() if pred is not None else []:
        bound, c = bound_of(atom.col), float(atom.const)
        if not detailed:
            wanted.append((atom.col, c))
        elif bound.kind == "abs":
            wanted += [(atom.col, c - bound.eps), (atom.col, c + bound.eps)]
        else:
            wanted += [(atom.col, c * (1 + bound.eps)), (atom.col, c / (1 + bound.eps)), (atom.col, 0.0)]
    wanted += [(c, 0.0) for c in extra]
    found = []
    for col, c in dict.fromkeys(wanted):
        m = model(col)
        x = (F.lit(c) - m["a"]) / m["b"] + m["p0"].cast("double")
        ok = (m["b"] != 0) & (x > s.cast("double") - 3) & (x < e.cast("double") + 3)
        base = F.floor(F.when(ok, x))
        found.append(F.array(base - 1, base, base + 1, base + 2))
    if not found:
        return F.array().cast("array<bigint>")
    both = F.concat(*found) if len(found) > 1 else found[0]
    return F.filter(both, lambda x: x.isNotNull() & (x > s) & (x < e))

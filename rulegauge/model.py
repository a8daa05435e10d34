"""Rules: X -> Y with a tableau of patterns over the attributes of both sides.

An attribute is a column or ``"expression AS name"``.  A pattern gives some
attributes a cell; attributes without one are wildcards.  Cells on X restrict
the rows a pattern applies to, cells on Y assert what those rows must show.
"""

from __future__ import annotations

import json
import re
from dataclasses import dataclass, field
from typing import Any as Value

from pyspark.sql import Column
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Cell:
    """One condition on a value; ``test`` is two-valued (null gives false)."""

    def test(self, c: Column) -> Column:
        return F.coalesce(self.raw(c), F.lit(False))

    def raw(self, c: Column) -> Column:
        raise NotImplementedError

    def parts(self) -> tuple[str, list]:
        """Operator name and values, for the relation and JSON forms."""
        raise NotImplementedError


@dataclass(frozen=True)
class Any(Cell):
    """Wildcard: every value, null included."""

    def test(self, c):
        return F.lit(True)

    def parts(self):
        return "any", []


@dataclass(frozen=True)
class Const(Cell):
    value: Value

    def raw(self, c):
        return c == F.lit(self.value)

    def parts(self):
        return "=", [self.value]


@dataclass(frozen=True)
class OneOf(Cell):
    values: tuple

    def raw(self, c):
        return c.isin(*self.values)

    def parts(self):
        return "in", list(self.values)


@dataclass(frozen=True)
class NotIn(Cell):
    values: tuple

    def raw(self, c):
        return ~c.isin(*self.values)

    def parts(self):
        return "not in", list(self.values)


@dataclass(frozen=True)
class Cmp(Cell):
    op: str
    value: Value

    def raw(self, c):
        v = F.lit(self.value)
        return {"<": c < v, "<=": c <= v, ">": c > v, ">=": c >= v, "<>": c != v}[self.op]

    def parts(self):
        return self.op, [self.value]


@dataclass(frozen=True)
class Between(Cell):
    low: Value
    high: Value

    def raw(self, c):
        return c.between(F.lit(self.low), F.lit(self.high))

    def parts(self):
        return "between", [self.low, self.high]


@dataclass(frozen=True)
class Like(Cell):
    pattern: str

    def raw(self, c):
        return c.like(self.pattern)

    def parts(self):
        return "like", [self.pattern]


@dataclass(frozen=True)
class IsNull(Cell):
    def raw(self, c):
        return c.isNull()

    def parts(self):
        return "is null", []


ANY = Any()


def cell(op: str, values: list) -> Cell:
    """Inverse of ``Cell.parts``."""
    if op in ("<", "<=", ">", ">=", "<>"):
        return Cmp(op, values[0])
    return {
        "any": lambda: ANY, "=": lambda: Const(values[0]), "in": lambda: OneOf(tuple(values)), "not in": lambda: NotIn(tuple(values)),
        "between": lambda: Between(*values), "like": lambda: Like(values[0]), "is null": lambda: IsNull(),
    }[op]()


class Pattern(dict):
    """Attribute name -> cell; plain values stand for constants, lists for ``OneOf``."""

    def __init__(self, cells: dict | None = None, **more):
        super().__init__()
        for k, v in {**(cells or {}), **more}.items():
            v = v if isinstance(v, Cell) else OneOf(tuple(v)) if isinstance(v, (list, tuple, set)) else Const(v)
            if not isinstance(v, Any):
                self[k] = v

    def test(self, names: list[str], at, raw: bool = False) -> Column | None:
        """Conjunction of the cells of ``names``; None if there is none.

        ``raw`` leaves nulls as they come out: enough for a filter, and a form
        that readers of files understand.
        """
        out = None
        for n in names:
            if n in self:
                t = self[n].raw(at(n)) if raw else self[n].test(at(n))
                out = t if out is None else out & t
        return out


def _name(attribute: str) -> str:
    return re.split(r"\s+AS\s+", attribute, flags=re.I)[-1].strip()


@dataclass
class Rule:
    lhs: list[str]
    rhs: list[str]
    tableau: list[Pattern] = field(default_factory=lambda: [Pattern()])
    name: str = "rule"

    def __post_init__(self):
        self.lhs, self.rhs = list(self.lhs), list(self.rhs)
        self.tableau = [p if isinstance(p, Pattern) else Pattern(p) for p in (self.tableau or [Pattern()])]
        known = {*self.x, *self.y}
        if len(known) != len(self.lhs) + len(self.rhs):
            raise ValueError("an attribute occurs twice")
        if unknown := {k for p in self.tableau for k in p} - known:
            raise ValueError(f"the tableau names attributes outside the rule: {sorted(unknown)}")

    @classmethod
    def fd(cls, lhs: list[str], rhs: list[str], name: str = "rule") -> Rule:
        """A plain dependency: one pattern of wildcards."""
        return cls(lhs, rhs, [Pattern()], name)

    @classmethod
    def parse(cls, text: str, name: str = "rule") -> Rule:
        """``"type='A', name -> price=50, tax"``: attributes with optional constants."""
        sides, cells = [], {}
        for side in text.split("->"):
            names = []
            for part in side.split(","):
                n, _, v = (s.strip() for s in part.partition("="))
                names.append(n)
                if v:
                    cells[n] = json.loads(v.replace("'", '"'))
            sides.append(names)
        if len(sides) != 2:
            raise ValueError("a rule has one arrow")
        return cls(sides[0], sides[1], [Pattern(cells)], name)

    @property
    def x(self) -> list[str]:
        return [_name(a) for a in self.lhs]

    @property
    def y(self) -> list[str]:
        return [_name(a) for a in self.rhs]

    @property
    def assertion_free(self) -> bool:
        return not any(k in self.y for p in self.tableau for k in p)

    @property
    def unconditional(self) -> bool:
        """Some pattern's antecedent is all wildcards, so every row is in scope."""
        return any(not any(k in self.x for k in p) for p in self.tableau)

    def validate(self, schema) -> None:
        """Maps cannot be grouped by; names without an expression must exist."""
        fields = {f.name: f.dataType.simpleString() for f in schema.fields}
        for a in (*self.lhs, *self.rhs):
            if _name(a) == a and re.fullmatch(r"\w+", a):
                if a not in fields:
                    raise ValueError(f"no attribute {a}")
                if fields[a].startswith("map"):
                    raise ValueError(f"{a} is a map: group by array_sort(map_entries({a})) instead")

    def to_json(self) -> str:
        return json.dumps({"name": self.name, "lhs": self.lhs, "rhs": self.rhs, "tableau": [{k: list(c.parts()) for k, c in p.items()} for p in self.tableau]})

    @classmethod
    def from_json(cls, text: str) -> Rule:
        d = json.loads(text)
        return cls(d["lhs"], d["rhs"], [Pattern({k: cell(*c) for k, c in p.items()}) for p in d["tableau"]], d["name"])

"""Tableaux as Boolean columns and as relations."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import Const, OneOf, Pattern, Rule, cell


def plain(name: str) -> Column:
    return F.col(name)


def packed(rule: Rule):
    """Resolver of attributes inside the structs ``x`` and ``y``."""
    x = set(rule.x)
    return lambda name: F.col("x" if name in x else "y")[name]


def simplify(patterns: list[Pattern], names: list[str]) -> list[Pattern] | None:
    """Fewer patterns with the same union over ``names``; None if some pattern matches everything.

    Patterns that differ in one attribute's constants only become one disjunction.
    """
    kept: list[Pattern] = []
    for p in patterns:
        p = Pattern({k: v for k, v in p.items() if k in names})
        if not p:
            return None
        if p not in kept:
            kept.append(p)
    for name in names:
        groups: dict = {}
        for p in kept:
            rest = tuple(sorted((k, v) for k, v in p.items() if k != name)) if all(isinstance(v, (Const, OneOf)) for v in p.values()) and name in p else None
            try:
                groups.setdefault(rest if rest is not None else id(p), []).append(p)
            except TypeError:
                groups.setdefault(id(p), []).append(p)
        merged = []
        for ps in groups.values():
            if len(ps) == 1:
                merged += ps
                continue
            values: list = []
            for p in ps:
                c = p[name]
                values += [v for v in ([c.value] if isinstance(c, Const) else c.values) if v not in values]
            merged.append(Pattern({**ps[0], name: OneOf(tuple(values))}))
        kept = merged
    return kept


def scope(rule: Rule, at=plain, raw: bool = False) -> Column:
    """True for rows whose antecedent some pattern matches; ``raw``: null instead of false is possible."""
    patterns = simplify(rule.tableau, rule.x)
    if patterns is None:
        return F.lit(True)
    return reduce(lambda a, b: a | b, [p.test(rule.x, at, raw) for p in patterns])


def matches(rule: Rule, at=plain) -> Column:
    """True for rows that match some pattern on both sides."""
    tests = [p.test(rule.x + rule.y, at) for p in rule.tableau]
    return F.lit(True) if any(t is None for t in tests) else reduce(lambda a, b: a | b, tests)


def admissible(rule: Rule, at=plain) -> Column:
    """True where every pattern that applies has its assertion met."""
    out = F.lit(True)
    for p in rule.tableau:
        asserted = p.test(rule.y, at)
        if asserted is not None:
            applies = p.test(rule.x, at)
            out = out & (asserted if applies is None else ~applies | asserted)
    return out


def to_relation(spark: SparkSession, rule: Rule) -> DataFrame:
    """pattern_id, attr, op, vals: one row per cell, wildcards left out."""
    rows = [(i, k, c.parts()[0], [str(v) for v in c.parts()[1]]) for i, p in enumerate(rule.tableau) for k, c in p.items()]
    return spark.createDataFrame(rows, "pattern_id int, attr string, op string, vals array<string>")


def from_relation(rows: DataFrame, lhs: list[str], rhs: list[str], n_patterns: int | None = None, name: str = "rule") -> Rule:
    """Rule from the relation form (a bounded table); values are compared as strings are cast by Spark."""
    found: dict[int, dict] = {}
    for r in rows.collect():
        found.setdefault(r["pattern_id"], {})[r["attr"]] = cell(r["op"], list(r["vals"]))
    n = n_patterns or (max(found, default=-1) + 1)
    return Rule(lhs, rhs, [Pattern(found.get(i, {})) for i in range(n)], name)


def pattern_columns(rule: Rule, at=plain) -> Column:
    """Ids of the patterns whose antecedent matches the row."""
    tests = [(i, p.test(rule.x, at)) for i, p in enumerate(rule.tableau)]
    return F.array_compact(F.array(*[F.when(t if t is not None else F.lit(True), F.lit(i)) for i, t in tests]))

"""Rules in SQL: text for exact evaluation, and table functions."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from ..model import Between, Cell, Cmp, Const, IsNull, Like, NotIn, OneOf, Rule


def literal(v) -> str:
    return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v).lower() if isinstance(v, bool) else str(v)


def condition(name: str, c: Cell) -> str:
    op, vals = c.parts()
    if isinstance(c, Const):
        raw = f"{name} = {literal(vals[0])}"
    elif isinstance(c, (OneOf, NotIn)):
        raw = f"{name} {op} ({', '.join(map(literal, vals))})"
    elif isinstance(c, Cmp):
        raw = f"{name} {op} {literal(vals[0])}"
    elif isinstance(c, Between):
        raw = f"{name} between {literal(vals[0])} and {literal(vals[1])}"
    elif isinstance(c, Like):
        raw = f"{name} like {literal(vals[0])}"
    elif isinstance(c, IsNull):
        raw = f"{name} is null"
    else:
        return "true"
    return f"coalesce({raw}, false)"


def _all(names, pattern) -> str:
    return " and ".join(condition(n, pattern[n]) for n in names if n in pattern) or "true"


def scope_sql(rule: Rule) -> str:
    return " or ".join(f"({_all(rule.x, p)})" for p in rule.tableau)


def admissible_sql(rule: Rule) -> str:
    return " and ".join(f"(not ({_all(rule.x, p)}) or ({_all(rule.y, p)}))" for p in rule.tableau)


def exact_sql(source: str, rule: Rule) -> str:
    """n, scope_rows, groups, keepers, confidence of the rule on a table expression."""
    x, y = ", ".join(rule.x), ", ".join(rule.y)
    return f"""
with rel as ({source}),
scoped as (select {", ".join([*rule.lhs, *rule.rhs])} from rel),
t as (select {x}, {y}, count(*) as n from scoped s where {scope_sql(rule)} group by {x}, {y}),
g as (select {x}, sum(n) as n_x, coalesce(max(case when {admissible_sql(rule)} then n end), 0) as kept from t group by {x})
select cast((select count(*) from rel) as bigint) as n, cast(coalesce(sum(n_x), 0) as bigint) as scope_rows, count(*) as groups,
       cast(coalesce(sum(kept), 0) as bigint) as keepers, round(cast(sum(kept) as double) / cast(sum(n_x) as double), 6) as confidence
from g"""


def confidence(spark: SparkSession, source: str, rule: Rule):
    """The same by Spark SQL."""
    return spark.sql(exact_sql(source, rule))


@udtf(returnType="n_x bigint, kept bigint")
class GroupConfidence:
    """Per partition of TABLE(...) PARTITION BY x: its rows, and those of its most frequent ``y``."""

    def __init__(self):
        self.n, self.counts = 0, {}

    def eval(self, row):
        self.n += 1
        y = str(row["y"])
        self.counts[y] = self.counts.get(y, 0) + 1

    def terminate(self):
        if self.n:
            yield self.n, max(self.counts.values())


def register(spark: SparkSession) -> None:
    """group_confidence(TABLE(t) PARTITION BY x) for tables with columns x and y."""
    spark.udtf.register("group_confidence", GroupConfidence)

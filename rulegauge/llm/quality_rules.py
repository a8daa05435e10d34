"""Learned decision lists for document quality, all in DataFrame expressions.

``statistics`` turns a text into counts with built-in functions only.
``learn`` covers the labelled rejects sequentially: each rule is a conjunction
of threshold conditions grown greedily on one part of the labelled statistics
(first-order information gain), pruned on the other part ((p - n) / (p + n)),
and kept if its precision there is high enough; covered rows leave and the next
rule follows.  ``DecisionList.verdict`` emits the rules as one ordered
conditional expression, so scoring is a projection inside the scan.

Labelled rows: at most ``LABELLED`` (expected), those with the least hashes of
their ids; only their statistics, a dozen numbers a row, reach the driver.

Defined cases: null and empty texts have zero counts and fail the base rules;
a label that is null, or whose document is missing, is not used; repeated
labelled rows count as often as they occur; without both kinds of labels the
list is empty and keeps everything that passes the base rules; texts of any
length are counted whole; of equally good conditions (ties) the first in the
order of features and thresholds is taken; an empty table gives an empty result;
extra columns are kept by ``keep_good`` and replaced by ``decide`` where they
have the name of a statistic or of the verdict.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import GAP, fold, fraction_below, let, table, words

#: Bound on the labelled rows that rules are learned from.
LABELLED = 20_000
WINDOW = 5
MIN_WORDS = 10
MAX_REPEAT_PERCENT = 20
SYMBOLS = "[#*$%&|<>]"


def repeated_words(w: Column, size: int = WINDOW) -> Column:
    """How many words stand in a window of ``size`` words that occurs twice or more.

    Windows are hashed, sorted once with their positions, and equal neighbours
    mark the repeated ones: n log n in the length of the text.
    """
    none = F.lit(0).cast("long")

    def covered(at: Column) -> Column:  # sorted starts of repeated windows
        n = F.size(at)
        return F.when(n == 0, none).otherwise(
            F.lit(size).cast("long") + F.aggregate(F.sequence(F.lit(1), n), none, lambda a, i: a + F.when(i < n, F.least(F.lit(size), F.get(at, i) - F.get(at, i - 1))).otherwise(F.lit(0)))
        )

    def marked(z: Column) -> Column:
        same = lambda s, k: F.coalesce(F.get(z, k)["h"] == s["h"], F.lit(False))
        return F.array_sort(F.transform(F.filter(z, lambda s, k: same(s, k - 1) | same(s, k + 1)), lambda s: s["i"]))

    def counted(h: Column) -> Column:
        pairs = F.array_sort(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        return F.when(F.size(F.array_distinct(h)) == F.size(h), none).otherwise(let(pairs, lambda z: let(marked(z), covered)))

    def windows(a: Column) -> Column:
        return F.transform(F.sequence(F.lit(0), F.size(a) - size), lambda i: F.xxhash64(*[F.get(a, i + k) for k in range(size)]))

    return let(w, lambda a: F.when(F.size(a) < size, none).otherwise(let(windows(a), counted)))


def repeated_lines(text: Column) -> Column:
    """Lines with a word that equal an earlier line."""
    lines = F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    return let(lines, lambda a: F.size(a) - F.size(F.array_distinct(a))).cast("long")


#: Names of the shares that rules put thresholds on.
FEATURES = ("n_words", "word_length", "symbol_share", "line_repeats", "word_repeats", "upper_share", "letter_share", "distinct_share")


def feature(name: str) -> Column:
    """A share from the columns of ``statistics``."""
    per_word, per_char = F.greatest("n_words", F.lit(1)), F.greatest("word_chars", F.lit(1))
    return {
        "n_words": lambda: F.col("n_words").cast("double"),
        "word_length": lambda: F.col("word_chars") / per_word,
        "symbol_share": lambda: F.col("n_symbols") / per_char,
        "line_repeats": lambda: F.col("n_dup_lines") / per_word,
        "word_repeats": lambda: F.col("n_repeat_words") / per_word,
        "upper_share": lambda: F.col("n_upper") / per_char,
        "letter_share": lambda: F.col("n_letters") / per_char,
        "distinct_share": lambda: F.col("n_distinct") / F.sqrt(per_word),
    }[name]()


def statistics(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with the counts of its texts; columns of the same names are replaced."""
    t = F.coalesce(F.col("__t"), F.lit(""))
    gone = lambda pattern: F.length(t) - F.length(F.regexp_replace(t, pattern, ""))
    w = F.col("__w")
    return (
        docs.withColumn("__t", F.col(text).cast("string"))
        .withColumn("__w", words(F.col("__t")))
        .withColumns({
            "n_words": F.size(w).cast("long"),
            "word_chars": F.length(F.regexp_replace(t, GAP, "")).cast("long"),
            "n_symbols": gone(SYMBOLS).cast("long"),
            "n_dup_lines": repeated_lines(t),
            "n_repeat_words": repeated_words(w),
            "n_upper": gone(r"\p{Lu}+").cast("long"),
            "n_letters": gone(r"\p{L}+").cast("long"),
            "n_distinct": F.size(F.array_distinct(w)).cast("long"),
        })
        .drop("__t", "__w")
    )


def base_failed() -> Column:
    return (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEAT_PERCENT * F.col("n_words"))


@dataclass(frozen=True)
class Condition:
    feature: str
    above: bool
    cut: float

    def holds(self, row: dict) -> bool:
        return row[self.feature] > self.cut if self.above else row[self.feature] <= self.cut

    def column(self) -> Column:
        f = feature(self.feature)
        return f > self.cut if self.above else f <= self.cut


@dataclass
class DecisionList:
    """Ordered rules; the first that holds rejects with its precision, else the row stays."""

    rules: list[tuple[list[Condition], float]] = field(default_factory=list)

    def score(self) -> Column:
        """Learned chance that a document is a reject."""
        out = None
        for conditions, precision in self.rules:
            hit = conditions[0].column()
            for c in conditions[1:]:
                hit = hit & c.column()
            out = (F if out is None else out).when(hit, F.lit(precision))
        return F.lit(0.0) if out is None else out.otherwise(F.lit(0.0))

    def fired(self) -> Column:
        """Number of the rule that holds first, from 1; 0 for none."""
        out = None
        for k, (conditions, _) in enumerate(self.rules):
            hit = conditions[0].column()
            for c in conditions[1:]:
                hit = hit & c.column()
            out = (F if out is None else out).when(hit, F.lit(k + 1))
        return F.lit(0) if out is None else out.otherwise(F.lit(0))

    def verdict(self) -> Column:
        """True for rows to keep."""
        return self.score() == 0.0


def _counts(rows: list[dict]) -> tuple[int, int]:
    p = sum(r["reject"] for r in rows)
    return p, len(rows) - p


def _grow(rows: list[dict], cuts: dict[str, list[float]], most: int) -> list[Condition]:
    rule: list[Condition] = []
    while len(rule) < most:
        p, n = _counts(rows)
        if not p or not n:
            break
        here, best = math.log2(p / (p + n)), (1e-9, None)
        for name, at in cuts.items():
            ordered = sorted((r[name], r["reject"]) for r in rows)
            k = low_p = low_n = 0
            for cut in at:
                while k < len(ordered) and ordered[k][0] <= cut:
                    low_p, low_n, k = low_p + ordered[k][1], low_n + 1 - ordered[k][1], k + 1
                for above, a, b in ((False, low_p, low_n), (True, p - low_p, n - low_n)):
                    if a and (gain := a * (math.log2(a / (a + b)) - here)) > best[0]:
                        best = (gain, Condition(name, above, cut))
        if best[1] is None:
            break
        rule.append(best[1])
        rows = [r for r in rows if best[1].holds(r)]
    return rule


def _prune(rule: list[Condition], rows: list[dict]) -> tuple[list[Condition], float, int]:
    """The prefix of ``rule`` that is best on ``rows``, its precision there, and the rejects it covers."""
    best: tuple[float, int, float, int] | None = None
    for k in range(1, len(rule) + 1):
        rows = [r for r in rows if rule[k - 1].holds(r)]
        p, n = _counts(rows)
        worth = (p - n) / (p + n) if rows else -1.0
        if best is None or worth > best[0]:
            best = (worth, k, (p + 1) / (p + n + 2), p)
    return (rule[: best[1]], best[2], best[3]) if best else ([], 0.0, 0)


def learn(rows: list[dict], bins: int = 64, most_rules: int = 12, most_conditions: int = 4, least: float = 0.8) -> DecisionList:
    """Sequential covering over labelled statistics; each row has FEATURES, ``reject`` (0 or 1) and ``prune``."""
    grow, prune = [r for r in rows if not r["prune"]], [r for r in rows if r["prune"]]
    cuts = {}
    for name in FEATURES:
        values = sorted({r[name] for r in grow})
        step = max(1, len(values) // bins)
        cuts[name] = [(a + b) / 2 for a, b in list(zip(values, values[1:]))[::step]]
    found = DecisionList()
    while len(found.rules) < most_rules:
        rule = _grow(grow, cuts, most_conditions)
        if not rule:
            break
        rule, precision, covered = _prune(rule, prune)
        if precision < least or covered < 2:
            break
        found.rules.append((rule, precision))
        left = lambda r: not all(c.holds(r) for c in rule)  # noqa: B023, E731
        grow, prune = [r for r in grow if left(r)], [r for r in prune if left(r)]
    return found


def labelled_statistics(docs: DataFrame, labels: DataFrame, bound: int = LABELLED) -> list[dict]:
    """Statistics of about ``bound`` labelled documents at most that pass the base rules."""
    known = labels.filter(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).select(F.col("doc_id").alias("__id"), (F.col("quality") == 0).cast("int").alias("reject"))
    n = known.count()
    some = known.filter(fraction_below(F.col("__id"), bound / max(n, 1)))
    picked = docs.select("doc_id", "text").join(F.broadcast(some) if n <= 50 * bound else some, F.col("doc_id") == F.col("__id"))
    prune = F.coalesce(fold(F.col("__id"), 3) == 0, F.lit(False)).alias("prune")
    # a filter on the statistics would be evaluated below the join, on every document
    rows = statistics(picked).select(*[feature(k).alias(k) for k in FEATURES], "reject", prune, base_failed().alias("failed"))
    return [r.asDict() for r in rows.collect() if not r["failed"]]


def fit(docs: DataFrame, labels: DataFrame, **how) -> DecisionList:
    return learn(labelled_statistics(docs, labels), **how)


def decide(docs: DataFrame, rules: DecisionList) -> DataFrame:
    """``docs`` with its statistics, base_failed, rule (that fired) and kept."""
    out = statistics(docs).withColumn("base_failed", base_failed())
    return out.withColumn("rule", rules.fired()).withColumn("kept", ~F.col("base_failed") & rules.verdict())


def keep_good(docs: DataFrame, rules: DecisionList) -> DataFrame:
    """Rows of ``docs`` that pass, with their own columns."""
    inner = docs.select(F.struct("*").alias("__row"), F.col("text").alias("text"))
    return decide(inner, rules).filter("kept").select("__row.*")


def op1(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    rules = fit(docs, table(spark, sf_dir, "labels"))
    return decide(docs, rules).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "rule")

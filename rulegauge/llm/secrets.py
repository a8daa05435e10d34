"""Secret scan: fixed patterns plus character Markov models, all native.

Patterns give the base spans (``KINDS``).  Two first-order character models,
one of random strings and one of ordinary identifiers, are trained from
labelled samples; a token of ``TOKEN`` or more characters whose log-likelihood
ratio per step exceeds ``threshold`` adds a span of kind ``markov`` unless it
touches a base span.  Labelled samples: random strings are the digests of
counters in three alphabets (hexadecimal, base 64, upper-case letters and
digits), identifiers are the words of about ``LABELLED`` documents outside base
spans.  The transition table (65 x 65 numbers) becomes an array literal, so
scoring stays inside the scan.

Positions.  Spark has no position-giving match function; splitting a text by a
pattern and extracting the pattern's matches cut it at the same places, and the
running sums of the lengths of both give every start and end in code points.

Defined cases: null text counts as empty and has no span; texts of any length,
with any number of matches, are scanned whole, in time that grows little faster
than both; matches of different kinds may start together (ties) and are listed in
the order of the kinds; repeated rows give repeated results; an empty table gives
an empty result; a corpus without identifiers leaves the smoothed uniform model;
``find`` keeps extra columns, whatever their names, and names its own ``__base``
and ``__spans``.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import fraction_below, let, table

# The patterns that base spans follow.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]+"
#: kind -> pattern, group that is measured, fewest characters of it
KINDS = {"assign": (ASSIGN, 2, 12), "access": (ACCESS, 0, 18), "hex": (HEX, 0, 16)}
#: Same spans as ACCESS and HEX without their many short matches: a match is a
#: whole run of its class, so one that is too short hides no longer one.
_FAST = {"access": r"AKIA[A-Z0-9]{14,}", "hex": r"[0-9a-f]{16,}"}
TOKEN = 16
_TOKEN = r"[A-Za-z0-9+/_=-]{16,}"
ALPHABET = "abcdefghijklmnopqrstuvwxyzABCDEFGHIJKLMNOPQRSTUVWXYZ0123456789+/_=-"
LABELLED = 2_000
#: Entries whose running sums are made together.
RUN = 512
THRESHOLD = 0.5


def _starts(steps: Column) -> Column:
    """Running sums of ``steps`` before each entry, in time that grows little faster than their number.

    An aggregate that appends to an array copies it each time, so the array is
    cut into runs of ``RUN`` entries: sums of whole runs first, then sums inside
    each run.
    """
    grow = lambda of, first: F.aggregate(
        of, F.struct(first.alias("at"), F.array().cast("array<int>").alias("out")), lambda a, n: F.struct((a["at"] + n).alias("at"), F.concat(a["out"], F.array(a["at"])).alias("out")), lambda a: a["out"]
    )
    runs = F.transform(F.sequence(F.lit(0), F.floor((F.size(steps) - 1) / RUN).cast("int")), lambda k: F.slice(steps, k * RUN + 1, F.lit(RUN)))
    return let(runs, lambda r: let(grow(F.transform(r, lambda x: F.aggregate(x, F.lit(0), lambda a, n: a + n)), F.lit(0)), lambda first: F.flatten(F.zip_with(r, first, grow))))


def spans(text: Column, pattern: str, kind: str, keep=None) -> Column:
    """Array of (start, rank, kind, end, found) of all matches that ``keep`` accepts."""
    parts, found = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    rank = [*KINDS, "markov"].index(kind)

    def build(p: Column, m: Column) -> Column:
        # a match starts after all parts up to its own and all matches before it
        steps = F.zip_with(F.slice(p, 1, F.size(m)), m, lambda x, y: F.struct(F.length(x).alias("gap"), F.length(y).alias("size"), y.alias("found")))
        named = lambda s, at: let(
            at + s["gap"], lambda b: F.struct(b.alias("start"), F.lit(rank).alias("rank"), F.lit(kind).alias("kind"), (b + s["size"]).alias("end"), s["found"].alias("found"))
        )
        return let(steps, lambda s: F.zip_with(s, _starts(F.transform(s, lambda x: x["gap"] + x["size"])), named))

    none = F.array().cast("array<struct<start:int,rank:int,kind:string,end:int,found:string>>")
    out = F.when(text.rlike(pattern), let(parts, lambda p: let(found, lambda m: build(p, m)))).otherwise(none)
    return F.filter(out, keep) if keep else out


def _long_enough(pattern: str, group: int, least: int):
    return lambda s: F.length(F.regexp_extract(s["found"], pattern, group)) >= least


def base_spans(text: Column) -> Column:
    """All base spans of ``text``, kind by kind."""
    out = []
    for kind, (pattern, group, least) in KINDS.items():
        fast = _FAST.get(kind)
        out.append(spans(text, fast or pattern, kind, None if fast else _long_enough(pattern, group, least)))
    return F.concat(*out)


def _pairs(token: Column) -> Column:
    """Indexes of the token's transitions; characters outside the alphabet share one place."""
    n = len(ALPHABET) + 1
    place = F.transform(F.slice(F.split(token, ""), F.lit(1), F.length(token)), lambda c: F.instr(F.lit(ALPHABET), c))
    two = lambda p: F.zip_with(F.slice(p, F.lit(1), F.size(p) - 1), F.slice(p, F.lit(2), F.size(p) - 1), lambda a, b: a * n + b)
    return F.when(F.length(token) > 1, let(place, two)).otherwise(F.array().cast("array<int>"))


def random_strings(spark: SparkSession, n: int = 3_000) -> DataFrame:
    """token: labelled random strings, the same on every run."""
    raw = F.unhex(F.sha2(F.col("id").cast("string"), 256))
    hexed, b64 = F.sha1(F.col("id").cast("string")), F.regexp_replace(F.base64(raw), "=", "")
    return spark.range(n).select(F.when(F.col("id") % 3 == 0, hexed).when(F.col("id") % 3 == 1, b64).otherwise(F.concat(F.upper(F.conv(F.substring(hexed, 1, 12), 16, 36)), F.upper(F.conv(F.substring(hexed, 13, 12), 16, 36)))).alias("token"))


def ordinary_tokens(docs: DataFrame, bound: int = LABELLED) -> DataFrame:
    """token: words of about ``bound`` documents, outside base spans."""
    n = max(docs.count(), 1)
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    some = docs.filter(fraction_below(F.col("doc_id"), bound / n)).select(text.alias("text"))
    for pattern in [KINDS["assign"][0], *_FAST.values()]:
        some = some.withColumn("text", F.regexp_replace("text", pattern, " "))
    return some.select(F.explode(F.split("text", r"[^A-Za-z0-9+/_=-]+")).alias("token")).filter(F.length("token") >= 4)


class MarkovPair:
    """Two transition tables, as their log ratio."""

    def __init__(self, random: dict[int, int], ordinary: dict[int, int], smooth: float = 0.5):
        n = len(ALPHABET) + 1
        self.ratio: list[float] = []
        for a in range(n):
            totals = [sum(c.get(a * n + b, 0) for b in range(n)) + smooth * n for c in (random, ordinary)]
            for b in range(n):
                p, q = ((c.get(a * n + b, 0) + smooth) / t for c, t in zip((random, ordinary), totals))
                self.ratio.append(round(math.log(p / q), 6))

    def score(self, token: Column) -> Column:
        """Mean log-likelihood ratio per transition: above 0 looks random."""
        ratio = F.lit(self.ratio)
        total = F.aggregate(_pairs(token), F.lit(0.0), lambda a, i: a + F.get(ratio, i))
        return total / F.greatest(F.length(token) - 1, F.lit(1))


def fit(docs: DataFrame, bound: int = LABELLED) -> MarkovPair:
    def counts(tokens: DataFrame) -> dict[int, int]:
        rows = tokens.select(F.explode(_pairs(F.col("token"))).alias("pair")).groupBy("pair").count().collect()
        return {r["pair"]: r["count"] for r in rows}

    return MarkovPair(counts(random_strings(docs.sparkSession)), counts(ordinary_tokens(docs, bound)))


def _apart(base: Column, more: Column, good) -> Column:
    """Spans of ``more`` that ``good`` accepts and that touch none of ``base``.

    Spans of one kind do not overlap, so the last one that starts before a span
    ends is the only one that can reach into it; binary search finds it.
    """

    def touched(s: Column, kind: Column) -> Column:
        step = lambda lo, n: F.when((lo + n <= F.size(kind)) & (F.get(kind, lo + n - 1)["start"] < s["end"]), lo + n).otherwise(lo)
        before = F.aggregate(F.array(*[F.lit(1 << k) for k in range(27, -1, -1)]), F.lit(0), step)  # a text has fewer than 2**28 spans
        return F.coalesce(F.get(kind, before - 1)["end"] > s["start"], F.lit(False))

    of_kind = lambda k: F.filter(base, lambda b: b["kind"] == k)
    kinds = F.array(*[of_kind(k) for k in KINDS])
    real = F.filter(kinds, lambda k: F.size(k) > 0)
    return let(real, lambda ks: F.filter(more, lambda s: ~F.exists(ks, lambda k: touched(s, k)) & good(s)))


def find(docs: DataFrame, models: MarkovPair, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` with ``__base`` and ``__spans``: base spans, and all spans, each in order."""
    text = F.coalesce(F.col("text").cast("string"), F.lit(""))
    more = spans(F.col("__text"), _TOKEN, "markov")
    out = docs.withColumn("__text", text).withColumn("__base", F.array_sort(base_spans(F.col("__text"))))
    out = out.withColumn("__more", _apart(F.col("__base"), more, lambda s: models.score(s["found"]) > threshold))
    return out.withColumn("__spans", F.array_sort(F.concat("__base", "__more"))).drop("__text", "__more")


def written(found: Column) -> Column:
    return F.array_join(F.transform(found, lambda s: F.concat_ws(":", s["kind"], s["start"], s["end"])), ",")


def keep_clean(docs: DataFrame, models: MarkovPair, **how) -> DataFrame:
    """Rows of ``docs`` without any span, with their own columns."""
    inner = docs.select(F.struct("*").alias("__row"), F.col("text").alias("text"))
    return find(inner, models, **how).filter(F.size("__spans") == 0).select("__row.*")


def op8(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    found = find(docs, fit(docs))
    n = lambda kind: F.size(F.filter("__base", lambda s: s["kind"] == kind)).cast("long").alias(f"n_{kind}")
    return found.select("doc_id", *[n(k) for k in KINDS], F.sha2(written(F.col("__base")), 256).alias("base_sha256"), written(F.col("__spans")).alias("spans"))

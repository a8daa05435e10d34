"""Quality selection by importance resampling over hashed n-grams.

Two generative bag-of-n-gram models share ``BUCKETS`` hashed buckets of words
and word pairs: one of the target (documents labelled good), one of the raw
corpus (every document).  A document's importance weight is the likelihood
ratio of the two models, so its log is the sum, over its n-grams, of the log
ratio of the bucket probabilities; adding Gumbel noise made from a hash of the
document's id and keeping the k largest sums samples k documents without
replacement in proportion to their weights.

The k-th largest key is found by counting: histograms of the key column narrow
the interval that holds it until few rows are left, so no task sorts or holds
the table, and the corpus model counts all documents.

Defined cases: null and empty texts have no n-gram and weight 0; labels with
null quality or id are not used; rows with a null id share one noise value;
rows equal in key and id are kept or left together only as far as k allows by
id order (ties at the threshold go to smaller ids; repeated rows of one id stay
together); without a good label all weights are 0; a text of any length is
weighed whole; an empty table gives an empty result; extra columns are ignored,
whatever their names.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import fraction_below, stash, table
from .hashed_words import Numbering, hashed

BUCKETS = 1 << 16
SHARE = 0.5
#: Bound on the labelled documents that the target model is counted on.
TARGET = 20_000
#: Most words that a task remembers.
MEMO = 1 << 18
_BINS = 4096


class _Grams:
    """Buckets of a text's words and word pairs."""

    def __init__(self):
        self.seen, self.at = Numbering(), np.zeros(0, np.uint64)

    def of(self, text: str | None) -> np.ndarray:
        if len(self.seen) > MEMO:
            self.__init__()
        found = text.lower().split() if text else []
        ids = self.seen.of(found)
        if new := self.seen.taken():
            self.at = np.append(self.at, hashed(new))
        h = self.at[ids] if len(ids) else np.zeros(0, np.uint64)
        with np.errstate(over="ignore"):
            pairs = (h[:-1] * np.uint64(0x9E3779B97F4A7C15) + h[1:]) >> np.uint64(20)
        return np.concatenate([h % np.uint64(BUCKETS), pairs % np.uint64(BUCKETS)]).astype(np.int64)


def bucket_counts(docs: DataFrame) -> np.ndarray:
    """Bucket counts over every text of ``docs``."""

    def run(batches):
        made, total = _Grams(), np.zeros(BUCKETS, np.int64)
        for b in batches:
            for x in b.column(0):
                total += np.bincount(made.of(x.as_py()), minlength=BUCKETS)
        at = np.flatnonzero(total)
        yield pa.record_batch([pa.array(at), pa.array(total[at])], ["bucket", "n"])

    counted = docs.select(F.col("text").cast("string")).mapInArrow(run, "bucket long, n long").groupBy("bucket").agg(F.sum("n").alias("n"))
    out = np.zeros(BUCKETS)
    for r in counted.collect():  # at most BUCKETS rows
        out[r["bucket"]] = r["n"]
    return out


def log_ratio(target: np.ndarray, raw: np.ndarray, smooth: float = 1.0) -> np.ndarray:
    p, q = ((c + smooth) / (c.sum() + smooth * len(c)) for c in (target, raw))
    return np.log(p / q) if target.sum() else np.zeros(len(raw))


def weigh(docs: DataFrame, ratio: np.ndarray) -> DataFrame:
    """doc_id, log_weight."""
    held = docs.sparkSession.sparkContext.broadcast(ratio)

    def run(batches):
        made, ratio = _Grams(), held.value
        for b in batches:
            got = [float(ratio[made.of(x.as_py())].sum()) for x in b.column(1)]
            yield pa.record_batch([b.column(0), pa.array(got, pa.float64())], ["doc_id", "log_weight"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, log_weight double")


def gumbel(doc_id: Column, seed: int) -> Column:
    """Standard Gumbel noise from a hash of the id."""
    u = (F.pmod(F.xxhash64(F.lit(seed), doc_id), F.lit(1 << 52)).cast("double") + 0.5) / float(1 << 52)
    return -F.log(-F.log(u))


def threshold(keys: DataFrame, k: int, few: int = 10_000) -> float:
    """The k-th largest of ``keys.key`` (1 <= k <= rows), by narrowing histograms."""
    low, high, n = keys.agg(F.min("key"), F.max("key"), F.count("key")).first()
    above = 0  # rows over the interval
    while n > few and high > low:
        width = (high - low) / _BINS
        at = F.least(F.lit(_BINS - 1), F.floor((F.col("key") - low) / width)).cast("int").alias("at")
        inside = keys.filter((F.col("key") >= low) & (F.col("key") <= high))
        bins = {r["at"]: (r["c"], r["lo"], r["hi"]) for r in inside.groupBy(at).agg(F.count("*").alias("c"), F.min("key").alias("lo"), F.max("key").alias("hi")).collect()}
        for b in sorted(bins, reverse=True):
            if above + bins[b][0] >= k:
                n, low, high = bins[b]
                break
            above += bins[b][0]
    if high <= low:
        return low
    rest = sorted((r["key"] for r in keys.filter((F.col("key") >= low) & (F.col("key") <= high)).select("key").collect()), reverse=True)
    return rest[k - above - 1]


def select(docs: DataFrame, labels: DataFrame, share: float = SHARE, seed: int = 1) -> DataFrame:
    """doc_id, log_weight, key, selected for every row; about ``share`` of the rows are selected."""
    good = labels.filter(F.col("doc_id").isNotNull() & (F.col("quality") == 1)).select(F.col("doc_id").alias("__id"))
    n_good = good.count()
    good = good.filter(fraction_below(F.col("__id"), TARGET / max(n_good, 1))).distinct()
    target = bucket_counts(docs.join(F.broadcast(good), F.col("doc_id") == F.col("__id"), "left_semi"))
    ratio = log_ratio(target, bucket_counts(docs))
    key = (F.col("log_weight") + gumbel(F.col("doc_id"), seed)).alias("key")
    keys = stash(weigh(docs, ratio).select("doc_id", "log_weight", key))
    n = keys.count()
    k = round(share * n)
    if not k:
        return keys.withColumn("selected", F.lit(False))
    cut = threshold(keys, k)
    over, ties = keys.agg(F.count_if(F.col("key") > cut), F.count_if(F.col("key") == cut)).first()
    chosen = F.col("key") > cut
    if over + ties <= k:
        return keys.withColumn("selected", F.col("key") >= cut)
    # rows at the threshold: hashes of ids tie only for equal ids, so these are few
    ids = keys.filter(F.col("key") == cut).groupBy("doc_id").count().orderBy("doc_id").collect()
    taken, room = [], k - over
    for r in ids:
        if room >= r["count"]:
            taken.append(r["doc_id"])
            room -= r["count"]
    return keys.withColumn("selected", chosen | ((F.col("key") == cut) & F.coalesce(F.col("doc_id").isin(taken), F.lit(False))))


def op3(spark, sf_dir: str) -> DataFrame:
    return select(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))

"""Toxicity by non-negative positive-unlabelled learning, in numpy.

Training sees confirmed toxic documents (P) and unlabelled text (U).  With the
class prior ``pi``, the risk of calling a document clean is estimated on U less
pi times its value on P, and that difference may not fall below zero: when it
does, the step follows the difference's own sign instead, which keeps a
flexible model from driving it negative (full-batch Adam steps).

The model is linear over the shares that hashed pieces of words (runs of four
to six characters of the marked word, and the word itself) have among a text's
words.  A word's contribution is thus one number, remembered by the task, and
a text's score needs the mean of its words' numbers.  The ``SELECTED`` pieces
whose mean shares differ most between P and U, by z-score, are used.

``fit`` reads about ``POSITIVES`` and ``UNLABELLED`` documents at most, those
with the least id hashes; the class prior is the toxic share among labelled
rows of the training fold unless it is given.

Defined cases: a null or empty text is scored from the bias alone; labels with
null toxic or id are not used; without a positive every score is 0; texts of any
length are scored whole; equal z-scores (ties) go to the piece of lesser number;
repeated rows repeat; an empty table gives an empty result; extra columns are
ignored, whatever their names.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .base import fold, fraction_below, stash, table, unstash
from .hashed_words import Numbering, hashed, letter_words

DIMS = 1 << 20
SELECTED = 2048
POSITIVES = 1_500
UNLABELLED = 4_500
MEMO = 300_000
TOXIC_AT = 0.7


def word_pieces(word: str) -> list[str]:
    word = f"<{word}>"
    n = len(word)
    return [word, *(word[i : i + k] for k in (4, 5, 6) if k < n for i in range(n - k + 1))]


def piece_numbers(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashed pieces of all words, and where each word's begin."""
    found = [word_pieces(w) for w in words]
    flat = hashed([p for x in found for p in x]) % np.uint64(DIMS)
    return flat.astype(np.int64), np.cumsum([0, *(len(x) for x in found)])[:-1]


@dataclass
class PieceModel:
    """Weights of the selected pieces (by number) on shares in percent, and the bias."""

    chosen: np.ndarray
    weights: np.ndarray
    bias: float


class _Scorer:
    def __init__(self, model: PieceModel):
        self.bias, self.full = model.bias, np.zeros(DIMS)
        self.full[model.chosen] = model.weights
        self.seen, self.of_word = Numbering(), np.zeros(0)

    def score(self, text: str | None) -> float:
        if len(self.seen) > MEMO:
            self.seen, self.of_word = Numbering(), np.zeros(0)
        z, found = self.bias, letter_words(text)
        ids = self.seen.of(found)
        if new := self.seen.taken():
            at, start = piece_numbers(new)
            self.of_word = np.append(self.of_word, np.add.reduceat(self.full[at], start))
        if len(ids):
            z += 100 * float(self.of_word[ids].mean())
        return float(1 / (1 + np.exp(-np.clip(z, -60, 60))))


def train(p: np.ndarray, u: np.ndarray, prior: float, steps: int = 400, rate: float = 0.05, decay: float = 1e-4, beta: float = 0.0) -> tuple[np.ndarray, float]:
    """Weights and bias of least non-negative risk (logistic loss); rows of ``p`` and ``u`` are features."""
    w, bias = np.zeros(p.shape[1] + 1), np.log(prior / (1 - prior))
    w[-1] = bias
    p, u = (np.hstack([x, np.ones((len(x), 1))]) for x in (p, u))
    m, v = np.zeros_like(w), np.zeros_like(w)
    sig = lambda z: 1 / (1 + np.exp(-np.clip(z, -60, 60)))
    for t in range(1, steps + 1):
        zp, zu = p @ w, u @ w
        # mean losses of calling U clean, less the part of it that P explains
        gap = np.logaddexp(0, zu).mean() - prior * np.logaddexp(0, zp).mean()
        toxic, clean, unknown = -prior * (1 - sig(zp)) / len(zp), prior * sig(zp) / len(zp), sig(zu) / len(zu)
        if gap >= -beta:
            g = p.T @ (toxic - clean) + u.T @ unknown
        else:  # climb back: descend on the negated difference only
            g = p.T @ clean - u.T @ unknown
        g[:-1] += decay * w[:-1]
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        w -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return w[:-1], float(w[-1])


def _shares(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of a text's pieces and their shares in percent of its words."""
    found = letter_words(text)
    if not found:
        return np.zeros(0, np.int64), np.zeros(0)
    words = Numbering()
    ids = words.of(found)
    at, start = piece_numbers(list(words))
    n = np.bincount(ids, minlength=len(words))
    counts = np.repeat(n, np.diff(np.append(start, len(at))))
    numbers, where = np.unique(at, return_inverse=True)
    return numbers, np.bincount(where, counts) * (100 / len(found))


def _sums(sample: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """(2, DIMS) sums and sums of squares of the shares; row 0 for P and 1 for U."""

    def run(batches):
        for b in batches:
            total, square = np.zeros((2, DIMS), np.float32), np.zeros((2, DIMS), np.float32)
            for positive, text in zip(b.column(0).to_pylist(), b.column(1)):
                at, share = _shares(text.as_py())
                total[1 - positive, at] += share
                square[1 - positive, at] += share * share
            for k in (0, 1):
                at = np.flatnonzero(total[k])
                yield pa.record_batch([pa.array(np.full(len(at), k), pa.int32()), pa.array(at, pa.int32()), pa.array(total[k, at].astype(float)), pa.array(square[k, at].astype(float))], ["k", "at", "s", "q"])

    rows = sample.mapInArrow(run, "k int, at int, s double, q double").groupBy("k", "at").agg(F.sum("s").alias("s"), F.sum("q").alias("q"))
    total, square = np.zeros((2, DIMS)), np.zeros((2, DIMS))
    for r in rows.filter(F.col("s") > 0).toLocalIterator():
        total[r["k"], r["at"]], square[r["k"], r["at"]] = r["s"], r["q"]
    return total, square


def fit(docs: DataFrame, labels: DataFrame, prior: float | None = None, positives: int = POSITIVES, unlabelled: int = UNLABELLED, selected: int = SELECTED) -> PieceModel:
    """Model from ``labels`` (all of them may be used) and the texts of ``docs``."""
    nothing = PieceModel(np.zeros(0, np.int64), np.zeros(0), -60.0)
    known = labels.filter(F.col("toxic").isNotNull() & F.col("doc_id").isNotNull())
    n, n_toxic = known.agg(F.count("*"), F.coalesce(F.sum((F.col("toxic") == 1).cast("long")), F.lit(0))).first()
    if not n_toxic:
        return nothing
    prior = prior if prior is not None else min(max(n_toxic / n, 1e-4), 0.9)
    n_docs = docs.count()
    toxic = known.filter("toxic = 1").select(F.col("doc_id").alias("__id")).filter(fraction_below(F.col("__id"), positives / n_toxic)).distinct()
    confirmed = F.col("__id").isNotNull()
    some = docs.join(F.broadcast(toxic), F.col("doc_id") == F.col("__id"), "left").filter(confirmed | fraction_below(F.col("doc_id"), unlabelled / max(n_docs, 1)))
    # a confirmed document may also be among the unlabelled ones, as the estimator assumes
    both = F.when(confirmed & fraction_below(F.col("doc_id"), unlabelled / max(n_docs, 1)), F.array(F.lit(True), F.lit(False))).otherwise(F.array(confirmed))
    sample = stash(some.select(F.explode(both).alias("positive"), F.col("text").cast("string").alias("text")))
    sizes = {r["positive"]: r["count"] for r in sample.groupBy("positive").count().collect()}
    n_p, n_u = sizes.get(True, 0), sizes.get(False, 0)
    if not n_p or not n_u:
        return nothing
    total, square = _sums(sample)
    mean = total / np.array([[n_p], [n_u]])
    spread = np.maximum(square / np.array([[n_p], [n_u]]) - mean**2, 0) / np.array([[n_p], [n_u]])
    z = np.abs(mean[0] - mean[1]) / np.sqrt(spread.sum(0) + 1e-6)
    chosen = np.sort(np.argsort(-z, kind="stable")[:selected])

    def run(batches):
        for b in batches:
            out = np.zeros((b.num_rows, len(chosen)), np.float32)
            for i, text in enumerate(b.column(1)):
                at, share = _shares(text.as_py())
                spot = np.searchsorted(at, chosen)
                hit = (spot < len(at)) & (at[np.minimum(spot, len(at) - 1)] == chosen) if len(at) else np.zeros(len(chosen), bool)
                out[i, hit] = share[spot[hit]]
            yield pa.record_batch([b.column(0), pa.array([r.tobytes() for r in out], pa.binary())], ["positive", "x"])

    rows: dict[bool, list] = {True: [], False: []}
    for r in sample.mapInArrow(run, "positive boolean, x binary").toLocalIterator():
        rows[r["positive"]].append(np.frombuffer(bytes(r["x"]), np.float32))
    unstash(sample)
    weights, bias = train(np.vstack(rows[True]), np.vstack(rows[False]), prior)
    return PieceModel(chosen, weights, bias)


def score(docs: DataFrame, model: PieceModel) -> DataFrame:
    """doc_id, score of every whole text."""
    held = docs.sparkSession.sparkContext.broadcast((model.chosen, model.weights, model.bias))

    def run(batches):
        made = _Scorer(PieceModel(*held.value))
        for b in batches:
            yield pa.record_batch([b.column(0), pa.array([made.score(x.as_py()) for x in b.column(1)], pa.float64())], ["doc_id", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, score double")


def op6(spark, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    train_fold = lambda c: fold(F.col(c), 3) != 1
    model = fit(docs.filter(train_fold("doc_id")), labels.filter(train_fold("doc_id")))
    held_out = F.coalesce(fold(F.col("doc_id"), 3) == 1, F.lit(False)).alias("held_out")
    return score(docs, model).select("doc_id", held_out, "score", (F.col("score") >= TOXIC_AT).cast("int").alias("predicted"))

"""Language identification by segmentation-marginalised unigram models.

The vocabulary is a public list of pieces.  Each language has a probability for
every piece; a word's probability is the sum, over all its segmentations into
pieces, of the products of their probabilities, which a forward pass computes.
The models are trained by expectation-maximisation on word counts per language:
a forward and a backward pass give each piece's expected uses.  A text's score
is the posterior of the best language under equal priors.

Words are lower-cased letter runs with a word-start mark; those longer than
``LONGEST`` letters are cut into consecutive parts (all of them count).  A
letter that no piece covers alone has the fixed probability ``FLOOR``.

Training takes about ``PER_LANGUAGE`` documents of each language, those with
the least id hashes outside the held-out fold; prediction reads the text alone.

Defined cases: a null text or one without a letter is ``und`` with score 0;
rows with null lang or id are not trained on; equal scores go to the language
that sorts first (ties); without any training row every text is ``und``; texts of
any length are scored whole; repeated rows repeat; an empty table gives an empty
result; extra columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .base import PICK, fold, picked, table
from .hashed_words import Numbering, letter_words

PER_LANGUAGE = 600
#: Most distinct words of a language whose counts train its model.
WORDS = 40_000
LONGEST = 32
FLOOR = 1e-8
ROUNDS = 4
#: Most words that a task remembers.
MEMO = 400_000
MARK = "▁"


def vocabulary(path: str | None = None) -> list[str]:
    """Pieces of letters, with or without the word-start mark, of a public vocabulary."""
    import sentencepiece

    if path is None:
        from rulegauge import _tokenizer_assets

        path = _tokenizer_assets.path("piece_bpe_32k.model")
    held = sentencepiece.SentencePieceProcessor(model_file=path)
    found = {held.id_to_piece(i) for i in range(held.get_piece_size())}
    return sorted(p for p in {x.lower() for x in found} if p.lstrip(MARK).isalpha() or p == MARK)


class Lattice:
    """Spans of words that are pieces, laid out for passes over many words at once."""

    def __init__(self, pieces: list[str]):
        self.ids = {p: i for i, p in enumerate(pieces)}
        self.n = len(pieces)  # also the number of the floor
        self.longest = max(map(len, pieces), default=1)

    def spans(self, words: list[str]):
        """For each word length: the rows with it, and piece numbers by (end, length); -1 where there is none."""
        by_length: dict[int, list[int]] = {}
        for k, w in enumerate(words):
            by_length.setdefault(len(w), []).append(k)
        get = self.ids.get
        for n, rows in by_length.items():
            most = min(n, self.longest)
            flat = []
            for k in rows:
                w = words[k]
                for end in range(1, n + 1):
                    for size in range(1, most + 1):
                        flat.append(get(w[end - size : end], -1) if size <= end else -1)
            at = np.array(flat, np.int32).reshape(len(rows), n, most)
            at[:, :, 0][at[:, :, 0] < 0] = self.n
            yield np.array(rows), at


def forward(at: np.ndarray, prob: np.ndarray) -> np.ndarray:
    """(words, length + 1, languages) of forward sums; prob: (pieces + 1, languages)."""
    n_words, n, most = at.shape
    alpha = np.zeros((n_words, n + 1, prob.shape[1]))
    alpha[:, 0] = 1
    for end in range(1, n + 1):
        for size in range(1, min(end, most) + 1):
            ids = at[:, end - 1, size - 1]
            if (has := ids >= 0).any():
                alpha[has, end] += alpha[has, end - size] * prob[ids[has]]
    return alpha


def backward(at: np.ndarray, prob: np.ndarray) -> np.ndarray:
    n_words, n, most = at.shape
    beta = np.zeros((n_words, n + 1, prob.shape[1]))
    beta[:, n] = 1
    for start in range(n - 1, -1, -1):
        for size in range(1, min(n - start, most) + 1):
            ids = at[:, start + size - 1, size - 1]
            if (has := ids >= 0).any():
                beta[has, start] += beta[has, start + size] * prob[ids[has]]
    return beta


def parts(word: str) -> list[str]:
    word = MARK + word
    return [word[i : i + LONGEST] for i in range(0, len(word), LONGEST)]


@dataclass
class UnigramModels:
    languages: list[str]
    pieces: list[str]
    prob: np.ndarray  # (pieces + 1, languages)

    def log_words(self, words: list[str]) -> np.ndarray:
        """(words, languages) of log probabilities; zeros for words without a letter."""
        out = np.zeros((len(words), len(self.languages)))
        segments, owner = [], []
        for k, w in enumerate(words):
            if letters := w if w.isalpha() else "".join(filter(str.isalpha, w)):
                for p in parts(letters):
                    segments.append(p)
                    owner.append(k)
        owner_of = np.array(owner, np.int64)
        for rows, at in self.lattice.spans(segments):
            got = np.log(np.maximum(forward(at, self.prob)[:, -1], 1e-300))
            np.add.at(out, owner_of[rows], got)
        return out

    @property
    def lattice(self) -> Lattice:
        if "_lattice" not in self.__dict__:
            self.__dict__["_lattice"] = Lattice(self.pieces)
        return self.__dict__["_lattice"]


def train(counts: dict[str, dict[str, int]], pieces: list[str], rounds: int = ROUNDS) -> UnigramModels:
    """counts: for each language, its words and how often they occur."""
    languages, columns, lattice = sorted(counts), [], Lattice(pieces)
    for lang in languages:
        segments: Counter = Counter()
        for w, n in counts[lang].items():
            for p in parts(w):
                segments[p] += n
        words = list(segments)
        weight = np.array([segments[w] for w in words], float)
        laid = list(lattice.spans(words))
        prob = np.full((lattice.n + 1, 1), 1.0 / max(lattice.n, 1))
        prob[-1] = FLOOR
        for _ in range(rounds):
            used = np.zeros(lattice.n + 1)
            for rows, at in laid:
                a, b = forward(at, prob)[:, :, 0], backward(at, prob)[:, :, 0]
                per = weight[rows] / np.maximum(a[:, -1], 1e-300)
                for end in range(1, at.shape[1] + 1):
                    for size in range(1, min(end, at.shape[2]) + 1):
                        ids = at[:, end - 1, size - 1]
                        if (has := ids >= 0).any():
                            used += np.bincount(ids[has], (a[has, end - size] * prob[ids[has], 0] * b[has, end] * per[has]), lattice.n + 1)
            prob = ((used + 0.01) / (used.sum() + 0.01 * len(used)))[:, None]
            prob[-1] = FLOOR
        columns.append(prob)
    return UnigramModels(languages, pieces, np.hstack(columns) if columns else np.zeros((lattice.n + 1, 0)))


def word_counts(docs: DataFrame) -> DataFrame:
    """lang, word, n of all rows of ``docs``."""

    def run(batches):
        for b in batches:
            seen: dict[str, Counter] = {}
            for lang, text in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                seen.setdefault(lang, Counter()).update(w for w in letter_words(text) if w.isalpha())
            rows = [(lang, w, n) for lang, c in seen.items() for w, n in c.items()]
            yield pa.record_batch([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.string(), pa.string(), pa.int64()))], ["lang", "word", "n"])

    partial = docs.select("lang", F.col("text").cast("string")).mapInArrow(run, "lang string, word string, n long")
    return partial.groupBy("lang", "word").agg(F.sum("n").alias("n"))


def fit(docs: DataFrame, per_language: int = PER_LANGUAGE, path: str | None = None) -> UnigramModels:
    """Models of all languages among ``docs``, whose rows are all for training."""
    known = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull())
    sizes = {r["lang"]: r["count"] for r in known.groupBy("lang").count().collect()}
    counts: dict[str, dict[str, int]] = {lang: {} for lang in sizes}
    if sizes:
        share = F.create_map(*[x for lang, n in sizes.items() for x in (F.lit(lang), F.lit(int(min(1.0, per_language / n) * PICK)))])
        some = known.filter(picked(F.col("doc_id")) < F.element_at(share, F.col("lang")))
        rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("n"), "word"))
        # at most WORDS rows a language: the size of the models
        for r in word_counts(some).withColumn("__k", rank).filter(F.col("__k") <= WORDS).toLocalIterator():
            counts[r["lang"]][r["word"]] = r["n"]
    return train({k: v for k, v in counts.items() if v}, vocabulary(path))


def predict(docs: DataFrame, models: UnigramModels) -> DataFrame:
    """doc_id, lang_pred, score of every whole text."""
    held = docs.sparkSession.sparkContext.broadcast((models.languages, models.pieces, models.prob))

    def run(batches):
        models = UnigramModels(*held.value)
        n_lang = len(models.languages)
        seen, table_of = Numbering(), np.zeros((0, n_lang + 1))
        for b in batches:
            if len(seen) > MEMO:
                seen, table_of = Numbering(), np.zeros((0, n_lang + 1))
            at = [seen.of(letter_words(t.as_py())) for t in b.column(1)]
            if new := seen.taken():
                has = np.array([[any(map(str.isalpha, w))] for w in new], float)
                table_of = np.vstack([table_of, np.hstack([models.log_words(new), has])])
            names, scores = [], []
            for ids in at:
                total = table_of[ids].sum(0) if len(ids) < 1 << 20 else sum(table_of[ids[i : i + (1 << 20)]].sum(0) for i in range(0, len(ids), 1 << 20))
                if not n_lang or not len(ids) or not total[-1]:
                    names.append("und")
                    scores.append(0.0)
                else:
                    best = int(total[:-1].argmax())
                    names.append(models.languages[best])
                    scores.append(float(1 / np.exp(np.maximum(total[:-1] - total[best], -700)).sum()))
            yield pa.record_batch([b.column(0), pa.array(names, pa.string()), pa.array(scores, pa.float64())], ["doc_id", "lang_pred", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", F.col("text").cast("string")).mapInArrow(run, f"doc_id {kind}, lang_pred string, score double")


def op4(spark, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text", "lang")
    models = fit(docs.filter(fold(F.col("doc_id"), 5) != 0))
    held_out = F.coalesce(fold(F.col("doc_id"), 5) == 0, F.lit(False)).alias("held_out")
    return predict(docs, models).select("doc_id", held_out, "lang_pred", "score")

"""Token totals kept up to date by signed deltas.

A store is a folder with one sub-folder per batch.  A batch holds signed
additive totals by source, language and tokenizer version: an insert adds its
document and tokens, a delete takes them away, a revision adds the difference.
Deltas are summed before they are written, so a batch is as small as its
groups.  A batch counts once its writer's success mark exists; committing the
same batch id again changes nothing, and a batch that failed half-way is
written anew.  ``totals`` adds up the committed batches; ``compact`` folds them
into one and lists their ids beside it, so that no name grows with them.

Defined cases: null source, language or version is a group of its own; null
counts add 0; an empty batch is committed and adds nothing; groups whose
documents and tokens have cancelled out are left out of the totals; repeated
rows count as often as they occur; an empty table or store has no totals; texts
of any length, null and empty ones are counted whole (the latter two as 0); ties
do not occur; extra columns of deltas are ignored, whatever their names.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .base import fold, shared_dir, table
from .bpe import token_counts

KEYS = ("source", "lang", "tokenizer")
_SCHEMA = "source string, lang string, tokenizer string, n_docs long, n_tokens long"
VERSIONS = {"white_space/1": "n_words", "word_bpe_49k/1": "n_tokens"}


def inserts(counts: DataFrame) -> DataFrame:
    """counts: source, lang, tokenizer, n_tokens of documents that come."""
    return counts.select(*KEYS, F.lit(1).alias("d_docs"), F.col("n_tokens").alias("d_tokens"))


def deletes(counts: DataFrame) -> DataFrame:
    return counts.select(*KEYS, F.lit(-1).alias("d_docs"), (-F.col("n_tokens")).alias("d_tokens"))


def revisions(before_after: DataFrame) -> DataFrame:
    """before_after: the keys with old_tokens and new_tokens of documents that changed."""
    return before_after.select(*KEYS, F.lit(0).alias("d_docs"), (F.coalesce("new_tokens", F.lit(0)) - F.coalesce("old_tokens", F.lit(0))).alias("d_tokens"))


class TokenRollup:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _fs(self):
        jvm = self.spark.sparkContext._jvm
        top = jvm.org.apache.hadoop.fs.Path(self.path)
        return jvm.org.apache.hadoop.fs.Path, top.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), top

    def _folders(self) -> list[str]:
        path, fs, top = self._fs()
        if not fs.exists(top):
            return []
        names = [x.getPath().getName() for x in fs.listStatus(top)]
        return [n for n in names if fs.exists(path(f"{self.path}/{n}/_SUCCESS"))]

    def _ids(self, name: str) -> set[int]:
        """Batches that a folder stands for: its own, or those listed beside a fold."""
        if name.startswith("batch-"):
            return {int(name.split("-")[1])}
        return {r["id"] for r in self.spark.read.schema("id long").parquet(f"{self.path}/ids-{name}").collect()}

    def _parts(self) -> dict[str, set[int]]:
        return {n: self._ids(n) for n in self._folders() if n.startswith(("batch-", "folded-"))}

    def committed(self) -> set[int]:
        """Ids of all batches that count, folded ones included."""
        return set().union(*self._parts().values())

    def commit(self, batch_id: int, deltas: DataFrame) -> bool:
        """Adds a batch; False if it was there already."""
        if batch_id in self.committed():
            return False
        summed = deltas.groupBy(*KEYS).agg(F.sum("d_docs").cast("long").alias("n_docs"), F.sum(F.coalesce("d_tokens", F.lit(0))).cast("long").alias("n_tokens"))
        summed.write.mode("overwrite").parquet(f"{self.path}/batch-{batch_id}")
        return True

    def totals(self) -> DataFrame:
        parts = self._parts()
        # what a wider folder stands for is in it; of folders for the same batches the fold counts
        wider = lambda n: any(parts[n] < parts[m] or parts[n] == parts[m] and n < m for m in parts)
        live = [n for n in parts if not wider(n)]
        if not (paths := [f"{self.path}/{n}" for n in live]):
            return self.spark.createDataFrame([], _SCHEMA)
        rows = self.spark.read.schema(_SCHEMA).parquet(*paths)
        out = rows.groupBy(*KEYS).agg(F.sum("n_docs").alias("n_docs"), F.sum("n_tokens").alias("n_tokens"))
        return out.filter((F.col("n_docs") != 0) | (F.col("n_tokens") != 0))

    def compact(self) -> None:
        """Folds all committed batches into one; readers see the old ones until it is complete.

        The ids of the folded batches are listed in a table beside the fold, which
        is written first; the fold's name is a hash of them.
        """
        parts = self._parts()
        if len(parts) < 2:
            return
        ids = sorted(set().union(*parts.values()))
        name = "folded-" + hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()[:32]
        if name not in parts:  # else an earlier run ended before the old folders were gone
            self.spark.createDataFrame([(i,) for i in ids], "id long").coalesce(1).write.mode("overwrite").parquet(f"{self.path}/ids-{name}")
            self.totals().coalesce(1).write.mode("overwrite").parquet(f"{self.path}/{name}")
        path, fs, _ = self._fs()
        for n in parts:
            if n != name:
                fs.delete(path(f"{self.path}/{n}"), True)
                fs.delete(path(f"{self.path}/ids-{n}"), True)


def by_version(counted: DataFrame) -> DataFrame:
    """One row per document and tokenizer version from ``token_counts``."""
    pairs = F.array(*[F.struct(F.lit(v).alias("tokenizer"), F.col(c).alias("n")) for v, c in VERSIONS.items()])
    return counted.select("*", F.explode(pairs).alias("__v")).select(*[c for c in counted.columns if c not in VERSIONS.values()], "__v.tokenizer", F.col("__v.n").alias("n_tokens"))


def op5(spark, sf_dir: str) -> DataFrame:
    """Totals after three batches: all documents come; those of fold 1 of 10 go; those of fold 2
    are cut to their first line.  The second batch is committed twice."""
    docs = table(spark, sf_dir, "documents")
    docs = docs.select("source", "lang", F.coalesce(fold(F.col("doc_id"), 10), F.lit(-1)).alias("fold"), F.col("text").cast("string").alias("text"))
    cut = docs.filter("fold = 2").withColumn("text", F.substring_index("text", "\n", 1))
    # whole texts and first lines are counted in one pass
    counted = token_counts(docs.withColumn("cut", F.lit(False)).union(cut.withColumn("cut", F.lit(True))))
    rows = by_version(counted)
    before, after = (F.when(F.col("cut") == x, F.col("n_tokens")) for x in (False, True))
    change = rows.filter("fold = 2").select(*KEYS, before.alias("old_tokens"), after.alias("new_tokens"))
    store = TokenRollup(spark, shared_dir(spark))
    whole = rows.filter("not cut")
    for batch_id, deltas in ((1, inserts(whole)), (2, deletes(whole.filter("fold = 1"))), (3, revisions(change)), (2, deletes(whole.filter("fold = 1")))):
        store.commit(batch_id, deltas)
    return store.totals()

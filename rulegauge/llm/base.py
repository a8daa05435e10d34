"""Shared plumbing of the training-data operators.

Words are maximal runs of characters other than space and U+0009..U+000D; the
same definition is available as a Spark expression (``words``) and, for Python
stages, as ``bytes.split()``, whose white space is exactly that set.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.store import drop, shared_dir

#: Java and RE2 notation of the white space between words.
GAP = r"[\x20\x09-\x0D]+"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def let(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once, even inside other lambdas."""
    return F.transform(F.array(value), body)[0]


def words(text: Column) -> Column:
    """Array of the words of ``text``; an empty array for null."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), GAP), "")


def stash(df: DataFrame, path: str | None = None) -> DataFrame:
    """Writes ``df`` as Parquet to the shared folder and reads it back.

    Cuts the lineage: an executor lost later costs a reread, not a recomputation.
    """
    spark = df.sparkSession
    path = path or shared_dir(spark, "stash")
    df.write.mode("overwrite").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def unstash(*frames: DataFrame | str) -> None:
    """Deletes stashes, given as frames read from them or as paths, that no later step reads."""
    for x in frames:
        spark = x.sparkSession if isinstance(x, DataFrame) else SparkSession.builder.getOrCreate()
        for path in {x} if isinstance(x, str) else {f.rsplit("/", 1)[0] for f in x.inputFiles()}:
            drop(spark, path)


def id_text(doc_id: Column) -> Column:
    """Decimal text of a document id, for checksums that assign folds."""
    return doc_id.cast("string")


def fold(doc_id: Column, n: int) -> Column:
    """crc32 of the id's decimal text modulo ``n``; null for a null id."""
    return F.crc32(F.encode(id_text(doc_id), "UTF-8")) % n


#: Range of ``picked``.
PICK = 1 << 40


def picked(key: Column) -> Column:
    """A hash of ``key`` below ``PICK``: rows under a threshold are a sample, the same one on every run."""
    return F.pmod(F.xxhash64(F.lit("pick"), key), F.lit(PICK))


def fraction_below(key: Column, share: float) -> Column:
    """True for about ``share`` of all keys, the same ones on every run."""
    return F.lit(True) if share >= 1.0 else picked(key) < F.lit(int(share * PICK))

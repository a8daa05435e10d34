"""Corpus cleaning in five stages, each written as Parquet and reread by the next.

Each stage works on all rows that its predecessor kept; all but the last return
the columns of ``documents``.  ``run`` deletes what a stage read once the next
one is written.

Defined cases, in every stage: a null text counts as empty, and quality rules
reject it; texts of any length are used whole; rows with a null or repeated id
are judged each by its own text; repeated rows are near duplicates of each
other, so one stays; of near duplicates with equal ids (ties) the one with the
least hash of its content stays; extra columns are carried through whatever
their names; empty tables give an empty result, and without labels or benchmark
items their stages keep what nothing speaks against.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from rulegauge.llm import bpe, decontaminate, near_dup, quality_rules, secrets
from rulegauge.llm.base import stash, table, unstash


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules and the learned decision list keep."""
    return quality_rules.keep_good(docs, quality_rules.fit(docs, table(spark, sf_dir, "labels")))


def deduplicate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate component: the one with the least id.

    Links: fingerprints at most three bits apart, and texts that share 0.8 of
    their shingles of five words.
    """
    return near_dup.keep_one(docs, wide=near_dup.Wide())


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontaminate.keep_clean(docs, table(spark, sf_dir, "benchmark"))


def without_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a secret."""
    return secrets.keep_clean(docs, secrets.fit(docs))


def tokenised(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded text."""
    return bpe.digests(docs)


STAGES = [
    ("quality rules", quality),
    ("near duplicates", deduplicate),
    ("decontamination", decontaminated),
    ("secret scan", without_secrets),
    ("BPE", tokenised),
]

#: SQL has neither XXH64 nor BPE; the tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, held = table(spark, sf_dir, "documents"), None
    for _, stage in STAGES:
        docs = stash(stage(spark, docs, sf_dir))
        if held is not None:
            unstash(held)
        held = docs
    return docs

"""Sampling priorities: pure functions of a seed and of what identifies a row.

``fast`` is xxhash64; ``portable`` is built on md5 and gives the same integers
in other SQL engines (range 2**60).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

PORTABLE_RANGE = 1 << 60
FAST_RANGE = 1 << 63


def portable(tag, *cols) -> Column:
    parts = [F.coalesce((F.col(c) if isinstance(c, str) else c).cast("string"), F.lit("∅")) for c in cols]
    digits = F.substring(F.md5(F.concat_ws("|", F.lit(str(tag)), *parts)), 1, 15)
    return F.conv(digits, 16, 10).cast("bigint")


def fast(seed, *cols) -> Column:
    """Non-negative; nulls are told apart from absent columns by their place."""
    parts = []
    for c in cols:
        c = F.col(c) if isinstance(c, str) else c
        parts += [c, c.isNull()]
    return F.xxhash64(F.lit(seed), *parts).bitwiseAND(F.lit(FAST_RANGE - 1))


def unit(h: Column, size: int = PORTABLE_RANGE) -> Column:
    """A hash as a number in [0, 1)."""
    return h.cast("double") / float(size)


def file_identity(df: DataFrame) -> DataFrame:
    """``df`` (read from files) with ``row_file`` and ``row_index``, which identify its rows."""
    return df.select("*", F.col("_metadata.file_path").alias("row_file"), F.col("_metadata.row_index").alias("row_index"))


class Priority:
    """Hash family and row identity of one sampling run."""

    def __init__(self, id_cols: list[str], kind: str = "fast"):
        self.id_cols, self.kind = list(id_cols), kind
        self.range = PORTABLE_RANGE if kind == "portable" else FAST_RANGE

    def __call__(self, seed, *cols) -> Column:
        make = portable if self.kind == "portable" else fast
        return make(seed, *(cols or self.id_cols))

    def below(self, h: Column, share: float) -> Column:
        return F.lit(True) if share >= 1 else h < F.lit(int(share * self.range))

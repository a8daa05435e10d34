"""What a plan does: scans, joins, exchanges, pushed filters."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def text(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def simple(df: DataFrame) -> str:
    return df._jdf.queryExecution().simpleString()


def scan_count(df: DataFrame) -> int:
    return len(re.findall(r"FileScan|Scan parquet|BatchScan", text(df)))


def has(df: DataFrame, operator: str) -> bool:
    return operator in text(df)


def pushed_filters(df: DataFrame) -> list[str]:
    return [f for f in re.findall(r"PushedFilters: \[([^\]]*)\]", text(df)) if f]


def read_columns(df: DataFrame) -> list[str]:
    return re.findall(r"ReadSchema: struct<([^>]*)>", text(df))


def exchanges(df: DataFrame) -> int:
    return len(re.findall(r"Exchange (hashpartitioning|rangepartitioning|SinglePartition|RoundRobin)", text(df)))


def executions(spark) -> list[int]:
    """Ids of the SQL executions that the session still lists."""
    listed = spark._jsparkSession.sharedState().statusStore().executionsList()
    return [listed.apply(i).executionId() for i in range(listed.size())]


def scans_run(spark, fn):
    """What ``fn()`` returns, and (scans of files, bytes of the files they read) over everything it has run.

    Files below the shared folder, which hold samples and summaries, are left out.
    """
    before = set(executions(spark))
    out = fn()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    store, scans, size = spark._jsparkSession.sharedState().statusStore(), 0, 0
    for k in executions(spark):
        if k in before:
            continue
        nodes, held = store.planGraph(k).allNodes(), store.executionMetrics(k)
        for i in range(nodes.size()):
            n = nodes.apply(i)
            if not n.name().startswith("Scan parquet") or re.search(r"/(kept|stash)-", n.desc()):
                continue
            scans += 1
            for j in range(n.metrics().size()):
                m = n.metrics().apply(j)
                if m.name() == "size of files read" and held.contains(m.accumulatorId()):
                    size += _bytes(held.apply(m.accumulatorId()))
    return out, scans, size


def _bytes(text: str) -> int:
    m = re.search(r"([\d.,]+) (B|KiB|MiB|GiB|TiB)", text)
    return int(float(m[1].replace(",", "")) * 1024 ** ("B", "KiB", "MiB", "GiB", "TiB").index(m[2])) if m else 0

"""Queries that take the whole table, against brute force."""

import collections

from pyspark.sql import functions as F

from rulegauge import queries as library
from rulegauge.sources.tables import read
from rulegauge.sources.views import retail


def by_customer(spark, sf):
    out = collections.defaultdict(list)
    for r in read(spark, sf, "orders").select("o_custkey", "o_orderkey", "o_orderpriority").collect():
        out[r[0]].append((r[1], r[2]))
    return out


def test_violating_pairs_of_all_customers(spark, sf):
    want = sorted((a, b) for rows in by_customer(spark, sf).values() for a, p in rows for b, q in rows if a < b and p != q)
    assert want and sorted(map(tuple, library.QUERIES["op_violating_pairs"](spark, sf).collect())) == want


def test_orders_of_all_customers(spark, sf):
    want = {c: ",".join(str(k) for k in sorted(k for k, _ in rows)) for c, rows in by_customer(spark, sf).items()}
    assert max(want) >= 100 and dict(map(tuple, library.QUERIES["op_collect_sorted"](spark, sf).collect())) == want


def test_backfill_covers_every_year(spark, sf):
    rows = retail(spark, sf).groupBy(F.year("l_shipdate").alias("y")).count().collect()
    got = library.QUERIES["audit_backfill"](spark, sf).collect()
    assert len(rows) > 3 and {r["batch"]: r["n"] for r in got} == {r["y"]: r["count"] for r in rows}

"""Bounded counters for frequent consequents of many groups.

A task keeps ``capacity`` counters per group; when they are full the least one
is handed to the new item, which inherits its count.  Counts are at most
n / capacity too high and never too low.  Summaries of tasks merge by adding
counts, an item missing from a full summary taking that summary's least count.
"""

from __future__ import annotations

import heapq
import json

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Most summaries of a group that the last step merges.
FAN = 512


class Counters:
    def __init__(self, capacity: int):
        self.capacity, self.count, self.error, self.n = capacity, {}, {}, 0
        self.heap: list = []

    def add(self, item, weight: int = 1) -> None:
        self.n += weight
        if item in self.count:
            self.count[item] += weight
        elif len(self.count) < self.capacity:
            self.count[item], self.error[item] = weight, 0
            heapq.heappush(self.heap, (weight, item))
        else:
            while True:  # entries of the heap may be out of date, never too high
                c, old = self.heap[0]
                if self.count.get(old) == c:
                    break
                if old in self.count:
                    heapq.heapreplace(self.heap, (self.count[old], old))
                else:
                    heapq.heappop(self.heap)
            heapq.heapreplace(self.heap, (c + weight, item))
            del self.count[old], self.error[old]
            self.count[item], self.error[item] = c + weight, c

    def least(self) -> int:
        return min(self.count.values()) if len(self.count) >= self.capacity else 0


def merge(a: Counters, b: Counters) -> Counters:
    out = Counters(max(a.capacity, b.capacity))
    low = (a.least(), b.least())
    items = {}
    for item in {*a.count, *b.count}:
        c = [s.count.get(item, m) for s, m in zip((a, b), low)]
        e = [s.error.get(item, m) for s, m in zip((a, b), low)]
        items[item] = (sum(c), sum(e))
    for item, (c, e) in sorted(items.items(), key=lambda kv: (-kv[1][0], str(kv[0])))[: out.capacity]:
        out.count[item], out.error[item] = c, e
    out.n = a.n + b.n
    out.heap = [(c, i) for i, c in out.count.items()]
    heapq.heapify(out.heap)
    return out


def frequent(rows: DataFrame, capacity: int) -> DataFrame:
    """x, y, n, error, n_x: tracked consequents of every group of ``rows`` (x, y).

    x and y travel as JSON text; partial summaries are made in the scan's tasks
    and merged per group in two steps, so that no task gets a hot group's
    summaries from all tasks.
    """
    x_type, y_type = (rows.schema[c].dataType.simpleString() for c in ("x", "y"))
    text = rows.select(F.to_json("x", {"ignoreNullFields": "false"}).alias("x"), F.to_json("y", {"ignoreNullFields": "false"}).alias("y"))

    def partial(batches):
        held: dict[str, Counters] = {}
        for b in batches:
            # equal pairs of a batch are counted in Arrow; the counters see each once
            pairs = pa.Table.from_batches([b]).group_by(["x", "y"]).aggregate([([], "count_all")])
            for x, y, n in zip(*(pairs.column(c).to_pylist() for c in ("x", "y", "count_all"))):
                held.setdefault(x, Counters(capacity)).add(y, n)
        out = [(x, json.dumps([c.n, [[i, n, c.error[i]] for i, n in c.count.items()]])) for x, c in held.items()]
        deal = TaskContext.get().partitionId() % FAN
        yield pa.record_batch([*(pa.array([r[i] for r in out], pa.string()) for i in (0, 1)), pa.array([deal] * len(out), pa.int32())], ["x", "s", "deal"])

    def merged(parts) -> Counters:
        whole = None
        for p in sorted(parts):
            n, items = json.loads(p)
            c = Counters(capacity)
            c.n, c.count, c.error = n, {i: k for i, k, _ in items}, {i: e for i, _, e in items}
            whole = c if whole is None else merge(whole, c)
        return whole

    def middle(batches):
        for b in batches:
            done = [merged(p) for p in b.column(1).to_pylist()]
            yield pa.record_batch([b.column(0), pa.array([json.dumps([c.n, [[i, n, c.error[i]] for i, n in c.count.items()]]) for c in done], pa.string())], ["x", "s"])

    def final(batches):
        for b in batches:
            xs, ys, ns, es, ts = [], [], [], [], []
            for x, parts in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                whole = merged(parts)
                for i, k in whole.count.items():
                    xs.append(x), ys.append(i), ns.append(k), es.append(whole.error[i]), ts.append(whole.n)
            yield pa.record_batch([pa.array(xs, pa.string()), pa.array(ys, pa.string()), *(pa.array(v, pa.int64()) for v in (ns, es, ts))], ["x", "y", "n", "error", "n_x"])

    parts = text.mapInArrow(partial, "x string, s string, deal int").groupBy("x", "deal").agg(F.collect_list("s").alias("parts")).select("x", "parts")
    few = parts.mapInArrow(middle, "x string, s string").groupBy("x").agg(F.collect_list("s").alias("parts"))
    out = few.mapInArrow(final, "x string, y string, n long, error long, n_x long")
    return out.select(F.from_json("x", x_type).alias("x"), F.from_json("y", y_type).alias("y"), "n", "error", "n_x")

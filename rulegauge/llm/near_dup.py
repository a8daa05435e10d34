"""SimHash near-duplicates with pivot distance tables.

A text's fingerprint is the bitwise majority of the XXH64 values of its word
shingles.  Two fingerprints link when they differ in at most ``radius`` bits,
and a component is everything reachable over links.

Search.  Equal fingerprints collapse first.  The distance of a fingerprint to a
fixed reference fingerprint (a pivot) changes by at most ``radius`` between
linked fingerprints, so a table of distances to many pivots discards a pair as
soon as one coordinate differs by more.  One random pivot keeps about 46 % of
all pairs at radius 3 (the distances have standard deviation 4), so 32 pivots
discard nearly everything but cannot by themselves route rows to tasks.  Rows
are therefore routed by cells: the 64 bits fall into ``blocks`` blocks, and a
pair within the radius agrees on all but ``radius`` of them, so it meets in at
least one of the C(blocks, radius) cells of its agreeing blocks.  A cell with
more than ``MEMBERS`` fingerprints is refined: its free bits fall into 4-bit
pieces of which all but ``radius`` agree again, leaving at most 2**12 = 4096
fingerprints in a cell by construction.  No cell is cut short, none is bigger
than 4096 values, and each cell returns a spanning forest of its links rather
than its pairs, so output stays linear in its members.

``keep_one`` can look further than the radius (``Wide``): texts that share
``Wide.similarity`` of their distinct word shingles link as well, however far
apart their fingerprints are.  Their shingles stand in one order for all texts,
those that a sample shows to be common last; two such texts then share one of
the first n - ceil(similarity * n) + 1 of each, so they meet in the bucket of a
shingle.  The sample settles how large the buckets are, never which texts
link.  A bucket of at most ``members`` texts gives all its pairs.  Counts of a
text's shingles by their last bits bound what two texts can share; pairs that
the bound cannot discard are counted exactly.  A larger bucket that lies in
several components makes no pairs: its texts are compared exactly within one
task, which returns a spanning forest of their links, so rows stay linear in
the bucket's texts.  A bucket too large for one task falls into chunks, and
every two chunks meet in a block.  To spare disk, prefixes are shuffled as
packed arrays, and of the texts only those that are compared, compressed.

Defined cases: null text counts as empty; a text without words has fingerprint
zero and links like any other; a null id never names a component unless all
ids of it are null; ids that are null or shared by several texts do not tie
components together, and ``keep_one`` keeps a row of each; repeated rows give
repeated result rows; texts of any length are fingerprinted whole; of rows with
the least id (ties) the one with the least hash of its content is kept; extra
columns are ignored by ``near_duplicates`` and kept by ``keep_one``, whatever
their names; an empty table gives an empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations
from math import ceil, comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, MapType, StructType

from .base import fraction_below, shared_dir, stash, unstash

SHINGLE = 3
RADIUS = 3
SEED = 42
PIVOTS = 32
#: Largest cell that is searched without being refined.
MEMBERS = 4096
FULL = (1 << 64) - 1
_CHUNK = 1 << 15
#: Most texts of a shingle's bucket that give all their pairs.
BUCKET = 64
#: Weight of the texts of one chunk of a larger bucket, about; a text weighs its shingles and ``TEXT``.
CHUNK = 1 << 20
TEXT = 1 << 10
#: About how many rows show which shingles are common, and the most that are held as such.
COMMON_ROWS = 20_000
COMMON = 20_000
#: Shingles of one range of hashes, about; and the bits of a filter of rows at most.
RANGE = 1 << 18
FILTER_BITS = 1 << 26


def fingerprint(text: bytes | None, size: int = SHINGLE) -> int:
    """Unsigned 64-bit SimHash of one UTF-8 text."""
    found = text.lower().split() if text else []  # bytes.lower touches A-Z only
    if not found:
        return 0
    digest = xxhash.xxh64_intdigest
    line = b" ".join(found)
    if len(found) <= size:
        return digest(line, SEED)
    ends, at = [], -1
    for w in found:
        at += len(w) + 1
        ends.append(at)
    starts = [0, *(e + 1 for e in ends[:-1])]
    n = len(found) - size + 1
    ones = np.zeros(64, np.int64)
    for lo in range(0, n, _CHUNK):
        hi = min(lo + _CHUNK, n)
        h = np.fromiter((digest(line[a:b], SEED) for a, b in zip(starts[lo:hi], ends[lo + size - 1 : hi + size - 1])), np.uint64, hi - lo)
        ones += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * ones > n, bitorder="little").tobytes(), "little")


def fingerprints(docs: DataFrame, size: int = SHINGLE, carry: Column | None = None) -> DataFrame:
    """doc_id, fp (the fingerprint's 64 bits as a signed long), and row_key if ``carry`` gives one."""

    def run(batches):
        for b in batches:
            text = b.column(1).cast(pa.binary())
            fps = np.fromiter((fingerprint(x.as_py(), size) for x in text), np.uint64, len(text))
            yield pa.record_batch([b.column(0), pa.array(fps.view(np.int64)), *b.columns[2:]], ["doc_id", "fp", "row_key"][: b.num_columns])

    kind = docs.schema["doc_id"].dataType.simpleString()
    more = [] if carry is None else [carry.cast("long").alias("row_key")]
    return docs.select("doc_id", F.col("text").cast("string"), *more).mapInArrow(run, f"doc_id {kind}, fp long" + ", row_key long" * len(more))


def row_key(docs: DataFrame) -> Column:
    """Hash of a row's whole content; null and absent values count, and the values of nested columns by their JSON."""
    flat = lambda f: F.to_json(F.struct(f.name)) if isinstance(f.dataType, (ArrayType, MapType, StructType)) else docs[f.name]
    return F.xxhash64(*[x for f in docs.schema for x in (docs[f.name].isNull(), flat(f))])


def pivots(n: int = PIVOTS) -> np.ndarray:
    """``n`` fixed reference fingerprints."""
    return np.array([xxhash.xxh64_intdigest(f"pivot {i}", seed=7) for i in range(n)], np.uint64)


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def cell_masks(blocks: int, radius: int, free: int = FULL) -> list[int]:
    """Masks of the bits that a cell keeps: each leaves out ``radius`` blocks of ``free``'s bits."""
    bits = [i for i in range(64) if free >> i & 1]
    cuts = [len(bits) * i // blocks for i in range(blocks + 1)]
    parts = [sum(1 << b for b in bits[lo:hi]) for lo, hi in zip(cuts, cuts[1:])]
    return [FULL & ~sum(parts[i] for i in gone) for gone in combinations(range(blocks), radius)]


def forest(members: np.ndarray, refs: np.ndarray, radius: int = RADIUS) -> list[tuple[int, int]]:
    """Spanning forest of the links inside one cell, searched by its pivot table."""
    if len(members) == 2:
        a, b = int(members[0]), int(members[1])
        return [(a, b)] if (a ^ b).bit_count() <= radius else []
    dist = np.bitwise_count(members[:, None] ^ refs[None, :]).astype(np.int8)
    order = np.argsort(dist[:, 0], kind="stable")  # the first coordinate narrows by range
    members, dist = members[order], dist[order]
    edges, left = [], np.ones(len(members), bool)
    first = dist[:, 0]
    for start in range(len(members)):
        if not left[start]:
            continue
        left[start] = False
        todo = [start]
        while todo:
            c = todo.pop()
            lo, hi = np.searchsorted(first, (first[c] - radius, first[c] + radius + 1))
            near = lo + np.flatnonzero(left[lo:hi])
            for cols in (slice(1, 5), slice(5, None)):
                near = near[np.abs(dist[near, cols] - dist[c, cols]).max(1, initial=0) <= radius]
            near = near[np.bitwise_count(members[near] ^ members[c]) <= radius]
            left[near] = False
            edges += [(int(members[c]), int(members[u])) for u in near]
            todo += near.tolist()
    return edges


def _blocks_for(n: int, radius: int) -> int:
    """Fewest blocks whose agreeing bits outnumber the bits of ``n`` by a margin."""
    need = max(n, 2).bit_length() + 12
    return next((b for b in range(radius + 2, 17) if 64 * (b - radius) // b >= need), 16)


@dataclass(frozen=True)
class Wide:
    """Which texts ``keep_one`` links besides: those that share ``similarity`` of their distinct shingles of ``words`` words.

    ``masks`` and ``radius_for`` give the cells and the radius in which a sampled search
    would look for them; the links of ``keep_one`` do not depend on them.
    """

    radius: int = 11
    tables: int = 32
    similarity: float = 0.8
    words: int = 5

    def masks(self, n: int) -> list[int]:
        """Sampled masks for ``n`` fingerprints: about 256 unrelated ones share a cell."""
        bits = min(48, max(8, n.bit_length() - 8))
        order = [sorted(range(64), key=lambda i: xxhash.xxh64_intdigest(f"table {k} bit {i}", seed=9)) for k in range(self.tables)]
        return [sum(1 << i for i in o[:bits]) for o in order]

    def radius_for(self, n: int) -> int:
        """The radius, or less where a fingerprint would have unrelated ones within it."""
        near = 0
        for r in range(self.radius + 1):
            near += comb(64, r)
            if near * n > 1 << 64:
                return max(r - 1, 0)
        return self.radius


def shingle_set(text: bytes | None, size: int) -> np.ndarray:
    """Hashes of a text's distinct word shingles in order, A-Z lower-cased; a shorter text is one shingle."""
    found = text.lower().split() if text else []
    line = b" ".join(found)
    if len(found) <= size:
        return np.array([xxhash.xxh64_intdigest(line, SEED)], np.uint64)
    ends = np.cumsum([len(w) + 1 for w in found]).tolist()
    digest = xxhash.xxh64_intdigest
    return np.unique(np.fromiter((digest(line[a : b - 1], SEED) for a, b in zip([0, *ends], ends[size - 1 :])), np.uint64, len(found) - size + 1))


def _lists(values: list[np.ndarray]) -> pa.Array:
    at = np.cumsum([0, *map(len, values)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(at), pa.array(np.concatenate(values) if values else np.zeros(0, np.int64)))


def _ranges(n: float) -> int:
    """A power of two of ranges for ``n`` shingles."""
    return 1 << min(24, int(n // RANGE).bit_length())


def _dealt(values: np.ndarray, ranges: int, *columns: np.ndarray) -> pa.RecordBatch:
    """r, e: ``columns`` by the range of ``values`` (their last bits), each range's packed one after the other."""
    r = (values & np.uint64(ranges - 1)).astype(np.int64)
    order = np.argsort(r, kind="stable")
    found, at = np.unique(r[order], return_index=True)
    parts = [b"".join(c[o].tobytes() for c in columns) for o in np.split(order, at[1:])] if len(found) else []
    return pa.record_batch([pa.array(found, pa.int32()), pa.array(parts, pa.binary())], ["r", "e"])


def _by_range(dealt: DataFrame) -> DataFrame:
    return dealt.repartition("r").sortWithinPartitions("r")


def _unpacked(batches, *kinds: type) -> Iterator[tuple[int, list[np.ndarray]]]:
    """Each range of ``_by_range`` with its columns."""

    def columns():
        out: list[list[np.ndarray]] = [[] for _ in kinds]
        for e in held:
            n, at = len(e) // sum(np.dtype(k).itemsize for k in kinds), 0
            for k, o in zip(kinds, out):
                o.append(np.frombuffer(e, k, n, at))
                at += o[-1].nbytes
        return now, [np.concatenate(o) for o in out]

    now, held = -1, []
    for b in batches:
        for r, e in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
            if r != now and held:
                yield columns()
                held = []
            now = r
            held.append(e)
    if held:
        yield columns()


def common_shingles(docs: DataFrame, size: int) -> np.ndarray:
    """Shingles that several rows of a sample hold, the rarest of them first."""
    key = row_key(docs)
    rows = docs.count()
    ranges = _ranges(256 * min(rows, COMMON_ROWS))
    some = docs.filter(fraction_below(key, COMMON_ROWS / max(rows, 1))).select(F.col("text").cast("string"))

    def deal(batches):
        for b in batches:
            s = np.concatenate([np.zeros(0, np.uint64), *(shingle_set(x.as_py(), size) for x in b.column(0).cast(pa.binary()))])
            yield _dealt(s, ranges, s)

    def count(batches):
        for _, (s,) in _unpacked(batches, np.uint64):
            s, n = np.unique(s, return_counts=True)
            yield pa.record_batch([pa.array(s[n >= 8].view(np.int64)), pa.array(n[n >= 8])], ["s", "count"])

    held = _by_range(some.mapInArrow(deal, "r int, e binary")).mapInArrow(count, "s long, count long")
    return np.array([r["s"] for r in held.orderBy(F.desc("count"), "s").limit(COMMON).collect()][::-1], np.int64).view(np.uint64)


def bins(s: np.ndarray) -> bytes:
    """How many of the shingles ``s`` end in the same bits, one byte each; 255 stands for 255 or more."""
    size = max(16, 1 << (len(s) // 8).bit_length())
    return np.minimum(np.bincount((s & np.uint64(size - 1)).astype(np.int64), minlength=size), 255).astype(np.uint8).tobytes()


def most_shared(a: bytes, b: bytes) -> int:
    """No two shingle sets with the bins ``a`` and ``b`` share more."""
    x, y = (np.frombuffer(v, np.uint8).astype(np.int64) for v in (a, b))
    x[x == 255], y[y == 255] = 1 << 40, 1 << 40
    n = min(len(x), len(y))
    return int(np.minimum(x.reshape(-1, n).sum(0), y.reshape(-1, n).sum(0)).sum())


def prefixes(docs: DataFrame, wide: Wide) -> DataFrame:
    """doc_id, row_key, t (a hash of the shingle set), n (its size), its bins and the shingles of its prefix."""
    common = common_shingles(docs, wide.words)
    place = np.argsort(common)
    ordered = common[place]

    def run(batches):
        for b in batches:
            ts, ns, counts, first = [], [], [], []
            for x in b.column(1).cast(pa.binary()):
                s = shingle_set(x.as_py(), wide.words)
                ts.append(xxhash.xxh64_intdigest(s.tobytes(), SEED)), ns.append(len(s)), counts.append(bins(s))
                rank = np.zeros(len(s), np.int64)
                if len(ordered):
                    at = np.minimum(np.searchsorted(ordered, s), len(ordered) - 1)
                    rank = np.where(ordered[at] == s, 1 + place[at], 0)
                # shingles of equal rank are in order already
                first.append(s[np.argsort(rank, kind="stable")[: len(s) - ceil(wide.similarity * len(s) - 1e-9) + 1]].view(np.int64))
            yield pa.record_batch(
                [b.column(0), b.column(2), pa.array(np.array(ts, np.uint64).view(np.int64)), pa.array(ns, pa.int32()), pa.array(counts, pa.binary()), _lists(first)],
                ["doc_id", "row_key", "t", "n", "bins", "first"],
            )

    kind = docs.schema["doc_id"].dataType.simpleString()
    kinds = f"doc_id {kind}, row_key long, t long, n int, bins binary, first array<long>"
    return docs.select("doc_id", F.col("text").cast("string"), row_key(docs).alias("row_key")).mapInArrow(run, kinds)


def buckets_of(found: DataFrame, wide: Wide) -> DataFrame:
    """s, m (array of t, n, at): the texts of ``found`` (t, n, first) whose prefixes share a shingle, and its place there.

    s is made of 32 bits of the shingle besides those of its range.  Shingles that
    agree on all of these, which are few at any size, make one bucket: that adds
    pairs to be compared and loses none.  Sizes and places count up to 65,535 only,
    which makes them no less alike.
    """
    rows, shingles = found.agg(F.count("*"), F.sum("n")).first()
    ranges = _ranges(rows + (1 - wide.similarity) * (shingles or 0))

    def deal(batches):
        for b in batches:
            first, sizes = b.column(2), b.column(2).value_lengths().to_numpy(zero_copy_only=False)
            s = first.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
            t, n = (b.column(k).to_numpy(zero_copy_only=False) for k in (0, 1))
            short = lambda v: np.minimum(v, 65_535).astype(np.uint16)
            at = np.arange(len(s)) - np.repeat(np.cumsum(sizes) - sizes, sizes)
            yield _dealt(s, ranges, (s >> np.uint64(24)).astype(np.uint32), np.repeat(t, sizes), np.repeat(short(n), sizes), short(at))

    def run(batches):
        for r, (s, t, n, place) in _unpacked(batches, np.uint32, np.int64, np.uint16, np.uint16):
            order = np.lexsort((place, t, s))
            s, t, n, place = s[order], t[order], n[order], place[order]
            own = np.concatenate(([True], (s[1:] != s[:-1]) | (t[1:] != t[:-1])))
            s, t, n, place = s[own], t[own], n[own], place[own]
            at = np.concatenate((np.flatnonzero(np.concatenate(([True], s[1:] != s[:-1]))), [len(s)]))
            size = np.diff(at)
            several = np.repeat(size > 1, size)
            m = pa.StructArray.from_arrays([pa.array(v[several].astype(k)) for v, k in ((t, np.int64), (n, np.int32), (place, np.int32))], ["t", "n", "at"])
            ends = np.concatenate(([0], np.cumsum(size[size > 1]))).astype(np.int32)
            name = (np.int64(r) << 32) | s[at[:-1]][size > 1].astype(np.int64)
            yield pa.record_batch([pa.array(name), pa.ListArray.from_arrays(pa.array(ends), m)], ["s", "m"])

    return _by_range(found.select("t", "n", "first").mapInArrow(deal, "r int, e binary")).mapInArrow(run, "s long, m array<struct<t:long,n:int,at:int>>")


def bucket_pairs(buckets: DataFrame, similarity: float) -> DataFrame:
    """a, b: pairs in ``buckets.m`` (arrays of t, n, at) whose sizes and places let them link; a pair may come several times.

    If the bucket's shingle is the first that a pair shares, neither shares what
    stands before it.  A pair that this bound discards here either shares an
    earlier one, so that it also meets in that bucket, or is not similar.
    """

    def run(batches):
        def batch():
            found = np.unique(np.concatenate(held), axis=0)
            held.clear()
            return pa.record_batch([pa.array(found[:, 0].copy()), pa.array(found[:, 1].copy())], ["a", "b"])

        held: list[np.ndarray] = []
        for b in batches:
            m = b.column(0)
            t, n, at = (m.flatten().field(k).to_numpy(zero_copy_only=False) for k in range(3))
            after = np.where(n < 65_535, n - at, 1 << 40)
            sizes = m.value_lengths().to_numpy(zero_copy_only=False)
            starts = np.cumsum(sizes) - sizes
            for size in np.unique(sizes).tolist():
                i, j = np.triu_indices(size, 1)
                some = starts[sizes == size]
                step = max(1, (1 << 20) // max(len(i), 1))
                for lo in range(0, len(some), step):
                    x, y = ((some[lo : lo + step, None] + k).ravel() for k in (i, j))
                    ok = np.minimum(n[x], n[y]) >= similarity * np.maximum(n[x], n[y]) - 1e-9
                    ok &= (1 + similarity) * np.minimum(after[x], after[y]) >= similarity * (n[x] + n[y]) - 1e-6
                    x, y = t[x[ok]], t[y[ok]]
                    if len(x):
                        held.append(np.stack((np.minimum(x, y), np.maximum(x, y)), 1))
                    if sum(map(len, held)) > 1 << 20:
                        yield batch()
        if held:
            yield batch()

    return buckets.select("m").mapInArrow(run, "a long, b long")


def blocks(buckets: DataFrame) -> DataFrame:
    """s, i, j, t, fp: the texts of ``buckets`` (s, m: arrays of t, n, fp) by blocks in which any two of a bucket meet.

    A bucket of one chunk is one block; of several, every two chunks are one.
    """

    def run(batches):
        for b in batches:
            at = 0
            t, n, fp = (b.column(1).flatten().field(k).to_numpy(zero_copy_only=False) for k in range(3))
            for s, size in zip(b.column(0).to_pylist(), b.column(1).value_lengths().to_pylist()):
                own = slice(at, at + size)
                at += size
                chunk = np.unique(np.cumsum(n[own].astype(np.int64) + TEXT) // CHUNK, return_inverse=True)[1]
                last = int(chunk.max())
                for i, j in combinations(range(last + 1), 2) if last else [(0, 0)]:
                    x = (chunk == i) | (chunk == j)
                    name = [pa.array(np.full(int(x.sum()), v, k)) for v, k in ((s, np.int64), (i, np.int32), (j, np.int32))]
                    yield pa.record_batch([*name, pa.array(t[own][x]), pa.array(fp[own][x])], ["s", "i", "j", "t", "fp"])

    return buckets.select("s", "m").mapInArrow(run, "s long, i int, j int, t long, fp long")


def set_forest(sets: list[np.ndarray], similarity: float) -> list[tuple[int, int]]:
    """Places of a spanning forest of the links among shingle ``sets``; shared shingles are counted exactly."""
    sizes = np.array([len(s) for s in sets])
    _, own, times = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    own = np.split(own, np.cumsum(sizes)[:-1])
    own = [x[times[x] > 1] for x in own]  # the others are shared with none
    has = np.zeros(len(times), bool)
    left = np.ones(len(sets), bool)
    some, edges = np.zeros(0, np.int64), []
    for start in range(len(sets)):
        if not left[start]:
            continue
        left[start] = False
        todo = [start]
        while todo:
            c = todo.pop()
            if start == c and not edges or 2 * left.sum() < len(some):  # those that are left, one after the other
                some = np.flatnonzero(left)
                flat = np.concatenate([own[c][:0], *(own[u] for u in some)])
                ends = np.cumsum([0, *(len(own[u]) for u in some)])
            has[own[c]] = True
            shared = np.diff(np.concatenate(([0], np.cumsum(has[flat])))[ends])
            has[own[c]] = False
            near = some[left[some] & (shared >= similarity * (sizes[c] + sizes[some] - shared))]
            left[near] = False
            edges += [(c, int(u)) for u in near]
            todo += near.tolist()
    return edges


def block_links(dealt: DataFrame, texts: DataFrame, wide: Wide) -> DataFrame:
    """a, b: fingerprints of a spanning forest of the similar ``texts`` (key, z) in each block of ``dealt`` (s, i, j, t, fp)."""

    def run(batches):
        def links():
            found = np.array([(fps[x], fps[y]) for x, y in set_forest(sets, wide.similarity)], np.int64).reshape(-1, 2)
            return pa.record_batch([pa.array(found[:, 0].copy()), pa.array(found[:, 1].copy())], ["a", "b"])

        now, fps, sets = None, [], []
        for b in batches:
            for *block, fp, z in zip(*(c.to_pylist() for c in b.columns)):
                if block != now and sets:
                    yield links()
                    fps, sets = [], []
                now = block
                fps.append(fp), sets.append(shingle_set(zlib.decompress(z), wide.words))
        if sets:
            yield links()

    both = dealt.join(texts.select(F.col("key").alias("t"), "z").hint("merge"), "t").select("s", "i", "j", "fp", "z")
    return both.repartition("s", "i", "j").sortWithinPartitions("s", "i", "j").mapInArrow(run, "a long, b long")


def likely(pairs: DataFrame, marks: DataFrame, wide: Wide) -> DataFrame:
    """a, b, fa, fb: ``pairs`` (a, b) of several components by ``marks`` (t, fp, root, n, bins) whose bins let them share enough."""

    def run(batches):
        for b in batches:
            na, nb, ba, bb = (b.column(k).to_pylist() for k in ("na", "nb", "ba", "bb"))
            most = np.fromiter(map(most_shared, ba, bb), np.int64, len(ba))
            ok = most >= wide.similarity * (np.array(na, np.int64) + np.array(nb, np.int64) - most)
            yield b.select(["a", "b", "fa", "fb"]).filter(pa.array(ok))

    side = lambda k: marks.select(*(F.col(x).alias(y + k) for x, y in (("t", ""), ("fp", "f"), ("root", "r"), ("n", "n"), ("bins", "b")))).hint("merge")
    both = pairs.distinct().join(side("a"), "a").join(side("b"), "b").filter("ra <> rb")
    return both.select("a", "b", "fa", "fb", "na", "nb", "ba", "bb").mapInArrow(run, "a long, b long, fa long, fb long")


def packed_texts(docs: DataFrame, meant: DataFrame) -> DataFrame:
    """key, z: the compressed texts of the rows of ``docs`` in ``meant`` (key, doc_id, row_key).

    A bitmap of their row keys, bounded in size, drops most other rows before the join.
    """
    size = 1 << min(FILTER_BITS.bit_length() - 1, max(15, (8 * meant.count()).bit_length()))
    x = (F.pmod("row_key", F.lit(size)) + 1).alias("x")
    held = meant.select(x).groupBy(F.bitmap_bucket_number("x").alias("at")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("x")).alias("bits"))
    bits = np.zeros((size >> 15, 4096), np.uint8)
    for r in held.collect():
        bits[r["at"] - 1] = np.frombuffer(r["bits"], np.uint8)
    bits = bits.ravel()

    def run(batches):
        for b in batches:
            at = b.column(1).to_numpy(zero_copy_only=False) & (size - 1)
            b = b.filter(pa.array((bits[at >> 3] >> (at & 7).astype(np.uint8) & 1).astype(bool)))
            z = [zlib.compress(x.as_py() or b"") for x in b.column(2).cast(pa.binary())]
            yield pa.record_batch([b.column(0), b.column(1), pa.array(z, pa.binary())], ["__id", "__key", "z"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    some = docs.select("doc_id", row_key(docs).alias("row_key"), F.col("text").cast("string")).mapInArrow(run, f"__id {kind}, __key long, z binary")
    same = some["__id"].eqNullSafe(meant["doc_id"]) & (some["__key"] == meant["row_key"])
    return some.join(meant.hint("shuffle_hash"), same).select("key", "z").dropDuplicates(["key"])


def similar(pairs: DataFrame, texts: DataFrame, wide: Wide) -> DataFrame:
    """a, b: the fingerprints (fa, fb) of those ``pairs`` (a, b, fa, fb) whose ``texts`` (key, z) share enough shingles."""

    def run(batches):
        known: dict[bytes, np.ndarray] = {}

        def shingles(z):
            if z not in known:
                if len(known) >= 256:
                    known.clear()
                known[z] = shingle_set(zlib.decompress(z), wide.words)
            return known[z]

        for b in batches:
            ok = []
            for x, y in zip(b.column(2), b.column(3)):
                x, y = shingles(x.as_py()), shingles(y.as_py())
                shared = len(np.intersect1d(x, y, assume_unique=True))
                ok.append(shared >= wide.similarity * (len(x) + len(y) - shared))
            yield pa.record_batch(b.columns[:2], ["a", "b"]).filter(pa.array(ok, pa.bool_()))

    side = lambda k: texts.select(F.col("key").alias(k), F.col("z").alias("z" + k)).hint("merge")
    both = pairs.join(side("a"), "a").join(side("b"), "b")
    return both.select("fa", "fb", "za", "zb").mapInArrow(run, "a long, b long")


def similar_links(docs: DataFrame, rows: DataFrame, distinct: DataFrame, edges: DataFrame, wide: Wide, members: int = BUCKET) -> DataFrame:
    """``edges`` of fingerprints, and more of them: the components are then those of all similar texts besides.

    rows: doc_id, fp, row_key of ``docs``; distinct: their fingerprints.
    """
    found = stash(prefixes(docs, wide))
    whose = rows.select("doc_id", "row_key", "fp").distinct().withColumnsRenamed({"doc_id": "__id", "row_key": "__key"})
    same = found["doc_id"].eqNullSafe(F.col("__id")) & (found["row_key"] == F.col("__key"))
    known = found.join(whose.hint("shuffle_hash"), same).select("t", "fp", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_key").alias("at"))
    known = known.groupBy("t", "fp").agg(F.min("at").alias("at"))
    known = stash(known)
    texts = stash(known.groupBy("t").agg(F.min(F.struct("fp", "at")).alias("x")).select("t", "x.fp", "x.at"))
    # equal shingle sets under several fingerprints
    edges = stash(edges.union(known.select("t", F.col("fp").alias("a")).join(texts.select("t", F.col("fp").alias("b")).hint("merge"), "t").filter("a <> b").select("a", "b")))
    buckets = stash(buckets_of(found, wide))

    rooted_texts = texts.select("t", "fp").join(rooted(distinct, edges).hint("merge"), "fp").select("t", "fp", "root")
    marks = stash(rooted_texts.join(found.select("t", "n", "bins").dropDuplicates(["t"]).hint("merge"), "t"))
    unstash(found, known)
    pairs = stash(likely(bucket_pairs(buckets.filter(F.size("m") <= members), wide.similarity), marks, wide))
    # large buckets that lie in several components
    entries = buckets.filter(F.size("m") > members).select("s", F.explode("m.t").alias("t")).join(marks.select("t", "n", "fp", "root").hint("merge"), "t")
    m = F.array_sort(F.collect_list(F.struct("t", "n", "fp"))).alias("m")
    large = entries.groupBy("s").agg(m, F.min("root").alias("least"), F.max("root").alias("most")).filter("least <> most")
    dealt = stash(blocks(large))
    unstash(buckets)
    ends = pairs.select(F.explode(F.array("a", "b")).alias("t")).union(dealt.select("t")).distinct()
    meant = stash(texts.join(ends.hint("merge"), "t").select(F.col("t").alias("key"), "at.doc_id", "at.row_key"))
    packed = stash(packed_texts(docs, meant))
    more = stash(edges.union(similar(pairs, packed, wide).union(block_links(dealt, packed, wide)).filter("a <> b")))
    unstash(texts, marks, pairs, dealt, meant, packed, edges)
    return more


def links(distinct: DataFrame, radius: int = RADIUS, members: int = MEMBERS, blocks: int | None = None) -> DataFrame:
    """a, b: edges whose components are those of all links among ``distinct.fp``."""
    refs = pivots()
    blocks = blocks or _blocks_for(distinct.count(), radius)
    masks = cell_masks(blocks, radius)
    cells = distinct.select(
        "fp", F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.col("fp").bitwiseAND(F.lit(_signed(m))).alias("cell")) for k, m in enumerate(masks)])).alias("c")
    ).select("fp", "c.k", "c.cell")
    sizes = cells.groupBy("k", "cell").agg(F.count("*").alias("n")).filter("n > 1")
    shared = cells.join(sizes.hint("merge"), ["k", "cell"])
    small = shared.filter(F.col("n") <= members).groupBy("k", "cell").agg(F.collect_list("fp").alias("fps")).select("fps")
    pieces = [cell_masks(-(-(FULL & ~m).bit_count() // 4), radius, FULL & ~m) if (FULL & ~m).bit_count() > 12 else [m] for m in masks]
    # a refined cell keeps the coarse cell's bits and all but ``radius`` pieces of its free bits
    fine = F.array(*[F.array(*[F.lit(_signed(f)) for f in p]) for p in pieces])
    big = (
        shared.filter(F.col("n") > members)
        .select("k", "fp", F.posexplode(F.element_at(fine, F.col("k") + 1)).alias("j", "mask"))
        .groupBy("k", "j", F.col("fp").bitwiseAND(F.col("mask")).alias("cell"))
        .agg(F.collect_list("fp").alias("fps"))
        .filter(F.size("fps") > 1)
        .select("fps")
    )

    return _forests(small.unionByName(big), lambda x: forest(x, refs, radius))


def _forests(cells: DataFrame, search) -> DataFrame:
    """a, b: the edges of the cells' forests, each once."""

    def run(batches):
        for b in batches:
            flat = b.column(0).flatten().to_numpy(zero_copy_only=False).view(np.uint64)
            at = 0
            out: list[tuple[int, int]] = []
            for n in b.column(0).value_lengths().to_pylist():
                out += search(flat[at : at + n])
                at += n
            pairs = np.array(out, np.uint64).reshape(-1, 2).view(np.int64)
            yield pa.record_batch([pa.array(pairs.min(1)), pa.array(pairs.max(1))], ["a", "b"])

    return cells.mapInArrow(run, "a long, b long").groupBy("a", "b").agg(F.lit(1).alias("one")).select("a", "b")


def components(edges: DataFrame) -> DataFrame:
    """fp, root: every end of an edge with the least fingerprint it reaches.

    Alternates two steps until nothing changes: each node hands its larger
    neighbours to its least neighbour, then its smaller ones.  Every round is
    written to the shared folder, and the round before it deleted.
    """
    spark = edges.sparkSession
    path = shared_dir(spark)
    now = stash(edges.filter("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")), path)
    before = None
    while True:
        both = now.union(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.filter("v > u").join(low.hint("merge"), "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.filter("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low.hint("merge"), "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct("u", F.col("m").alias("v")))).alias("e")).select("e.*").filter("u <> v").distinct()
        path_next = shared_dir(spark)
        new = stash(small, path_next)
        mark = new.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        unstash(path)
        path, now = path_next, new
        if mark == before:
            return now.select(F.col("u").alias("fp"), F.col("v").alias("root")).union(now.select(F.col("v"), F.col("v")).distinct())
        before = mark


def rooted(distinct: DataFrame, edges: DataFrame) -> DataFrame:
    """``distinct`` with root, the least fingerprint of the component; never null."""
    return distinct.join(components(edges).hint("merge"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))


def near_duplicates(docs: DataFrame, size: int = SHINGLE, radius: int = RADIUS, members: int = MEMBERS) -> DataFrame:
    """doc_id, fp, component_id (the least doc_id of the component), one row per input row."""
    rows = stash(fingerprints(docs, size))
    distinct = stash(rows.groupBy("fp").agg(F.min("doc_id").alias("least")))
    found = rooted(distinct, links(distinct, radius, members))
    least = found.groupBy("root").agg(F.min("least").alias("component_id"))
    named = found.join(least.hint("merge"), "root").select("fp", "component_id")
    out = stash(rows.join(named.hint("merge"), "fp").select("doc_id", "fp", "component_id"))
    unstash(rows, distinct)
    return out


def _of_rows(docs: DataFrame, rows: DataFrame) -> tuple[DataFrame, Column]:
    """``rows`` (doc_id, row_key, more) under names of their own, and the condition that a row of ``docs`` is meant."""
    own = rows.withColumnRenamed("doc_id", "__id").withColumnRenamed("row_key", "__key")
    return own, docs["doc_id"].eqNullSafe(F.col("__id")) & (row_key(docs) == F.col("__key"))


def keep_one(docs: DataFrame, size: int = SHINGLE, radius: int = RADIUS, members: int = MEMBERS, wide: Wide | None = None) -> DataFrame:
    """``docs`` with one row of each component, all columns kept.

    The row with the least id stays, a null id last, and of rows that share it
    the one with the least ``row_key``.  A row is known by its id and that key,
    as an id may be null or occur in several components.  ``wide`` adds links
    between texts that share most of their shingles, whatever the table's size.
    """
    names = docs.columns
    rows = stash(fingerprints(docs, size, row_key(docs)))
    same_rows = rows.groupBy("fp", "doc_id", "row_key").agg(F.count("*").alias("copies"))
    order = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row_key", "copies")
    distinct = stash(same_rows.groupBy("fp").agg(F.min(order).alias("best")))
    edges = stash(links(distinct, radius, members))
    held = [rows, distinct, edges]
    if wide:
        edges = similar_links(docs, rows, distinct, edges, wide, min(members, BUCKET))
        held.append(edges)
    kept = stash(rooted(distinct, edges).groupBy("root").agg(F.min("best").alias("best")).select("best.*"))
    unstash(*held)
    one, same = _of_rows(docs, kept.filter("copies = 1").select("doc_id", "row_key"))
    out = docs.join(one.hint("shuffle_hash"), same, "left_semi")
    several = kept.filter("copies > 1").select("doc_id", "row_key")
    if several.isEmpty():
        return out.select(*names)
    # a row that occurs several times stays once
    several, same = _of_rows(docs, several)
    again = docs.join(several.hint("shuffle_hash"), same, "left_semi").withColumn("__key", row_key(docs))
    return out.select(*names).union(again.dropDuplicates(["doc_id", "__key"]).select(*names))


def op10(spark, sf_dir: str) -> DataFrame:
    from .base import table

    found = near_duplicates(table(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")

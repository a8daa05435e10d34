"""Benchmark decontamination: size-partitioned MinHash containment search.

An item leaks into a document when at least ``share`` of the item's distinct
word shingles occur in it.  Words are runs of letters and digits of the
lower-cased text, shingles have ``SIZE`` words (an item with fewer words is one
shingle as long as the item).

A MinHash signature of a long document says little about a short item: with 30
shingles inside 8,000 the resemblance is below 0.004, and 256 one-row bands
find the item in about 6 of 10 cases only.  The search is therefore one-sided.
Each item keeps its MinHash sketch, the shingles with the least hashes, and is
matched against all hashes of a document.  An item of q shingles needs
r = ceil(share * q) of them, so a document misses at most q - r, and a sketch of
q - r + 1 shingles has one in every document that qualifies: nothing is lost.
Items and documents are partitioned by size class (the binary logarithm of
their shingles); an item meets only documents of its own class and above, as
smaller ones cannot hold r shingles.  Candidates are then verified by counting
the item's distinct shingles, as words and not as hashes, in the document.

Sketches, items, and the candidates found (documents with their items) are
broadcast when they have at most ``BROADCAST`` rows, which is counted, and
joined by a shuffle beyond it.  Work is linear in the text: a passage that many
documents share makes one candidate per document and item.

Defined cases: null and empty texts, and items without a word, never match;
repeated rows (same id and text) give one result; a null id is kept as null;
an item is a pair of item_id and text, so items with a null or reused item_id are
searched one by one and reported under it (the SQL below takes all texts of one
item_id for one item, which is the same while ids are unique);
a text shorter than an item's need never matches; texts of any length are
searched whole; an item that holds exactly its needed shingles matches (ties);
an empty table of documents or items gives no leak; extra columns are ignored by
``leaks`` and kept by ``keep_clean``, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import let, stash, table

SIZE = 5
SHARE = 0.8
#: Most rows of a side that is broadcast.
BROADCAST = 1_000_000
_APART = r"[^\p{L}\p{N}]+"


def plain_words(text: Column) -> Column:
    return F.array_remove(F.split(F.lower(F.coalesce(text.cast("string"), F.lit(""))), _APART), "")


def _shingles(w: Column, size: Column | int, make) -> Column:
    """Array of ``make(words, start, size)`` for each window; empty if there are too few words."""
    n = F.size(w) - size
    return F.when(n < 0, F.array().cast("array<string>" if make is _spelled else "array<bigint>")).otherwise(F.transform(F.sequence(F.lit(0), F.greatest(n, F.lit(0))), lambda i: make(w, i, size)))


def _spelled(w: Column, i: Column, size) -> Column:
    return F.array_join(F.slice(w, i + 1, size), " ")


def _hashed(w: Column, i: Column, size: int) -> Column:
    return F.xxhash64(*[F.get(w, i + k) for k in range(size)])


def hash_words(shingle: Column, size: int) -> Column:
    """The hash that ``_hashed`` gives, from the words of a spelled shingle."""
    return let(F.split(shingle, " "), lambda w: F.xxhash64(*[F.get(w, F.lit(k)) for k in range(size)]))


def item_shingles(items: DataFrame, size: int = SIZE) -> DataFrame:
    """item_key, item_id, n_item (distinct shingles), len (words in each), shingle."""
    key = F.xxhash64(F.col("item_id").isNull(), "item_id", F.col("text").cast("string")).alias("item_key")
    out = items.select(key, "item_id", plain_words(F.col("text")).alias("w")).filter(F.size("w") > 0)
    out = out.withColumn("len", F.least(F.size("w"), F.lit(size)))
    out = out.select("item_key", "item_id", "len", F.array_distinct(_shingles(F.col("w"), F.col("len"), _spelled)).alias("s"))
    return out.select("item_key", "item_id", F.size("s").cast("long").alias("n_item"), "len", F.explode("s").alias("shingle"))


def size_class(n: Column) -> Column:
    return F.floor(F.log2(n.cast("double"))).cast("int")


def need(n_item: Column, share: float = SHARE) -> Column:
    """Fewest shingles that make up ``share`` of the item."""
    return F.ceil(n_item * F.lit(share).cast("decimal(6,4)")).cast("long")


def sketches(shingles: DataFrame, share: float = SHARE, sizes=(SIZE,)) -> DataFrame:
    """item_key, least_class, h: the bottom hashes of each item that suffice."""
    h = None
    for k in sizes:
        h = (F if h is None else h).when(F.col("len") == k, hash_words(F.col("shingle"), k))
    per = shingles.withColumn("h", h).groupBy("item_key", "n_item").agg(F.array_sort(F.collect_set("h")).alias("hs"))
    r = need(F.col("n_item"), share)
    return per.select("item_key", size_class(r).alias("least_class"), F.explode(F.slice("hs", 1, (F.col("n_item") - r + 1).cast("int"))).alias("h"))


def _row_key() -> list[Column]:
    return [F.col("doc_id"), F.xxhash64(F.col("text").cast("string")).alias("text_key")]


def candidates(docs: DataFrame, sketch: DataFrame, sizes=(SIZE,), small: bool = True) -> DataFrame:
    """doc_id, text_key, item_key of documents that share a sketch shingle with an item."""
    w = F.col("w")
    hashes = F.concat(*[_shingles(w, k, _hashed) for k in sizes])
    rows = docs.select(*_row_key(), plain_words(F.col("text")).alias("w")).filter(F.size("w") >= min(sizes))
    rows = rows.select("doc_id", "text_key", size_class(F.size("w") - min(sizes) + 1).alias("class"), F.explode(hashes).alias("h"))
    hit = rows.join(F.broadcast(sketch) if small else sketch, "h").filter("class >= least_class")
    return hit.select("doc_id", "text_key", "item_key").distinct()


def leaks(docs: DataFrame, items: DataFrame, share: float = SHARE, size: int = SIZE) -> DataFrame:
    """doc_id, text_key, item_id, n_item, n_found, containment: every item that a document holds."""
    shingles = item_shingles(items, size)
    per_len = {r["len"]: r["n"] for r in shingles.groupBy("len").agg(F.count("*").alias("n")).collect()}
    sizes, small = tuple(sorted(per_len)) or (size,), sum(per_len.values()) <= BROADCAST
    found = candidates(docs, sketches(shingles, share, sizes), sizes, small)
    per_doc = stash(found.groupBy("doc_id", "text_key").agg(F.collect_set("item_key").alias("items")))
    per_doc = F.broadcast(per_doc) if per_doc.count() <= BROADCAST else per_doc
    wanted = docs.select(*_row_key(), "text").alias("d").join(
        per_doc.alias("c"), (F.col("d.text_key") == F.col("c.text_key")) & F.col("d.doc_id").eqNullSafe(F.col("c.doc_id"))
    )
    w = F.col("w")
    spelled = F.array_distinct(F.concat(*[_shingles(w, k, _spelled) for k in sizes]))
    rows = wanted.select("d.doc_id", "d.text_key", "items", plain_words(F.col("text")).alias("w"))
    rows = rows.select("doc_id", "text_key", "items", F.explode(spelled).alias("shingle"))
    side = F.broadcast(shingles) if small else shingles
    hit = rows.join(side, "shingle").filter(F.array_contains("items", F.col("item_key")))
    out = hit.groupBy("doc_id", "text_key", "item_key", "item_id", "n_item").agg(F.count_distinct("shingle").alias("n_found"))
    out = out.filter(F.col("n_found") >= need(F.col("n_item"), share)).drop("item_key")
    return out.withColumn("containment", F.round(F.col("n_found") / F.col("n_item"), 6))


def keep_clean(docs: DataFrame, items: DataFrame, **how) -> DataFrame:
    """Rows of ``docs`` that hold no item, with their own columns."""
    bad = stash(leaks(docs, items, **how).select(F.col("doc_id").alias("__id"), F.col("text_key").alias("__key")).distinct())
    bad = F.broadcast(bad) if bad.count() <= BROADCAST else bad
    same = docs["doc_id"].eqNullSafe(F.col("__id")) & (F.xxhash64(docs["text"].cast("string")) == F.col("__key"))
    return docs.join(bad, same, "left_anti")


def op7(spark, sf_dir: str) -> DataFrame:
    found = leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "item_id", "n_item", "n_found", "containment")


OP7_SQL = r"""
with item_words as (
    select item_id, list_filter(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> '') as w from benchmark
), item_shingles as (
    select distinct item_id, least(len(w), 5) as k, unnest(list_transform(range(1, len(w) - least(len(w), 5) + 2), lambda i: array_to_string(w[i:i + least(len(w), 5) - 1], ' '))) as shingle
    from item_words where len(w) > 0
), sized as (
    select *, count(*) over (partition by item_id) as n_item from item_shingles
), doc_words as (
    select distinct doc_id, text, list_filter(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+'), lambda x: x <> '') as w from documents
), doc_shingles as (
    select distinct doc_id, text, k, unnest(list_transform(range(1, len(w) - k + 2), lambda i: array_to_string(w[i:i + k - 1], ' '))) as shingle
    from doc_words, (select distinct k from item_shingles) where len(w) >= k
), found as (
    select doc_id, text, item_id, n_item, count(distinct shingle) as n_found
    from doc_shingles join sized using (k, shingle) group by all
)
select doc_id, item_id, n_item, n_found, round(n_found / n_item, 6) as containment
from found where n_found >= ceil(n_item * 0.8::decimal(6,4))
"""

"""BPE encoding and decoding through a distinct-word table.

A text is split at ASCII white space; no normalisation, pre-token or special
token of the vocabulary reaches across it, so the ids of a text are the ids of
its words in order.

1. Split.  Each task cuts its texts into chunks of at most ``CHUNK`` bytes (a
   longer text is a chunk of its own).  A chunk becomes its distinct words and,
   for each text, the word numbers by position.  Both are written once, to a
   table bucketed by chunk.
2. Encode.  The words of all chunks meet by a hash of the word, and each
   distinct word is encoded once (again only when a task has seen more than
   ``MEMO`` others since).  A word that a third of all rows share comes once a
   chunk, so no task gets more than its share.
3. Join.  The ids go back to their chunk and join the word numbers by position;
   the bucketed side of that join is not shuffled.  Decoding joins the ids of
   each distinct word with the id-to-piece table, which the vocabulary bounds
   and which is therefore broadcast.

The vocabulary file's content is read on the driver and broadcast.  Results are
written to the shared folder, and the word table is dropped.

Defined cases: null counts as empty; an empty text, or one of white space only,
has no ids and decodes to ''; a word may be as long as a text, and a text as
long as a task's memory; special tokens' strings in a text become special ids,
as the library has it; repeated rows give repeated results; ties do not occur;
an empty table gives an empty result; extra columns are ignored by the digest
and kept by ``encode`` whatever their names, but for an input column ``ids``,
which the result's replaces.
"""

from __future__ import annotations

import hashlib
import os
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from .base import shared_dir, stash, table, unstash

#: Bytes of text whose words share one numbering.
CHUNK = 1 << 25
#: Least number of word hashes that words are dealt by; a power of two.
BUCKETS = 1 << 10
#: Most words that a task remembers.
MEMO = 1 << 19
VOCABULARY = "word_bpe_49k.json"


def vocabulary(path: str | None = None) -> str:
    """Content of the vocabulary file (by default the public word BPE)."""
    if path is None:
        from rulegauge import _tokenizer_assets

        path = _tokenizer_assets.path(VOCABULARY)
    with open(path, encoding="utf-8") as f:
        return f.read()


def tokenizer(content: str):
    os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
    from tokenizers import Tokenizer

    made = Tokenizer.from_str(content)
    made.no_truncation()
    made.no_padding()
    return made


def pieces(content: str) -> list[str]:
    """The id-to-piece table as a list."""
    made = tokenizer(content)
    n = made.get_vocab_size(with_added_tokens=True)
    return [made.id_to_token(i) or "" for i in range(n)]


def _packed(x: bytes) -> bytes:
    return len(x).to_bytes(4, "little") + pa.compress(x, "zstd", asbytes=True)


def _unpacked(x: bytes) -> bytes:
    return pa.decompress(x[4:], int.from_bytes(x[:4], "little"), "zstd", asbytes=True)


def _halves(x: np.ndarray) -> bytes:
    """Numbers below 2**32 as their lower, then their upper 16 bits, which compress better apart."""
    return (x & 0xFFFF).astype("<u2").tobytes() + (x >> 16).astype("<u2").tobytes()


def _numbers(data: bytes) -> np.ndarray:
    both = np.frombuffer(data, "<u2").reshape(2, -1).astype(np.uint32)
    return both[0] | both[1] << 16


def split(text: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """All words of all texts in order, and where each text's words start (one entry more than texts)."""
    found = pc.ascii_split_whitespace(pc.fill_null(text, ""))
    flat = found.flatten()
    real = pc.binary_length(flat).to_numpy(zero_copy_only=False) > 0  # white space at an end leaves ''
    at = np.concatenate([[0], np.cumsum(real)])[found.offsets.to_numpy() - found.offsets[0].as_py()]
    return flat.filter(pa.array(real)), at


def _runs(size: np.ndarray, room: int, chunk: int) -> list[int]:
    """Ends of runs of texts whose bytes fit ``room`` (the first run), then ``chunk``."""
    ends, used = [], chunk - room
    for i, n in enumerate(size.tolist()):
        if used and used + n > chunk:
            ends.append(i)
            used = 0
        used += n
    return ends


def numbered(docs: DataFrame, rest: list[str], buckets: int, chunk: int = CHUNK) -> DataFrame:
    """Rows of words (chunk, bucket, words), of the words' order (chunk, bucket -1, codes) and of texts (chunk, codes, c0, c1, ...).

    ``rest`` names the columns of ``docs`` that become c0, c1, ...
    """

    def run(batches):
        part, k, held, used = TaskContext.get().partitionId(), 0, [], 0

        def closed():
            """The rows of the chunk that ``held`` makes up."""
            name = (part << 24) + k
            words = pa.concat_arrays([w for w, _, _ in held]).dictionary_encode()
            codes, done = words.indices.to_numpy(zero_copy_only=False).astype("<u4"), 0
            for found, at, own in held:
                c, done = codes[done : done + len(found)], done + len(found)
                data = [_halves(c[a:b]) for a, b in zip(at[:-1].tolist(), at[1:].tolist())]
                yield pa.record_batch([pa.array([name] * len(data), pa.int64()), pa.nulls(len(data), pa.int32()), pa.nulls(len(data), pa.binary()), pa.array(data, pa.binary()), *own], names)
            distinct = words.dictionary.cast(pa.binary()).to_pylist()
            if distinct:
                of = np.fromiter(map(zlib.crc32, distinct), np.uint32, len(distinct)) & np.uint32(buckets - 1)
                order = np.argsort(of, kind="stable").astype("<u4")
                used_buckets, first = np.unique(of[order], return_index=True)
                ends = [*first[1:].tolist(), len(order)]
                slots = order.tolist()
                blobs = [_packed(b" ".join([distinct[s] for s in slots[a:b]])) for a, b in zip(first.tolist(), ends)]
                n = len(blobs) + 1
                yield pa.record_batch(
                    [pa.array([name] * n, pa.int64()), pa.array([-1, *used_buckets.tolist()], pa.int32()), pa.array([None, *blobs], pa.binary()), pa.array([_packed(_halves(order)), *[None] * len(blobs)], pa.binary()), *[pa.nulls(n, t) for t in types]], names
                )

        names, types = ["chunk", "bucket", "words", "codes"], []
        for b in batches:
            if len(names) == 4:
                names += [f"c{i}" for i in range(b.num_columns - 1)]
                types = [c.type for c in b.columns[1:]]
            size = pc.fill_null(pc.binary_length(b.column(0)), 0).to_numpy(zero_copy_only=False)
            lo = 0
            for hi in [*_runs(size, chunk - used, chunk), b.num_rows]:
                if hi > lo:
                    words, at = split(b.column(0).slice(lo, hi - lo))
                    held.append((words, at, [c.slice(lo, hi - lo) for c in b.columns[1:]]))
                    used += int(size[lo:hi].sum())
                if hi < b.num_rows and held:  # the next text no longer fits
                    yield from closed()
                    k, held, used = k + 1, [], 0
                lo = hi
        if held:
            yield from closed()

    kept = docs.select(F.col("text").cast("string").alias("text"), *[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(rest)])
    schema = StructType.fromDDL("chunk long, bucket int, words binary, codes binary")
    for f in kept.schema.fields[1:]:
        schema.add(f.name, f.dataType, True)
    return kept.mapInArrow(run, schema)


def encoded_words(words: DataFrame, content: str) -> DataFrame:
    """chunk, bucket, ids: the number of words, how many ids each has, then the ids; each distinct word is encoded once."""
    held = words.sparkSession.sparkContext.broadcast(content)

    def run(batches):
        made, memo = tokenizer(held.value), {}
        for b in batches:
            out = []
            for x in b.column(2):
                found = _unpacked(x.as_py()).split(b" ")
                if new := [w for w in found if w not in memo]:
                    if len(memo) > MEMO:
                        memo = {}
                        new = found
                    got = made.encode_batch([w.decode() for w in new], add_special_tokens=False)
                    memo.update((w, np.array(e.ids, "<u4").tobytes()) for w, e in zip(new, got))
                ids = [memo[w] for w in found]
                size = np.array([len(ids), *[len(i) // 4 for i in ids]], np.uint32)
                out.append(_packed(_halves(np.concatenate([size, np.frombuffer(b"".join(ids), "<u4")]))))
            yield pa.record_batch([b.column(0), b.column(1), pa.array(out, pa.binary())], ["chunk", "bucket", "ids"])

    return words.repartition("bucket").select("chunk", "bucket", "words").mapInArrow(run, "chunk long, bucket int, ids binary")


class Words:
    """The encoded words of one chunk, by word number."""

    def __init__(self, order: bytes | None, blobs: list[bytes]):
        """``order``: word numbers as the ``blobs`` have them, bucket by bucket."""
        number = _numbers(_unpacked(order)) if order is not None else np.zeros(0, np.uint32)
        flat = [_numbers(_unpacked(b)) for b in blobs]
        if sum(int(x[0]) for x in flat) != len(number):
            raise ValueError("a chunk's words and their ids do not match")
        size = np.concatenate([x[1 : 1 + int(x[0])] for x in flat] or [np.zeros(0, np.uint32)]).astype(np.int64)
        self.ids = np.concatenate([x[1 + int(x[0]) :] for x in flat] or [np.zeros(0, np.uint32)])
        self.size, self.start = np.empty(len(number), np.int64), np.empty(len(number), np.int64)
        self.size[number], self.start[number] = size, np.cumsum(size) - size

    def of(self, codes: np.ndarray) -> np.ndarray:
        """The ids of a text given its word numbers."""
        n = self.size[codes]
        first = np.repeat(self.start[codes] - (np.cumsum(n) - n), n)
        return self.ids[first + np.arange(len(first))].astype(np.int32)

    def lines(self, of: list[bytes]) -> list[bytes]:
        """By word number: what ``of`` has for the word's ids, joined by spaces."""
        each = [of[i] for i in self.ids.tolist()]
        return [each[a] if n == 1 else b" ".join(each[a : a + n]) for a, n in zip(self.start.tolist(), self.size.tolist())]


def _joined(docs: DataFrame, rest: list[str], names: list[str], add: str, made, path: str | None, chunk: int = CHUNK) -> DataFrame:
    """Columns ``rest`` of ``docs`` called ``names``, and those of the DDL ``add`` that ``made(words, codes)`` gives for a chunk's texts."""
    spark = docs.sparkSession
    dealt = int(spark.conf.get("spark.sql.shuffle.partitions"))
    buckets = max(BUCKETS, 1 << (16 * dealt).bit_length())
    where, called = shared_dir(spark), f"words_{uuid.uuid4().hex}"
    rows = numbered(docs, rest, buckets, chunk)
    rows.write.bucketBy(dealt, "chunk").option("path", where).option("compression", "zstd").saveAsTable(called)
    held = spark.table(called)
    kept = [f"c{i}" for i in range(len(rest))]
    ids = encoded_words(held.filter("bucket >= 0"), vocabulary(path))
    texts = held.filter("bucket is null or bucket < 0").select("chunk", "bucket", "codes", *kept)
    schema = StructType([f for f in rows.schema.fields if f.name in kept] + StructType.fromDDL(add).fields)

    def join(left: pa.Table, right: pa.Table) -> pa.Table:
        order = left.filter(pc.is_valid(left.column("bucket"))).column("codes").to_pylist()
        own = left.filter(pc.is_null(left.column("bucket")))
        words = Words(order[0] if order else None, right.sort_by("bucket").column("ids").to_pylist())
        codes = [_numbers(x.as_py()) for x in own.column("codes")]
        return pa.table([*[own.column(c) for c in kept], *made(words, codes)], schema.names)

    out = texts.groupBy("chunk").cogroup(ids.groupBy("chunk")).applyInArrow(join, schema)
    out = stash(out.toDF(*names, *schema.names[len(kept) :]))
    spark.sql(f"DROP TABLE {called}")
    unstash(where)
    return out


def encode(docs: DataFrame, path: str | None = None, chunk: int = CHUNK) -> DataFrame:
    """``docs`` with ``ids array<int>``."""

    def made(words: Words, codes: list[np.ndarray]) -> list[pa.Array]:
        found = [words.of(c) for c in codes]
        at = np.cumsum([0, *map(len, found)])
        return [pa.ListArray.from_arrays(pa.array(at, pa.int32()), pa.array(np.concatenate(found or [np.zeros(0, np.int32)])))]

    rest = [c for c in docs.columns if c != "ids"]
    return _joined(docs, rest, rest, "ids array<int>", made, path, chunk)


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """``encoded`` with ``decoded string``: its ids joined with the id-to-piece table, pieces a space apart."""
    held = encoded.sparkSession.sparkContext.broadcast(pieces(vocabulary(path)))
    names = encoded.columns
    at = names.index("ids")

    def run(batches):
        for b in batches:
            texts = [" ".join(held.value[i] for i in x) if x is not None else None for x in b.column(at).to_pylist()]
            yield pa.record_batch([*b.columns, pa.array(texts, pa.string())], [*names, "decoded"])

    return encoded.mapInArrow(run, encoded.withColumn("decoded", F.lit("")).schema)


def _digest(lines: list[bytes], codes: np.ndarray) -> str:
    made, gap = hashlib.sha256(), b""
    for lo in range(0, len(codes), 1 << 16):
        made.update(gap + b" ".join([lines[c] for c in codes[lo : lo + (1 << 16)].tolist()]))
        gap = b" "
    return made.hexdigest()


def digests(docs: DataFrame, path: str | None = None, chunk: int = CHUNK) -> DataFrame:
    """doc_id, n_tokens, ids_sha256, decoded_sha256."""
    table_of = docs.sparkSession.sparkContext.broadcast([x.encode() for x in pieces(vocabulary(path))])

    def made(words: Words, codes: list[np.ndarray]) -> list[pa.Array]:
        piece = table_of.value
        codes = [c[words.size[c] > 0] for c in codes]
        n = [int(words.size[c].sum()) for c in codes]
        out = []
        for of in ([b"%d" % i for i in range(len(piece))], piece):
            lines = words.lines(of)
            out.append(pa.array([_digest(lines, c) for c in codes], pa.string()))
        return [pa.array(n, pa.int64()), *out]

    return _joined(docs, ["doc_id"], ["doc_id"], "n_tokens long, ids_sha256 string, decoded_sha256 string", made, path, chunk)


def token_counts(docs: DataFrame, path: str | None = None, chunk: int = CHUNK) -> DataFrame:
    """``docs`` without its text, with ``n_words`` and ``n_tokens``."""

    def made(words: Words, codes: list[np.ndarray]) -> list[pa.Array]:
        return [pa.array([len(c) for c in codes], pa.int64()), pa.array([int(words.size[c].sum()) for c in codes], pa.int64())]

    rest = [c for c in docs.columns if c not in ("text", "n_words", "n_tokens")]
    return _joined(docs, rest, rest, "n_words long, n_tokens long", made, path, chunk)


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digests(table(spark, sf_dir, "documents"))

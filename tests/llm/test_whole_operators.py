"""Operators on rows whose ids are null, reused or shared, and on pages with broken markup."""

import zlib

import numpy as np
from pyspark.sql import functions as F

from rulegauge.llm import decontaminate, main_text, near_dup


def test_one_row_of_each_component_whatever_its_id(spark):
    a, b, c, d = (" ".join(f"{w}{i}" for i in range(40)) for w in ("oak", "elm", "fir", "yew"))
    rows = [
        (None, a, None, "x"), (None, b, "x", None), (None, b, None, "x"),  # different texts without an id
        (5, c, None, None), (5, d, None, None), (3, c, None, None),  # an id in two components
        (8, "own words " + a[::-1], "s", None), (8, "own words " + a[::-1], "s", None), (None, "own words " + a[::-1], "s", None),
    ]
    docs = spark.createDataFrame(rows, "doc_id long, text string, p string, q string").withColumn("tags", F.create_map("text", F.array("p", "q")))
    kept = near_dup.keep_one(docs)
    assert kept.columns == docs.columns
    got = sorted((str(r["doc_id"]), r["text"]) for r in kept.collect())
    assert got == sorted([("None", a), ("None", b), ("3", c), ("5", d), ("8", rows[-1][1])])


def test_items_without_or_with_a_reused_id(spark):
    texts = [" ".join(f"{w}{i}" for i in range(15)) for w in "abcdefgh"]  # 11 shingles each
    ids = [None, None, 7, 7, 7, 7, 7, 8]
    items = spark.createDataFrame(list(zip(ids, texts)) + [(8, texts[7])], "item_id long, text string")
    docs = spark.createDataFrame([(i, "before " + t + " after") for i, t in enumerate(texts)] + [(90, texts[2][:30] + " " + texts[3][:30])], "doc_id long, text string")
    got = sorted((r["doc_id"], r["item_id"], r["n_item"], r["n_found"]) for r in decontaminate.leaks(docs, items).collect())
    assert got == [(i, x, 11, 11) for i, x in enumerate(ids)]
    assert [r["doc_id"] for r in decontaminate.keep_clean(docs, items).collect()] == [90]


def text_of(page):
    return [b.text for b in main_text.blocks(page)]


def test_elements_without_end_tag_end_where_the_next_block_begins():
    assert text_of("<p>One</p><datalist><option value=a>x<option value=b>y</datalist><p>Two</p>") == ["One", "Two"]
    assert text_of("<div><button>Menu</div><p>One</p><button>OK</button><p>Two</p>") == ["One", "Two"]
    assert text_of("<div><select><option>a<option>b<p>One</p></div><svg><g>x<p>Two</p>") == ["One", "Two"]
    assert text_of("<p><span><button>Menu</span>One</p><button>A<button>B</button><p>Two</p>") == ["One", "Two"]
    assert text_of("<object>x<object>y</object>z</object><p>One</p>") == ["One"]
    assert text_of("<p>One</p><script>if (a</scripts>) b()</SCRIPT >Two<style>p{}") == ["One", "Two"]


def test_raw_elements_end_at_their_end_tag_behind_characters_that_grow_in_lower_case():
    page = "<html><head><title>" + "İ" * 25 + "</title></head><body><article><p>One</p><script>x</script><p>Two İ</p></article></body></html>"
    assert text_of(page) == ["One", "Two İ"]
    assert [b.main for b in main_text.blocks(page)] == [1, 1]


def test_weights_count_every_block(spark):
    page = "<article>" + "<p>Some words of text, more.</p>" * 1500 + "<h2>Head</h2>" * 300 + "</article><nav>" + "<p>Menu</p>" * 40 + "</nav>"
    pages = spark.createDataFrame([(1, "u", page)], "page_id long, url string, html string")
    found = main_text.blocks(page)
    rows, labels = np.round(main_text.describe(found), 1), np.array(main_text.seeds(found), float)
    assert len(rows) == 1840
    assert np.allclose(main_text.fit(pages), main_text.train(rows, labels), atol=1e-6)


def test_kept_rows_are_not_sent_to_the_driver(spark, monkeypatch):
    def broadcast(df):
        raise AssertionError("a table that grows with the input is marked for broadcast")

    monkeypatch.setattr(near_dup.F, "broadcast", broadcast)
    docs = spark.createDataFrame([(i, f"some words of text {i} and more {i * i}") for i in range(20)] * 2, "doc_id long, text string")
    assert near_dup.keep_one(docs, wide=near_dup.Wide()).count() == 20


def test_similar_texts_link_whatever_the_table_size(spark, monkeypatch):
    rng = np.random.default_rng(5)
    word = lambda: "".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz"), 6))
    texts = []
    for g in range(30):  # short and long texts, one to twenty near copies of each
        base = [word() for _ in range(60 + 5 * g)]
        for _ in range(21 if g % 10 == 0 else 2):
            copy = list(base)
            for at in rng.choice(len(base), int(rng.integers(0, 3)), replace=False):
                copy[at] = word()
            texts.append(" ".join(copy))
    texts += ["three same words", "Three SAME words", "", "other"]
    runs = [set(near_dup.shingle_set(x.encode(), 5).tolist()) for x in texts]
    fps = [near_dup.fingerprint(x.encode()) for x in texts]
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            if (fps[i] ^ fps[j]).bit_count() <= 3 or len(runs[i] & runs[j]) >= 0.8 * len(runs[i] | runs[j]):
                old, new = root[i], root[j]
                root = [min(old, new) if r in (old, new) else r for r in root]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    # few cells and a narrow radius, as for a much larger table
    monkeypatch.setattr(near_dup.Wide, "masks", lambda self, n: [near_dup.FULL])
    monkeypatch.setattr(near_dup.Wide, "radius_for", lambda self, n: 3)
    monkeypatch.setattr(near_dup, "PIVOT_TEXTS", 2, raising=False)
    for members in (4096, 4):
        assert {r["doc_id"] for r in near_dup.keep_one(docs, members=members, wide=near_dup.Wide()).collect()} == set(root)


def test_similar_texts_are_found_with_little_disk(spark):
    rng = np.random.default_rng(8)
    word = lambda: "".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz"), 6))
    texts = []
    for _ in range(20):
        base = [word() for _ in range(1200)]
        for _ in range(10):
            copy = list(base)
            for at in rng.choice(len(base), 8, replace=False):
                copy[at] = word()
            texts.append(" ".join(copy))
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    written = lambda: spark.sparkContext._jsc.sc().statusStore().executorSummary("driver").totalShuffleWrite()
    before = written()
    assert near_dup.keep_one(docs, wide=near_dup.Wide()).count() == 20
    assert written() - before < 6 * sum(map(len, texts))


def test_packed_prefixes_and_texts_lose_nothing(spark):
    rng = np.random.default_rng(9)
    sets = [np.unique(rng.integers(0, 3000, int(rng.integers(1, 400)))).astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) for _ in range(60)]
    sets = [np.sort(s) for s in sets]
    for a in sets:
        for b in sets:
            assert near_dup.most_shared(near_dup.bins(a), near_dup.bins(b)) >= len(np.intersect1d(a, b))
    rows = [(i, len(s), [near_dup._signed(int(x)) for x in s]) for i, s in enumerate(sets)]
    found = spark.createDataFrame(rows + rows[:5], "t long, n int, first array<long>")
    got = sorted(tuple((x["t"], x["n"]) for x in r["m"]) for r in near_dup.buckets_of(found, near_dup.Wide()).collect())
    holders = {}
    for t, n, s in rows:
        for x in s:
            holders.setdefault(x, []).append((t, n))
    assert got == sorted(tuple(v) for v in holders.values() if len(v) > 1)
    docs = spark.createDataFrame([(i if i % 7 else None, None if i == 3 else f"text {i}") for i in range(300)], "doc_id long, text string")
    some = docs.select("doc_id", near_dup.row_key(docs).alias("row_key"), "text").filter("text is null or substr(text, -1) = '4'")
    meant = some.select(near_dup.F.col("row_key").alias("key"), "doc_id", "row_key", near_dup.F.lit(False).alias("again"))
    packed = [zlib.decompress(bytes(r["z"])).decode() for r in near_dup.packed_texts(docs, meant).collect()]
    assert sorted(packed) == sorted(["", *(f"text {i}" for i in range(4, 300, 10))])


def test_large_buckets_make_no_pairs(spark, monkeypatch):
    rng = np.random.default_rng(11)
    word = lambda: "".join(rng.choice(list("abcdefghijklmnopqrstuvwxyz"), 6))
    texts, base = [], [word() for _ in range(120)]
    for _ in range(300):  # about as many link as do not
        copy = list(base)
        for at in rng.choice(len(base), int(rng.integers(1, 5)), replace=False):
            copy[at] = word()
        texts.append(" ".join(copy))
    sets = [near_dup.shingle_set(x.encode(), 5) for x in texts]
    fps = [near_dup.fingerprint(x.encode()) for x in texts]
    root = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            shared = len(np.intersect1d(sets[i], sets[j]))
            if root[i] != root[j] and ((fps[i] ^ fps[j]).bit_count() <= 3 or shared >= 0.8 * (len(sets[i]) + len(sets[j]) - shared)):
                old, new = root[i], root[j]
                root = [min(old, new) if r in (old, new) else r for r in root]
    assert 1 < len(set(root)) < len(texts)
    made = spark.sparkContext.accumulator(0)
    likely = near_dup.likely

    def counted(pairs, marks, wide):
        made.add(pairs.count())
        return likely(pairs, marks, wide)

    monkeypatch.setattr(near_dup, "likely", counted)
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for chunk in (1 << 20, 1 << 16):  # one block, and every two chunks in a block
        monkeypatch.setattr(near_dup, "CHUNK", chunk)
        assert {r["doc_id"] for r in near_dup.keep_one(docs, wide=near_dup.Wide()).collect()} == set(root)
    assert made.value < 10 * len(texts)


def test_places_in_prefixes_discard_no_similar_pair(spark):
    rng = np.random.default_rng(12)
    sets = []
    for _ in range(12):
        base = rng.integers(0, 1 << 63, 200).astype(np.uint64)
        sets += [np.unique(np.concatenate((base[: int(rng.integers(170, 201))], rng.integers(0, 1 << 63, int(rng.integers(0, 25))).astype(np.uint64)))) for _ in range(8)]
    rows = [(i, len(s), s[: len(s) - -(-len(s) * 4 // 5) + 1].view(np.int64).tolist()) for i, s in enumerate(sets)]
    found = spark.createDataFrame(rows, "t long, n int, first array<long>")
    pairs = {(r["a"], r["b"]) for r in near_dup.bucket_pairs(near_dup.buckets_of(found, near_dup.Wide()), 0.8).collect()}
    shared = {(i, j): len(np.intersect1d(sets[i], sets[j])) for j in range(len(sets)) for i in range(j)}
    alike = {(i, j) for (i, j), k in shared.items() if k >= 0.8 * (len(sets[i]) + len(sets[j]) - k)}
    assert alike <= pairs and len(alike) > 50 and len(pairs) < sum(k > 0 for k in shared.values())
    forest = near_dup.set_forest(sets, 0.8)
    root = list(range(len(sets)))
    for links in (forest, alike):
        for i, j in links:
            root = [root[j] if r == root[i] else r for r in root]
        assert len(set(root)) == len(sets) - len(forest)
    assert all((min(e), max(e)) in alike for e in forest)

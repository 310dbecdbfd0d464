"""Operators against plain versions, and on odd rows."""

import collections
import random
import zlib

import duckdb
import numpy as np
import pyarrow as pa
import pytest
import regex

from tradeoff_ranges.llm import counting, decontam, embeddings, html_blocks, html_extract, langid, neardup, packing, quality, registry, sharding, tokens
from tradeoff_ranges.llm import textvec as tv
from tradeoff_ranges.llm.blocks import looked_up
from tradeoff_ranges.llm.components import components

SF = "/root/testdata/sf0.001"
BIG = "/root/testdata/sf0.01"


def naive_set(t):
    w = regex.findall(r"[\p{L}\p{N}\p{M}]+", (t or "").lower())
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def roots(n, links):
    p = list(range(n))

    def find(x):
        while p[x] != x:
            x = p[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        p[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


def test_words_and_shingles():
    texts = ["", "Hello  wörld", "a b c d e f", "A B c d E", "x", "é é", "1 2 3 4 5 6 7 8 9"] + [" ".join("ab cd ef gh ij".split() * 3)]
    for part, t in zip(tv.shingles(texts), texts, strict=True):
        assert len(part) == len(naive_set(t))
    assert (tv.shingles(texts)[3] == np.intersect1d(tv.shingles(texts)[2], tv.shingles(texts)[3])).all()


def test_weighted_dart_signatures_estimate_weighted_jaccard():
    rng = np.random.default_rng(1)
    e = rng.integers(0, 1 << 62, 300, np.int64).astype(np.uint64)
    wa, wb = rng.random(200) * 4, rng.random(200) * 4
    a, b = e[:200], e[100:]
    sig = neardup.signatures([a, b], 2048, [wa, wb])
    va, vb = np.zeros(300), np.zeros(300)
    va[:200], vb[100:] = wa, wb
    want = np.minimum(va, vb).sum() / np.maximum(va, vb).sum()
    assert abs((sig[0] == sig[1]).mean() - want) < 0.04
    assert (neardup.signatures([a], 64) == neardup.signatures([a[::-1], b], 64)[0]).all()


def test_near_duplicates_equal_brute_force(spark):
    docs = spark.read.parquet(f"{BIG}/documents.parquet")
    rows = [(r["doc_id"], naive_set(r["text"])) for r in docs.orderBy("doc_id").collect()]
    owners = collections.defaultdict(list)
    for i, (_, s) in enumerate(rows):
        for x in s:
            owners[x].append(i)
    shared = collections.Counter((a, b) for m in owners.values() for k, a in enumerate(m) for b in m[k + 1 :])
    links = [(a, b) for (a, b), c in shared.items() if c >= 0.8 * (len(rows[a][1]) + len(rows[b][1]) - c) - 1e-9]
    want = {rows[i][0]: rows[k][0] for i, k in enumerate(roots(len(rows), links))}
    got = {r["doc_id"]: r["class_id"] for r in neardup.classes(docs).collect()}
    assert got == want


def test_near_duplicates_of_odd_rows(odd_docs, no_docs):
    rows = neardup.classes(odd_docs).collect()
    assert len(rows) == odd_docs.count()
    by = collections.defaultdict(list)
    for r in rows:
        by[r["doc_id"]].append(r)
    for k in range(5):
        assert by[100 + k][0]["class_id"] == k and not by[100 + k][0]["kept"]
        assert by[205 - 5 + k][0]["class_id"] == 5 + k
    assert all(by[k][0]["kept"] for k in (300, 301, 302, 303, 304, 306)) and not by[305][0]["kept"] and by[307][0]["class_id"] == 306
    assert {r["class_id"] for r in by[400]} == {0} and not any(r["kept"] for r in by[400])
    kept = neardup.keep_first(odd_docs)
    assert kept.columns == odd_docs.columns and kept.count() == sum(r["kept"] for r in rows)
    assert neardup.classes(no_docs).count() == neardup.keep_first(no_docs).count() == 0


def test_blocks_find_links_that_the_hub_misses(spark):
    r = random.Random(2)
    words = ["".join(r.choices("abcdefghij", k=5)) for _ in range(400)]
    a = words[:100]
    texts = [" ".join(a), " ".join(a[:92] + words[100:108]), " ".join(words[200:204] + a[4:92] + words[100:108]), " ".join(words[300:304] + a[4:92] + words[100:108])]
    docs = spark.createDataFrame([(k, t) for k, t in enumerate(texts)], "doc_id long, text string")
    sets = [naive_set(t) for t in texts]
    links = [(i, j) for i in range(4) for j in range(i) if len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j])]
    assert {x["doc_id"]: x["class_id"] for x in neardup.classes(docs).collect()} == dict(enumerate(roots(4, links)))


def test_components(spark):
    r = random.Random(5)
    links = [(r.randint(0, 60), r.randint(0, 60)) for _ in range(45)] + [(100 + k, 101 + k) for k in range(20)]
    got = {x["node"]: x["component"] for x in components(spark.createDataFrame(links, "a long, b long")).collect()}
    want = roots(130, links)
    assert got == {n: want[n] for ab in links for n in ab if ab[0] != ab[1]}


def test_language_model_on_held_out_rows(spark):
    docs = spark.read.parquet(f"{BIG}/documents.parquet")
    got = langid.predict(docs, langid.fit(docs)).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert sum(r["lang"] == r["lang_pred"] for r in got) >= 0.98 * len(got)
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2) for r in got)


def test_language_of_odd_rows(odd_docs, no_docs):
    model = langid.fit(odd_docs)
    rows = langid.predict(odd_docs, model).collect()
    assert len(rows) == odd_docs.count() and {r["lang_pred"] for r in rows} == {"und", "xx", "yy"}
    assert all(r["lang_pred"] == "und" and r["score"] == 0 for r in rows if r["doc_id"] in (300, 301, 302, 303, 304, 305))
    assert langid.keep_identified(odd_docs, model).columns == odd_docs.columns
    assert langid.predict(no_docs, langid.fit(no_docs)).count() == 0
    assert {r["lang_pred"] for r in langid.predict(odd_docs, langid.fit(no_docs)).collect()} == {"und"}


def test_quality_keeps_good_and_drops_bad(spark):
    docs, labels = spark.read.parquet(f"{BIG}/documents.parquet"), spark.read.parquet(f"{BIG}/labels.parquet")
    got = quality.resample(docs, labels)[0].join(labels, "doc_id").collect()
    good, bad = [r["selected"] for r in got if r["quality"] == 1], [r["selected"] for r in got if r["quality"] == 0]
    assert sum(good) >= 0.99 * len(good) and sum(bad) <= 0.2 * len(bad)


def test_quality_on_odd_rows_and_exact_k(spark, odd_docs, no_docs):
    labels = spark.createDataFrame([(k, int(k % 5 > 0), None) for k in range(20)] + [(None, 1, 1), (3, None, 0)], "doc_id long, quality int, toxic int")
    rows, (ratio, cut) = quality.resample(odd_docs, labels, k=10)
    rows = rows.collect()
    assert len(rows) == odd_docs.count()
    sums = sorted((r["perturbed"] for r in rows), reverse=True)
    assert {r["perturbed"] for r in rows if r["selected"]} == {s for s in sums if s >= sums[9]}
    assert quality.keep_selected(odd_docs, ratio, cut).count() == sum(r["selected"] for r in rows)
    assert all(r["selected"] for r in quality.resample(odd_docs, labels.limit(0))[0].collect())
    assert quality.resample(no_docs, labels)[0].count() == 0
    values = spark.createDataFrame([(v,) for v in (5, -7, 1 << 50, 0, 5, -(1 << 40))], "v long")
    assert [quality.kth_largest(values, "v", k) for k in range(1, 7)] == [1 << 50, 5, 5, 0, -7, -(1 << 40)]


def test_decontamination_equals_brute_force(spark):
    docs, items = spark.read.parquet(f"{BIG}/documents.parquet"), spark.read.parquet(f"{BIG}/benchmark.parquet")
    sets = [(r["item_id"], naive_set(r["text"])) for r in items.collect()]
    want = {(r["doc_id"], i) for r in docs.collect() for s in [naive_set(r["text"])] for i, q in sets if len(q & s) >= 0.8 * len(q)}
    assert {(r["doc_id"], r["item_id"]) for r in decontam.hits(docs, items).collect()} == want
    assert {(r["doc_id"], r["item_id"]) for r in decontam.hits(docs, items, block_bytes=2000).collect()} == want
    assert want and decontam.keep_clean(docs, items).count() == docs.count() - len({d for d, _ in want})


def test_decontamination_of_odd_rows(spark, odd_docs, no_docs):
    text = odd_docs.where("doc_id = 3").first()["text"].upper().replace(" ", ", ")
    items = spark.createDataFrame([(1, text), (2, None), (3, ""), (4, "ka lo"), (None, text)], "item_id long, text string")
    found = decontam.hits(odd_docs, items).collect()
    assert {(r["doc_id"], r["item_id"]) for r in found} == {(3, 1), (103, 1), (3, None), (103, None)}
    clean = decontam.keep_clean(odd_docs, items)
    assert clean.columns == odd_docs.columns and clean.count() == odd_docs.count() - 2
    assert decontam.hits(no_docs, items).count() == 0 == decontam.hits(odd_docs, items.limit(0)).count()


@pytest.mark.parametrize("q", range(1, 300, 7))
def test_sketch_size_is_enough(q):
    for t in (0.5, 0.8, 1.0):
        m = decontam.sketch_size(q, t)
        assert m == q or q - m < t * q


ALPHABET = list("ab'stremvld  \n\t19²Ⅻéß<|>!?-_ÀΣİ́ ​　中🙂A\x1c\x85") + ["s", "'s", "'re", "'ll ", "'tis", "<|endoftext|>", "<|startoftext|>", "''s", " 's", "  "]


def test_tokenizer_output_is_exact():
    r = random.Random(1)
    texts = ["".join(r.choices(ALPHABET, k=r.randint(0, 40))) for _ in range(4000)] + ["", "'", " '", "a" * 5000]
    low, byte = tokens.default_path("word_bpe_49k.json"), tokens.default_path("byte_bpe_50k.json")
    want = [x.ids for x in tokens.library(low).encode_batch(texts, add_special_tokens=False)]
    flat, at = tokens.encode_lower(texts, low)
    assert [flat[at[i] : at[i + 1]].tolist() for i in range(len(texts))] == want
    assert counting.count_texts(texts, byte).tolist() == [len(x.ids) for x in tokens.library(byte).encode_batch(texts, add_special_tokens=False)]


def test_prefix_scan_equals_stepping():
    r = np.random.default_rng(0)
    symbol = r.integers(0, 8, 1000).astype(np.uint8)
    symbol[0] += counting.BEGIN
    state, want = 0, []
    for s in symbol:
        want.append(counting.NEW[state, s])
        state = counting.GO[state, s]
    for chunk in (1, 7, 64, 2000):
        assert (counting.token_starts(symbol, chunk=chunk) == want).all()


def test_packing_and_counts_of_odd_rows(odd_docs, no_docs):
    rows = packing.pieces(odd_docs).collect()
    path = tokens.default_path("word_bpe_49k.json")
    docs = collections.Counter((r["doc_id"], r["text"]) for r in odd_docs.collect())
    by = collections.defaultdict(list)
    for r in rows:
        assert r["length"] <= 4096 and r["length"] & (r["length"] - 1) == 0 and len(r["ids"]) == 4 * r["length"] and r["offset"] == 0
        by[r["doc_id"]].append(r)
    assert len({r["sequence_id"] for r in rows}) == len(rows)
    for (doc, text), n in docs.items():
        if doc is not None and n == 1:
            own = sorted(by[doc], key=lambda r: r["start"])
            assert [r["start"] for r in own] == np.cumsum([0] + [r["length"] for r in own])[:-1].tolist()
            ids = np.frombuffer(b"".join(bytes(r["ids"]) for r in own), "<u4").tolist()
            assert ids == tokens.library(path).encode(text or "", add_special_tokens=False).ids + [2]
    assert packing.pieces(no_docs).count() == 0 == counting.count(no_docs).count()
    byte = tokens.library(tokens.default_path("byte_bpe_50k.json"))
    for r, d in zip(counting.count(odd_docs).collect(), odd_docs.collect(), strict=True):
        n = len(byte.encode(d["text"] or "", add_special_tokens=False).ids)
        assert (r["n_tokens"], r["n_bytes"], r["over_limit"]) == (n, len((d["text"] or "").encode()), n > 512)


@pytest.mark.parametrize("n", [1, 5, 4095, 4096, 4097, 12288, 70001])
def test_binary_lengths(n):
    parts = packing.piece_lengths(n)
    assert sum(parts) == n and sorted(parts, reverse=True) == parts and max(parts) <= 4096


def test_sharding(spark, odd_docs, no_docs):
    rows = sharding.assign(spark.read.parquet(f"{BIG}/documents.parquet")).collect()
    load, slots = collections.Counter(), collections.defaultdict(list)
    for r in rows:
        load[r["shard"]] += r["size"]
        slots[r["shard"]].append(r["slot"])
    assert len(load) == 40 and max(load.values()) < 1.02 * min(load.values())
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    odd = sharding.assign(odd_docs, shards=3).collect()
    assert len(odd) == odd_docs.count() and {r["size"] for r in odd if r["doc_id"] in (300, 302)} == {16}
    for r in odd:
        if r["doc_id"] == 304:
            assert r["text_crc32"] == zlib.crc32(b"!!! ???") and r["size"] == 23
    assert sharding.assign(no_docs).count() == 0


@pytest.mark.parametrize("law", ["even", "lognormal"])
def test_one_more_shard_moves_little(law):
    rng = np.random.default_rng(3)
    sizes = np.full(1 << 16, 1000) if law == "even" else np.exp(rng.normal(7, 1.2, 1 << 16)).astype(int) + 1
    loads = dict(enumerate(sizes.tolist()))
    before, after = (np.array(sharding.place(loads, n, 1 << 16, 1024, 0.0005)) for n in (40, 41))
    assert sizes[before != after].sum() < 2 / 41 * sizes.sum()  # ideal: 1 / 41
    for where, n in ((before, 40), (after, 41)):
        assert np.bincount(where, sizes, n).max() <= max(1.0005 * sizes.sum() / n, sizes.sum() / n + sizes.max())


def test_shard_loads_keep_the_bound():
    r = random.Random(6)
    for shards in (1, 2, 5, 40):
        loads = {a: r.choice([0, 1, 5, 100, 5000]) for a in r.sample(range(256), 120)} | {7: 90_000}
        load = collections.Counter()
        for arc, shard in enumerate(sharding.place(loads, shards, 256, 16, 0.01)):
            load[shard] += loads.get(arc, 0)
        mean = sum(loads.values()) / shards
        assert max(load.values()) <= max(1.01 * mean, mean + 90_000)
    ring, owners = sharding._ring(5, 16)  # with room everywhere an arc is at home
    where = sharding.place(dict.fromkeys(range(256), 1), 5, 256, 16, 10)
    assert where == [owners[next((k for k, p in enumerate(ring) if p >= (a << 64) // 256), 0)] for a in range(256)]


def test_shards_of_odd_rows(odd_docs):
    rows = sharding.assign(odd_docs, shards=3).collect()
    assert {r["law"] for r in rows} == {"bytes"} and {r["grown_shard"] for r in rows} == {None}
    slots = collections.defaultdict(list)
    for r in rows:
        slots[r["shard"]].append(r["slot"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sorted((r["doc_id"] is None, r["doc_id"], r["size"], r["text_crc32"]) for r in rows) == sorted((r["doc_id"] is None, r["doc_id"], 16 + len((r["text"] or "").encode()), zlib.crc32((r["text"] or "").encode())) for r in odd_docs.collect())
    twice = [r["shard"] for r in rows if r["doc_id"] == 400]
    assert len(twice) == 2 and len(set(twice)) == 1


def test_vector_links_equal_brute_force(spark):
    rng = np.random.default_rng(4)
    base = rng.standard_normal((30, 16))
    rows, k = [], 0
    for v in base:
        for noise in (0, 0, 0.02, 0.04, 0.05, 0.06):
            rows.append((k, (v + noise * rng.standard_normal(16)).astype(np.float32).tolist(), int(k % 2) if noise > 0.05 else 0, "x"))
            k += 1
    rows += [(1000, None, 0, "x"), (1001, [0.0] * 16, 0, "x"), (1002, [float("nan")] + [1.0] * 15, 0, "x"), (1003, [None] + [1.0] * 15, 0, "x"), (1004, rows[0][1], None, "x"), (1005, [], 0, "x"), (1006, [float("inf")] * 16, 0, "x"), (1007, [1.0, 2.0], 0, "x"), (1008, [3 * x for x in rows[0][1]], 0, "x"), (0, rows[0][1], 0, "x")]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int, node string")
    got = sorted((r["vec_id"], r["n_links"], r["component_id"], r["kept"]) for r in embeddings.links(df, limit=16).collect())
    sound = [r[2] is not None and bool(r[1]) and None not in r[1] and np.isfinite(r[1]).all() and np.any(r[1]) for r in rows]
    links = []
    for i in range(len(rows)):
        for j in range(i):
            if sound[i] and sound[j] and rows[i][2] == rows[j][2] and len(rows[i][1]) == len(rows[j][1]):
                a, b = np.array(rows[i][1], np.float32).astype(float), np.array(rows[j][1], np.float32).astype(float)
                if a @ b / np.linalg.norm(a) / np.linalg.norm(b) >= 0.98:
                    links.append((j, i))
    n = collections.Counter(x for ab in links for x in ab)
    root = roots(len(rows), links)
    least = {k: min(rows[i][0] for i in range(len(rows)) if root[i] == k) for k in set(root)}
    assert got == sorted((rows[i][0], n[i], least[root[i]], rows[i][0] == least[root[i]]) for i in range(len(rows)))
    assert embeddings.links(df.limit(0)).count() == 0


def test_vector_links_of_the_whole_table(spark):
    df = spark.read.parquet(f"{BIG}/embeddings.parquet")
    rows = [r for r in df.select("vec_id", "label", "embedding").collect() if r["label"] is not None and r["embedding"] and None not in r["embedding"] and np.isfinite(r["embedding"]).all() and np.any(r["embedding"])]
    x = np.array([r["embedding"] for r in rows], np.float32).astype(float)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    labels = np.unique([r["label"] for r in rows], return_inverse=True)[1]
    near = (x @ x.T >= 0.98) & (labels[:, None] == labels[None, :])
    got = {r["vec_id"]: r for r in embeddings.links(df).collect()}
    root = roots(len(rows), np.argwhere(np.triu(near, 1)).tolist())
    assert len(got) == df.count()
    for i, r in enumerate(rows):
        assert got[r["vec_id"]]["n_links"] == near[i].sum() - 1
        assert got[r["vec_id"]]["component_id"] == min(rows[k]["vec_id"] for k in range(len(rows)) if root[k] == root[i])


def test_vectors_in_one_bucket_by_chance_are_told_apart():
    x = [[1.0, 0.0], [1.0, 0.0], [1.0, 0.01], [1.0, 0.0, 0.0]]
    rows = pa.table({"node": [0, 1, 2, 3], "copies": [1] * 4, "chunk": [0] * 4, "lo": [0] * 4, "hi": [0] * 4, "table": [0] * 4, "keys": [[5]] * 4, "embedding": x, "bucket": [9] * 4, "label": ["a", "b", "b", "b"], "dim": [2, 2, 2, 3]})
    out = pa.Table.from_batches(embeddings._judge_stream(rows.to_batches(max_chunksize=1), 0.98)).to_pylist()
    assert sorted((r["node"], r["n_links"]) for r in out) == [(1, 1), (2, 1)]


def test_lookup_of_hot_and_null_keys(spark):
    rows = spark.createDataFrame([(i, None if i % 5 == 0 else 7 if i % 2 else i) for i in range(2000)], "i long, k long")
    sizes = rows.where("k is not null").groupBy("k").count()
    for n in (1, 2000, 10**7):
        left = {(r["i"], r["count"]) for r in looked_up(rows, sizes.where("k % 4 != 2"), ["k"], "count", n).collect()}
        assert left == {(i, None if i % 5 == 0 or i % 4 == 2 else 800 if i % 2 else 1) for i in range(2000)}
        assert looked_up(rows, sizes, ["k"], "count", n, "inner").count() == 1600


def test_main_text(spark):
    html = '<html><body><header>Site</header><nav><ul><li><a href="/a">Home</a></li></ul></nav><article><h1>A &amp; B</h1><p>First   para&nbsp;graph, long enough to read as text of an article.</p><script>x="</p>"</script><p>Second <b>bold</b><br>line of the article, which goes on for some words more.<p>Third one of it, and that is the end of the whole article here.</article><footer>&copy; 2024 someone</footer></body></html>'
    df = spark.createDataFrame([(1, "u", html, "x"), (2, None, None, "x"), (3, "u", "", "x"), (None, "u", "<div", "x"), (1, "u", html, "x")], "page_id long, url string, html string, text string")
    rows = html_extract.extract(df).collect()
    assert len(rows) == 5 and [r["text"] for r in rows if r["page_id"] in (2, 3)] == ["", ""]
    want = "A & B\n\nFirst para graph, long enough to read as text of an article.\n\nSecond bold line of the article, which goes on for some words more.\n\nThird one of it, and that is the end of the whole article here."
    assert [r["text"] for r in rows if r["page_id"] == 1] == [want, want] and rows[0]["n_chars"] == len(want)
    assert html_extract.extract(df.limit(0)).count() == 0
    pages = duckdb.sql(f"select html from '{BIG}/pages.parquet'").fetchall()
    good = sum(t == "\n\n".join(b.text for b in html_blocks.blocks(h) if "article" in [p.split()[0] for p in b.path]) for (h,) in pages for t, *_ in html_extract.main_texts([h], html_extract.trained()))
    assert good >= 0.97 * len(pages)


def test_block_labeller_on_unseen_layouts():
    from tradeoff_ranges.llm.html_pages import page

    wrong = alone = total = 0
    for seed in range(50_000, 50_150):
        html, labels = page(seed)
        found = html_blocks.blocks(html)
        if len(found) == len(labels):
            wrong += (html_extract.label([found], html_extract.trained())[0] != np.array(labels, bool)).sum()
            alone += (np.concatenate(html_extract.label([[b] for b in found], html_extract.trained())) != np.array(labels, bool)).sum()
            total += len(labels)
    assert wrong < 0.02 * total and alone > 2 * wrong  # the rest of the page helps to judge a block


def test_pages_of_many_blocks_are_read_in_slices(monkeypatch):
    from tradeoff_ranges.llm.html_pages import page

    pages = [html_blocks.blocks(page(seed)[0]) for seed in range(60_000, 60_020)]
    whole = html_extract.label(pages, html_extract.trained())
    monkeypatch.setattr(html_extract, "STEP_BLOCKS", 7)
    assert all((a == b).all() for a, b in zip(whole, html_extract.label(pages, html_extract.trained()), strict=True))


def test_pipeline_stages(spark):
    import corpus_pipeline as cp

    docs = spark.read.parquet(f"{SF}/documents.parquet")
    kept = docs
    for name, stage in cp.STAGES[:-1]:
        before = kept
        kept = stage(spark, before, SF).cache()
        assert kept.columns == docs.columns and kept.count() <= before.count(), name
    ids = {r["doc_id"] for r in kept.select("doc_id").collect()}
    packed = cp.run(spark, SF).collect()
    assert {r["doc_id"] for r in packed} == ids
    bench = spark.read.parquet(f"{SF}/benchmark.parquet")
    assert decontam.hits(kept, bench).count() == 0 and not [r for r in neardup.classes(kept).collect() if not r["kept"]]


def test_every_operator_is_registered():
    assert [int(k[2 : k.index("_")]) for k in registry.QUERIES] == list(range(1, 11))

"""Models and placements against plain recomputations, row by row."""

import collections
import math
import zlib

import numpy as np
import pytest
import regex

from tradeoff_ranges.llm import langid, quality, sharding
from tradeoff_ranges.llm import textvec as tv

SF = "/root/testdata/sf0.001"


def plain_features(text, buckets):
    """Cells of a text's unigrams and bigrams, one token after the other."""
    tokens = regex.findall(r"[\p{L}\p{N}\p{M}]+|[^\p{L}\p{N}\p{M}\s]+", text or "")
    h = [int(tv.span_hash(tv.encode([t])[0], np.array([0]), np.array([len(t)]))[0]) for t in tokens]
    pairs = [0 if a == b else int(tv.mix(np.array([(a * 0x9E3779B97F4A7C15 + b) % 2**64], np.uint64))[0]) for a, b in zip(h, h[1:])]
    return [x % buckets for x in h + pairs]


def plain_ratio(rows, good, buckets, prior=2.0):
    raw, target = collections.Counter(range(buckets)), collections.Counter()
    for doc_id, cells in rows:
        raw.update(cells)
        if doc_id in good:
            target.update(cells)
    n, m = raw.total(), target.total()
    share = [raw[c] / n for c in range(buckets)]
    return [math.log((target[c] + prior * buckets * share[c]) / (m + prior * buckets) / share[c]) for c in range(buckets)]


def test_importance_weights_equal_plain_counts(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    buckets = 512
    sample = quality.labelled(labels, 20_000)
    folds = {r["doc_id"]: (r["good"], r["fold"]) for r in sample.collect()}
    rows = [(r["doc_id"], plain_features(r["text"], buckets)) for r in docs.collect()]
    ratios = quality.fit(docs, sample, buckets)
    got = {r["doc_id"]: r for r in quality.weigh(docs, ratios, sample).collect()}
    assert len(got) == len(rows)
    good = {d for d, (g, _) in folds.items() if g}
    without = [plain_ratio(rows, {d for d in good if folds[d][1] != f}, buckets) for f in range(quality.FOLDS)]
    ratio = plain_ratio(rows, good, buckets)
    for doc_id, cells in rows:
        assert got[doc_id]["log_weight"] == pytest.approx(sum(ratio[c] for c in cells), abs=1e-6)
        assert got[doc_id]["good"] == folds.get(doc_id, (None,))[0]
        if doc_id in folds:
            assert got[doc_id]["held_weight"] == pytest.approx(sum(without[folds[doc_id][1]][c] for c in cells), abs=1e-6)
        else:
            assert got[doc_id]["held_weight"] is None


def test_selection_is_the_k_largest_of_weight_and_noise(spark):
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    rows = quality.resample(docs, labels, k=60)[0].collect()
    best = sorted((r["perturbed"] for r in rows), reverse=True)[:60]
    assert sorted((r["perturbed"] for r in rows if r["selected"]), reverse=True) == best
    noise = [r["perturbed"] / quality.SCALE - r["log_weight"] for r in rows]
    assert abs(np.mean(noise) - 0.5772) < 0.4  # Euler's constant is the mean of Gumbel noise


def plain_cells(text, buckets):
    x = "".join(c if c.isalpha() else " " for c in text.lower())
    out = []
    for order in (1, 2, 3):
        for i in range(len(x) - order + 1):
            h = 0
            for c in x[i : i + order]:
                h = (h * 0x01000193 + ord(c)) % 2**32
            h = ((h ^ (h >> 15)) * 0x9E3779B1) % 2**32
            out.append(h >> (32 - (buckets.bit_length() - 1)))
    return out


def test_language_equals_plain_naive_bayes(spark):
    buckets, smoothing = 1 << 10, 0.5
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    rows = [(r["doc_id"], plain_cells(r["text"] or "", buckets), r["lang"], any(c.isalpha() for c in r["text"] or "")) for r in docs.collect()]
    counts, texts = collections.defaultdict(collections.Counter), collections.Counter()
    for doc_id, cells, lang, letters in rows:
        if lang is not None and zlib.crc32(str(doc_id).encode()) % 4 != 2:
            counts[lang].update(cells)
            texts[lang] += letters
    names = sorted(counts)
    logs = {x: [math.log((counts[x][c] + smoothing) / (counts[x].total() + smoothing * buckets)) for c in range(buckets)] for x in names}
    got = {r["doc_id"]: r for r in langid.predict(docs, langid.fit(docs, buckets=buckets)).collect()}
    assert len(got) == len(rows)
    for doc_id, cells, _, letters in rows:
        score = [math.log((texts[x] + 1) / (texts.total() + len(names))) + sum(logs[x][c] for c in cells) for x in names]
        if not letters:
            assert (got[doc_id]["lang_pred"], got[doc_id]["score"]) == ("und", 0)
            continue
        ranked = sorted(score, reverse=True)
        if len(ranked) < 2 or ranked[0] - ranked[1] > 0.05:  # single precision decides nearer ones
            assert got[doc_id]["lang_pred"] == names[score.index(ranked[0])]
            assert got[doc_id]["score"] == pytest.approx(1 / sum(math.exp(s - ranked[0]) for s in score), abs=0.01)


def test_shards_equal_a_plain_ring(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    arcs, shards, virtual, slack = 64, 5, 8, 0.05
    rows = docs.selectExpr("doc_id", "text", f"pmod(xxhash64(doc_id, text), {arcs}) AS arc").collect()
    size = {r["doc_id"]: len((r["text"] or "").encode()) + 16 for r in rows}
    loads = collections.Counter()
    for r in rows:
        loads[r["arc"]] += size[r["doc_id"]]
    points = sorted(zip(*sharding._ring(shards, virtual), strict=True))
    load, owner = collections.Counter(), {}
    cap = loads.total() / shards * (1 + slack)
    for arc, n in sorted(loads.items(), key=lambda x: (-x[1], x[0])):
        clockwise = [s for p, s in points if p >= (arc << 64) // arcs] + [s for _, s in points]
        room = [s for s in clockwise if load[s] + n <= cap] or [s for s in clockwise if load[s] <= loads.total() // shards]
        owner[arc] = room[0]
        load[room[0]] += n
    got = sharding.assign(docs, shards, arcs, virtual, slack).collect()
    assert {r["doc_id"]: (r["size"], r["shard"]) for r in got} == {r["doc_id"]: (size[r["doc_id"]], owner[r["arc"]]) for r in rows}


def test_gumbel_noise_is_a_function_of_the_row():
    h = np.arange(5, dtype=np.int64)
    assert (quality.gumbel(h) == quality.gumbel(h.copy())).all() and len(set(quality.gumbel(h).tolist())) == 5

"""Token ids and counts are the library's, whatever the hashes do."""

import collections
import random
import zlib

import numpy as np

from tradeoff_ranges.llm import counting, packing, tokens
from tradeoff_ranges.llm import textvec as tv
from tradeoff_ranges.llm.transducer import CountTransducer, transducer

LOW, BYTE = tokens.default_path("word_bpe_49k.json"), tokens.default_path("byte_bpe_50k.json")


def alternating(pair: str, rounds: int) -> tuple[str, str]:
    """Two words of equal length whose polynomial hashes agree modulo 2^64, for any base."""
    a, b = pair
    for _ in range(rounds):
        a, b = a + b, b + a
    return a, b


def library_ids(path, texts):
    return [x.ids for x in tokens.library(path).encode_batch(texts, add_special_tokens=False)]


def test_words_of_equal_polynomial_hash():
    texts = [x for pair in ("ab", "th", "éß", "中日") for rounds in (5, 8, 10, 11) for x in alternating(pair, rounds)]
    flat, at = tokens.encode_lower(texts, LOW)
    assert [flat[at[i] : at[i + 1]].tolist() for i in range(len(texts))] == library_ids(LOW, texts)
    assert counting.count_texts(texts, BYTE).tolist() == [len(x) for x in library_ids(BYTE, texts)]
    hashes = tv.words(texts)[0]
    assert len(set(hashes.tolist())) == len(texts)


def test_a_hash_only_proposes_a_word(monkeypatch):
    monkeypatch.setattr(tv, "span_hash", lambda codes, starts, ends: (ends - starts).astype(np.uint64))
    texts = ["one two six ten", "ten red one four", "four five"]
    words = tokens.WordIds(LOW)
    for _ in range(2):
        codes, offsets, starts, ends = tokens.lower_words(texts)
        flat, at = words.flat(words.rows(codes, starts, ends))
        bounds = at[np.searchsorted(starts, offsets)]
        assert [flat[bounds[i] : bounds[i + 1]].tolist() for i in range(3)] == library_ids(LOW, texts)


def test_transducer_on_random_and_vocabulary_bytes():
    t, r = transducer(BYTE), random.Random(3)
    entries = [s for s in tokens.library(BYTE).get_vocab() if s.isascii() and s.isalpha()]
    words = ["".join(r.choices(entries, k=r.randint(1, 6))) for _ in range(1500)] + ["".join(r.choices("abcehilnorst", k=r.randint(1, 400))) for _ in range(300)]
    words += ["-" * 1000, "=" * 333, "aab" * 500, "🙂" * 90]
    data = np.frombuffer("".join(words).encode(), np.uint8)
    ends = np.cumsum([len(w.encode()) for w in words])
    got = t.counts(data, np.concatenate([[0], ends[:-1]]), ends)
    assert got.tolist() == [len(tokens.library(BYTE).encode(w, add_special_tokens=False).ids) if w.isalpha() else counting.count_texts([w], BYTE)[0] for w in words]
    assert counting.count_texts(words[-4:], BYTE).tolist() == [len(x) for x in library_ids(BYTE, words[-4:])]


def test_transducer_starts_afresh(monkeypatch):
    import tradeoff_ranges.llm.transducer as module

    monkeypatch.setattr(module, "MAX_STATES", 50)
    monkeypatch.setattr(module, "DENSE", 8)
    t, r = CountTransducer(BYTE), random.Random(4)
    for _ in range(5):
        words = ["".join(r.choices("abcdefgh", k=r.randint(1, 12))) for _ in range(60)] + ["".join(r.choices("xyz", k=3000))]
        ends = np.cumsum([len(w) for w in words])
        assert t.counts(np.frombuffer("".join(words).encode(), np.uint8), np.concatenate([[0], ends[:-1]]), ends).tolist() == [len(x) for x in library_ids(BYTE, words)]


def test_transitions_carry_counts():
    t = CountTransducer(BYTE)
    for word in (b" the", b"aaaaaaaa", b" unbelievable"):
        state, counts = 0, [0]
        for byte in word:
            to = t._compile(state, byte)
            state, change = to >> 8, (to & 255) - 128
            counts.append(counts[-1] + change)
        assert counts[1:] == [len(tokens.library(BYTE).encode(word[: k + 1].decode(), add_special_tokens=False).ids) for k in range(len(word))]


def test_digests_and_buckets(spark, odd_docs, tmp_path):
    cut = packing.pieces(odd_docs)
    got = packing.digests(cut).collect()
    want = collections.Counter()
    for r in odd_docs.collect():  # nulls and repeated rows as well
        ids = [*tokens.library(LOW).encode(r["text"] or "", add_special_tokens=False).ids, 2]
        start = 0
        for size in packing.piece_lengths(len(ids)):
            want[r["doc_id"], start, size, zlib.crc32(np.array(ids[start : start + size], "<u4").tobytes()), len(ids)] += 1
            start += size
    assert collections.Counter((r["doc_id"], r["start"], r["length"], r["ids_crc32"], r["doc_tokens"]) for r in got) == want
    assert len({r["sequence_id"] for r in got}) == len(got) and {r["offset"] for r in got} == {0}
    ordered = [r["length"] for r in sorted(got, key=lambda r: r["sequence_id"])]
    assert ordered == sorted(ordered) and all(r["length"] == 1 << r["bucket"] for r in got)
    packing.write_buckets(cut, f"{tmp_path}/buckets", files=3)
    back = spark.read.parquet(f"{tmp_path}/buckets")
    assert back.count() == len(got) and back.where("length != shiftleft(1, bucket) or octet_length(ids) != 4 * length").count() == 0

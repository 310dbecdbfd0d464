"""The language stage keeps prose in learned languages and rejects what is in none."""

import random

from tradeoff_ranges.llm import langid

BIG = "/root/testdata/sf0.01"


def test_stage_keeps_prose_and_rejects_the_rest(spark):
    docs = spark.read.parquet(f"{BIG}/documents.parquet")
    model = langid.fit(docs)
    assert langid.keep_identified(docs, model).count() == docs.where("text rlike '\\\\p{L}'").count()
    r = random.Random(5)
    prose = [x["text"] for x in docs.where("length(text) between 200 and 2000").limit(40).collect()]
    noise = ["".join(r.choices("abcdefghijklmnopqrstuvwxyz    ", k=300)) for _ in range(20)]
    other = ["Это совсем другой язык и другая азбука, и слова его не похожи.", "日本語の文章はここにあります。", "Tämä on suomenkielinen lause, jota kukaan ei ole opettanut mallille lainkaan."]
    short = ["Hello", "All rights reserved.", "x"]
    rows = [(k, t, None) for k, t in enumerate(prose + short + noise + other)]
    kept = {x["doc_id"] for x in langid.keep_identified(spark.createDataFrame(rows, "doc_id long, text string, lang string"), model).collect()}
    assert kept == set(range(len(prose) + len(short)))


def test_evidence_of_texts_does_not_depend_on_their_batch(spark):
    docs = spark.read.parquet(f"{BIG}/documents.parquet")
    model = langid.fit(docs, buckets=1 << 12)
    pooled = langid.pooled_log_prob(model)
    texts = ["", "a", "ab", "Hello there", "x" * 50, "", "ab ab"]
    whole = langid.score(texts, model, pooled)[2]
    alone = [langid.score([t], model, pooled)[2][0] for t in texts]
    assert abs(whole - alone).max() < 1e-6 and whole[0] == 0

"""Benchmark items of fewer than five words."""

from tradeoff_ranges.llm import decontam


def test_items_of_few_words_are_found(spark):
    docs = spark.createDataFrame([(1, "ka lo"), (2, "one two three ka, LO! four five"), (3, "lo ka"), (4, "x ka"), (5, "lo x"), (6, None), (7, "")], "doc_id long, text string")
    items = spark.createDataFrame([(1, "Ka lo"), (2, "ka lo"), (3, None), (4, "..."), (5, "one two three"), (6, "one two three ka lo four five")], "item_id long, text string")
    found = {(r["doc_id"], r["item_id"]) for r in decontam.hits(docs, items, short=True).collect()}
    assert found == {(1, 1), (1, 2), (2, 1), (2, 2), (2, 5), (2, 6)}
    assert {r["doc_id"] for r in decontam.keep_clean(docs, items, short=True).collect()} == {3, 4, 5, 6, 7}

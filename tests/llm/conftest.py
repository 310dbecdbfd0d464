import random

import pytest

WORDS = "ka lo mi re su ta vo ne di fu ga he".split()


def sentence(r, n):
    return " ".join("".join(r.choices(WORDS, k=r.randint(1, 3))) for _ in range(n))


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, clashing names."""
    r = random.Random(7)
    base = [sentence(r, 60) for _ in range(30)]
    rows = [(k, t, "xx" if k % 3 else "yy", "s", len(t), k, "n") for k, t in enumerate(base)]
    rows += [(100 + k, t, "xx", "s", len(t), 1, "n") for k, t in enumerate(base[:5])]  # copies
    rows += [(200 + k, t + " " + WORDS[k], None, None, None, None, None) for k, t in enumerate(base[5:10])]  # near copies
    rows += [(300, None, "xx", "s", None, 1, "n"), (301, None, None, None, None, None, None), (302, "", "yy", "s", 0, 1, "n"), (303, "", "yy", "s", 0, 1, "n")]
    rows += [(304, "!!! ???", None, "s", 7, 1, "n"), (305, "!!! ???", "xx", "s", 7, 1, "n"), (306, "ka", "xx", "s", 2, 1, "n"), (307, "ka", "xx", "s", 2, 1, "n")]
    rows += [(400, base[0], "xx", "s", 1, 1, "n")] * 2  # repeated rows
    rows += [(None, base[1], "xx", "s", 1, 1, "n"), (None, sentence(r, 40), "xx", "s", 1, 1, "n")]
    rows += [(500, sentence(r, 6000), "yy", "s", 1, 1, "n"), (501, "a" * 20000, "yy", "s", 1, 1, "n"), (502, "it's  <|endoftext|> 'll \n\n x ́ \U0001f642 ΑΣ", "xx", "s", 1, 1, "n")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, c1 long, node string")


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.limit(0)

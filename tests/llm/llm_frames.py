"""Small tables with all that is odd in them."""

import pytest

SF = "/root/testdata/sf0.001"
DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: Columns that clash with names the operators use inside, on top of those of documents.
CLASHING = ["row", "block", "label", "key", "size", "start", "pos", "line", "host", "digest", "kind", "class", "n", "set", "a", "b", "toxic", "id", "v", "score", "words", "taken", "offset", "drawn", "pass"]


def frame(spark, rows, clash=False):
    """rows: (doc_id, text, lang, source)."""
    full = [(i, t, l, s, None if t is None else len(t)) for i, t, l, s in rows]
    df = spark.createDataFrame(full, DOCS)
    if clash:
        from pyspark.sql import functions as F

        df = df.withColumns({c: F.lit(None).cast("string") for c in CLASHING})
    return df


WORDS = "the river of stone and a quiet wind over every field where no one waits for rain or light to come again until morning".split()


def prose(n, seed=0):
    import random

    rnd = random.Random(seed)
    out = []
    for i in range(n):
        out.append(rnd.choice(WORDS) + (rnd.choice("abcdefghij") if rnd.random() < 0.5 else ""))
    return ". ".join(" ".join(out[i : i + 9]) for i in range(0, n, 9))


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and very long texts, repeated rows and ids, clashing columns."""
    long_text = prose(30_000, 1)
    rows = [
        (1, "", "en", "s"), (2, None, None, None), (None, "no id here", "en", "s"), (3, "one", "en", "s"), (4, long_text, "en", "s"), (5, long_text, "en", "t"),
        (6, prose(50, 2), "fr", None), (6, prose(50, 2), "fr", None), (7, " \t\n ", None, "s"), (8, "ÀÉ ẞ ﬁ 数字 😀 ²", "de", "t"), (9, prose(60, 3) + "\n\nfoot\n", "en", "s"), (9, "another text of nine", "en", "t"),
    ]
    return frame(spark, rows, clash=True)


@pytest.fixture(scope="session")
def none(spark):
    return frame(spark, [])

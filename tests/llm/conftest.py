import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key string, id int, pos int, size int, rank int, lost int, stratum int, copies int, h int, starts int, component_id int, label string"


@pytest.fixture(scope="session")
def odd_rows():
    long_text = " ".join(f"w{i % 977}x{i}" for i in range(60_000))
    body = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty twentyone"
    return [
        (1, body, "en", "s"), (2, body, "en", None), (2, body, "en", None), (3, None, None, None), (4, "", "en", "s"), (5, " \t\n ", None, "s"), (6, long_text, "en", "t"),
        (7, "\n".join(["a b", "c d", "e f", "g h"]), "de", "t"), (8, "\n".join(["x y", "a b", "", "c d", "e f", "z"]), "de", "t"), (None, "no key here", "en", "u"), (9, "ÀÉ ß 日本 <|endoftext|> </s>", "fr", "u"), (10, "solo", "fr", "u"),
    ]


@pytest.fixture(scope="session")
def odd(spark, odd_rows):
    """Nulls, empty and long texts, repeated rows, ties, and columns named like those that operators make."""
    return spark.createDataFrame([(i, t, lang, s, None if t is None else len(t), "k", 1, 2, 3, 4, 5, 6, 7, 8, 9, 10, "x") for i, t, lang, s in odd_rows], SCHEMA)


@pytest.fixture(scope="session")
def none(odd):
    return odd.limit(0)


@pytest.fixture(scope="session")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (1, 0, 1), (6, None, None), (None, 1, 1), (7, 0, 1)], "doc_id long, quality int, toxic int")

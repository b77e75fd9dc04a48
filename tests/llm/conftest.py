import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def odd_rows():
    """Nulls, empty and very long texts, ties, repeated rows, hidden characters."""
    rng = random.Random(5)
    words = ["the", "of", "and", "éle", "straße", "token", "Alpha", "beta", "x1", "ñandú", "42", "—"]
    text = lambda n: " ".join(rng.choice(words) + str(rng.randint(0, 40)) for _ in range(n))
    base = text(120)
    near = base.split()
    near[60] = "changed"
    passage = text(30)
    rows = [
        (1, base, "en", "a"), (2, base, "en", "a"), (3, " ".join(near), "en", "b"), (4, None, "en", "b"), (5, "", None, None), (6, "   \n\t ", "de", "a"),
        (7, "one two", "en", None), (8, "ONE Two", "en", "b"), (9, text(6000), "fr", "c"), (10, f"{text(20)} {passage} {text(20)}", "fr", "c"),
        (11, f"{passage}\n{text(25)}", "es", None), (12, "日本語 テキスト ​🙂 a  b   c\r\n\x0bd", None, "z"), (13, "1234 5678 --- !!!", "en", "z"),
        (14, "x" * 5000, "en", "z"), (15, text(60), "en", "a"), (15, text(60), "en", "a"), (None, base, "en", "a"), (None, None, None, None), (16, "<|endoftext|> a <|endoftext|>", "en", "a"),
        (17, "▁a ▁▁b\x00c", "en", "a"), (18, base.upper(), "en", "a"), (19, " wide  space\x1cchar", "en", "a"),
    ]
    rows.append(rows[0])
    return [(i, t, lang, s, None if t is None else len(t)) for i, t, lang, s in rows]


@pytest.fixture(scope="session")
def odd():
    return odd_rows()


@pytest.fixture(scope="session")
def odd_docs(spark, odd):
    return spark.createDataFrame(odd, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")

import random

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, score double, words string, shard int, fp long, lang_pred string"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty and very long texts, repeated rows, and further columns whose names the operators use themselves."""
    rng = random.Random(3)
    stock = ["".join(rng.choices("abcdefghij", k=rng.randint(2, 8))) for _ in range(300)]
    long = " ".join(rng.choices(stock, k=60_000))
    texts = [None, "", " \n\t ", "one", "one two", "1234 !!", long, "same words here now and then again", "same words here now and then again", "İK ß \U0001f600 \xa0 x", "a" * 50_000, "\x00\x01 zero"]
    rows = [(i, t, "en" if i % 2 else None, None, len(t or ""), 0.5, "w", 1, 7, "zz") for i, t in enumerate(texts)]
    rows += [(None, "no id at all here", None, None, 3, None, None, None, None, None), (7, texts[7], "en", None, 3, 0.5, "w", 1, 7, "zz")]
    return spark.createDataFrame(rows, SCHEMA).repartition(3)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)

import re

import pytest

#: Column names that operators use inside, carried by the input as well.
CLASHING = ["_tag", "stay", "bucket", "h1", "s1", "id", "key", "kept", "rows", "stay_id", "size", "spans"]


def ascii_lower(text):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in text)


def plain_words(text):
    return re.findall("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+", ascii_lower(text or ""))


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty and long texts, ties, repeated rows and clashing columns."""
    long = " ".join(f"wort{i} ünd the" for i in range(20_000))
    texts = [
        (0, None), (1, ""), (2, "   \n\n "), (3, "x"), (4, long), (5, "same text here for two rows of one corpus"), (5, "same text here for two rows of one corpus"),
        (6, "same text here for two rows of one corpus"), (7, "... !!! ---"), (None, "a null id"), (8, "\U0001f600 é ß 漢字 naïve\r\ntext\ttabs"), (9, None),
    ]
    rows = [(k, t, "en", "src0", len(t) if t is not None else None, *(["c"] * len(CLASHING))) for k, t in texts]
    columns = "doc_id long, text string, lang string, source string, n_chars long, " + ", ".join(f"{c} string" for c in CLASHING)
    return spark.createDataFrame(rows, columns)


@pytest.fixture(scope="session")
def items(spark):
    return spark.createDataFrame([(1, "same text here for two rows of one corpus"), (2, None), (3, "")], "item_id long, text string")


@pytest.fixture(scope="session")
def documents(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")

import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long, sequence_id long, window string"


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, and extra columns whose names the operators use."""
    long = " ".join(f"w{i}" for i in range(30_000))
    same = "one two three four five six seven eight nine ten eleven twelve"
    rows = [
        (1, None, None, None, None), (2, "", "en", "s1", 0), (3, " \t\n", "en", "s1", 3), (4, same, "en", "s1", 5), (5, same, "en", "s1", 5), (5, same, "en", "s1", 5),
        (6, long, "de", None, 9), (7, "a", None, "s2", 1), (None, "no id here at all", "fr", "s2", 2), (8, "\x1c \x85   \U0001f600", "xx", "s2", 2), (9, same + " thirteen", "en", "s1", 5),
    ]
    return spark.createDataFrame([(*r, 1, "w") for r in rows], DOCS)


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], DOCS)

import pytest


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty, blank, repeated and tied rows, a text that is long for a test, and an extra column of a clashing name."""
    long_text = " ".join(f"word{k % 977} the of and" for k in range(20_000))
    rows = [
        (1, "Plain text of a document, and the end of it.", "en", "s", 10, "x"),
        (2, None, None, None, None, None),
        (3, "", "en", "s", 0, "x"),
        (4, " \t\n ", "en", "s", 4, "x"),
        (5, "Plain text of a document, and the end of it.", "en", "s", 10, "x"),
        (6, long_text, "en", "s", len(long_text), "x"),
        (None, "No id here, password = abcdefghijkl1234.", "en", "s", 5, "x"),
        (7, "ünïcödé 😀 ﬁ text ÀÉ", "fr", "s", 5, "x"),
        (7, "ünïcödé 😀 ﬁ text ÀÉ", "fr", "s", 5, "x"),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score string")


@pytest.fixture(scope="session")
def no_docs(odd_docs):
    return odd_docs.where("false")

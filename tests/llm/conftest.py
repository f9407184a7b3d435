import pytest

DOC_SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, sig string, label string"

#: Nulls in any column, empty and blank texts, repeated rows, a very long text, clashing extra columns.
ROWS = [
    (3, "The quick brown fox jumps over the lazy dog today", "en", "a", 49, "x", None),
    (1, "the QUICK brown fox jumps over the lazy dog today", "en", None, 49, None, "y"),
    (2, None, None, None, None, None, None),
    (5, "", "en", "a", 0, "x", "y"),
    (6, " \n\t ", "en", "a", 4, "x", "y"),
    (7, "one two", None, "b", 7, "x", "y"),
    (9, "one  TWO", "de", "b", 8, "x", "y"),
    (8, "Ünïcode ß ΣΑΣ é́ 日本語 <|endoftext|> it's 3.14 </turn> \\ a", "en", "b", 50, "x", "y"),
    (10, "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu " * 3000, "en", "b", None, "x", "y"),
    (3, "The quick brown fox jumps over the lazy dog today", "en", "a", 49, "x", None),
    (None, "no id here", "en", "a", 10, "x", "y"),
]


@pytest.fixture(scope="session")
def odd_docs(spark):
    return spark.createDataFrame(ROWS, DOC_SCHEMA)


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], DOC_SCHEMA)


@pytest.fixture(scope="session")
def odd_rows():
    return ROWS

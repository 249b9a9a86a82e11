import pytest

#: Nulls, empty and long texts, ties, repeated rows and columns whose names clash with the operators' own.
EDGE_SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, size long, digest string, run int, held string, share double, score double, toxic int"


@pytest.fixture(scope="session")
def edge_docs(spark):
    long_text = "alpha beta gamma delta epsilon " * 20000
    rows = [
        (1, "Der schnelle braune Fuchs springt über den faulen Hund und läuft weg", "de", "a"),
        (2, "the quick brown fox jumps over the lazy dog and runs away at once", "en", "b"),
        (3, "THE quick brown fox jumps over the lazy dog and runs away at once", "en", None),
        (3, "THE quick brown fox jumps over the lazy dog and runs away at once", "en", None),
        (4, "", "en", "a"),
        (5, None, "de", "a"),
        (None, "the quick brown fox jumps over the lazy dog and runs away at once", None, "b"),
        (None, None, None, None),
        (6, long_text, "en", "c"),
        (7, "x" * 200000, None, "c"),
        (8, " \t\n\x0b 123 !! ", "fr", "a"),
        (9, "one", "en", "b"),
        (10, "one", "en", "b"),
    ]
    return spark.createDataFrame([(*r, 1, 2, "d", 3, "h", 0.5, 0.1, 1) for r in rows], EDGE_SCHEMA)


@pytest.fixture(scope="session")
def no_docs(edge_docs):
    return edge_docs.limit(0)

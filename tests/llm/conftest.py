import pytest


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty, repeated, tied and long texts, and columns whose names clash with internal ones."""
    from tracewalk.session import ship

    long = " ".join(f"word{i % 977}" for i in range(30_000))
    rows = [
        (1, "The quick brown fox jumps over the lazy dog again and again.", "en", "a", "x", 1),
        (2, "The quick brown fox jumps over the lazy dog again and again.", "en", "a", None, 2),
        (3, None, None, None, "y", 3),
        (4, "", "", "", "z", 4),
        (5, long, "en", "b", "x", 5),
        (6, long + " tail", "en", "b", "x", 6),
        (7, "Der schnelle braune Fuchs springt über den faulen Hund und läuft weg.", "de", "b", "x", 7),
        (8, "   \t\n ", "en", "c", "x", 8),
        (9, "one two", "fr", "c", "x", 9),
        (9, "one two", "fr", "c", "x", 9),
        (None, "one two", "fr", "c", "x", 10),
    ]
    return ship(spark).createDataFrame(rows, "doc_id long, text string, lang string, source string, __text string, n long")


@pytest.fixture(scope="session")
def documents(spark):
    from tracewalk.llm.common import table

    return table(spark, "/root/testdata/sf0.001", "documents")

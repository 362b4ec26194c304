import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and wordless texts, repeated rows, and columns whose names operators use themselves."""
    rows = [
        (1, None, "en", "a", None), (2, "", "en", "a", 0), (3, " \t\n", "de", None, 3), (4, "one", None, "b", 3), (5, "one two", "en", "b", 7),
        (None, "a text without an id stands here and goes on", "en", "a", 9), (6, "same words again and again", "en", "a", 9), (6, "same words again and again", "en", "a", 9),
        (7, "ÉÀ ß 漢字 words", "fr", "c", 4), (8, "1234 !!! ###", "en", "c", 5), (9, "word " * 30_000, "en", "a", 150_000), (10, "x" * 50_000, "en", None, 50_000),
        (None, None, None, None, None),
    ]
    docs = spark.createDataFrame(rows, DOCS)
    named = [f"concat('{n}', coalesce(doc_id, 0)) AS {n}" for n in ("_arrival", "_ID", "_key", "_fp", "_items", "_row", "_copies", "_source", "_pick", "_salt", "c0")]
    return docs.selectExpr("*", "'x' AS score", "1 AS fp", "2 AS target", "3 AS label", "4 AS size", "'y' AS held_out", "5 AS host", "6 AS _spans", "7 AS kept", *named)


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], DOCS)

import pytest


@pytest.fixture(scope="session")
def edge_docs(spark):
    """Nulls in any column, empty and long texts, ties, repeated rows, and a column that no operator knows."""
    rows = [
        (1, "The quick fox of the hill is on the run with a friend", "en", "a", 53, "x"),
        (1, "The quick fox of the hill is on the run with a friend", "en", "a", 53, "x"),
        (2, None, None, None, None, None),
        (3, "", "en", "a", 0, "y"),
        (4, " \n\t ", "de", "b", 4, "y"),
        (5, "one two three", "de", "b", 13, "y"),
        (6, "word " * 30_000, "en", "c", 150_000, "z"),
        (7, "The quick fox of the hill is on the run with a friend", "en", None, 53, "z"),
        (8, "ÄÖÜ é \U0001f600 日本語 <|endoftext|> [INST] </s>", "fr", "", 40, "z"),
        (None, "text without an id and no more than that", "en", "a", 41, "z"),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, _bucket string")


@pytest.fixture(scope="session")
def no_docs(edge_docs):
    return edge_docs.filter("false")


@pytest.fixture(scope="session")
def texts(data):
    import duckdb

    return duckdb.sql(f"SELECT doc_id, text FROM '{data}/documents.parquet' ORDER BY doc_id DESC").fetchall()

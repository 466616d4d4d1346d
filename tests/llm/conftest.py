import pytest

LONG = "word " * 30_000


@pytest.fixture(scope="session")
def odd(spark):
    """Documents with every kind of trouble: nulls, blanks, long texts, repeats, clashing extra columns."""
    rows = [
        (1, "The quick brown fox jumps over the lazy dog and runs away from the very big bad wolf today at noon.", "en", "src0", 10, "x"),
        (2, "The quick brown fox jumps over the lazy dog and runs away from the very big bad wolf today at noon.", "en", "src0", 10, "x"),
        (3, None, None, None, None, None),
        (4, "", "en", "src1", 0, "y"),
        (5, "   \n\t ", "en", "src1", 0, "y"),
        (6, LONG, "en", "src1", 150_000, "y"),
        (7, "!!! ???", "de", "src2", 7, None),
        (8, "ein zwei drei", "de", "src2", 12, None),
        (9, "Ünïcödé 日本語 текст 😀 end", "xx", "src2", 20, None),
        (None, "a row without an id", "en", "src2", 20, None),
        (8, "ein zwei drei", "de", "src2", 12, None),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, shard string")


@pytest.fixture(scope="session")
def none(spark, odd):
    return spark.createDataFrame([], odd.schema)


@pytest.fixture(scope="session")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="session")
def texts(docs):
    return {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}

import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


@pytest.fixture(scope="session")
def rows(docs):
    return sorted(docs.collect(), key=lambda r: r["doc_id"])


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in any column, empty and blank texts, repeated rows, an equal id with another text, a very long text, clashing extra columns."""
    long = "word " * 30_000 + "end."
    data = [
        (1, "One two three four five.\nSix seven.", "en", "a", 1), (1, "One two three four five.\nSix seven.", "en", "a", 1), (1, "other text", "en", "a", 1), (2, "", "en", "b", 0), (3, None, "en", "b", None),
        (4, " \t\n ", None, None, 3), (None, "No id at all.\nOne two three four five.\nSix seven.", "de", "c", 5), (None, None, None, None, None), (7, long, "fr", "a", len(long)), (8, "Ünïcödé ÄÖ \U0001f600 x", "de", "ü", 9),
    ]
    extra = [(i, *r, "k", 1, 2) for i, r in enumerate(data)]
    return spark.createDataFrame(extra, f"at int, {SCHEMA}, K1 string, shard int, fp int")


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)

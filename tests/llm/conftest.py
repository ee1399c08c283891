import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, score double, kept boolean, component string"


@pytest.fixture(scope="session")
def odd(spark):
    """Documents with nulls, empty and long texts, repeated rows and columns whose names clash with results."""
    long = " ".join(f"w{i % 700}" for i in range(30_000))
    rows = [(1, "Some plain words here and there."), (2, ""), (3, None), (4, "   \n\t "), (5, long), (6, long), (7, "ÀÉ 漢字 😀 x"), (7, "ÀÉ 漢字 😀 x"), (None, "No id here at all"), (8, "a" * 5000), (9, "some PLAIN words here and there.")]
    return spark.createDataFrame([(i, t, "en", None, None, None, None, None) for i, t in rows], SCHEMA)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def corpus(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")


@pytest.fixture(scope="session")
def labels(spark):
    return spark.read.parquet("/root/testdata/sf0.01/labels.parquet")

import pyarrow.parquet as pq
import pytest


@pytest.fixture(scope="session")
def rows(tiny):
    return lambda name: pq.read_table(f"{tiny}/{name}.parquet").to_pylist()


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and long texts, ties, repeated rows, clashing extra columns."""
    long = "lang word number %d here. " * 4000
    data = [
        (1, "Alpha beta gamma delta epsilon zeta.\nsecond line of this text here", "x", 1),
        (2, "Alpha beta gamma delta epsilon zeta.\nsecond line of that text here", None, 2),
        (3, None, "y", 3),
        (4, "", None, None),
        (5, long, "z", 4),
        (5, long, "z", 4),
        (6, "Alpha beta gamma delta epsilon zeta.\nsecond line of this text here", "x", 1),
        (None, "nobody owns this line of text", None, None),
        (7, "   \n \t ", None, None),
        (8, "ŒUVRE ﬁn été STRASSE straße <|endoftext|> x\x1cy", None, None),
    ]
    return spark.createDataFrame(data, "doc_id long, text string, h string, n long")


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], "doc_id long, text string, h string, n long")

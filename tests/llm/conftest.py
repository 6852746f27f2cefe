import pytest


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls, empty and very long texts, repeated rows and ids, clashing column names."""
    rows = [
        (1, "Hello world. The end.\nSecond line", "x", 1), (2, None, "x", 2), (3, "", None, 3), (None, "no id here", "y", 4),
        (5, "a b c " * 20_000, "y", 5), (1, "Hello world. The end.\nSecond line", "x", 1), (7, " \n \t double  space <|endoftext|> ünï 漢字 😀", "z", 7),
        (8, "x" * 5000, "z", 8),
    ]
    return spark.createDataFrame(rows, "doc_id long, text string, score string, n_tokens int")

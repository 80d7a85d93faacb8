import pytest


@pytest.fixture
def documents(spark):
    def make(rows, schema="doc_id long, text string"):
        return spark.createDataFrame(rows, schema)

    return make


def long_text(words: int) -> str:
    """A text of so many words, of which some repeat."""
    return " ".join(f"w{i * i % 9973}" for i in range(words))

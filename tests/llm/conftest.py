import pytest


@pytest.fixture(scope="session")
def frame(spark):
    """DataFrame of (doc_id, text, ...) rows; further columns by name, clashing ones allowed."""

    def make(rows, schema="doc_id long, text string"):
        return spark.createDataFrame(rows, schema)

    return make

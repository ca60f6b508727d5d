import pytest


@pytest.fixture
def texts(spark):
    def make(rows, schema="doc_id bigint, text string"):
        return spark.createDataFrame(rows, schema)

    return make

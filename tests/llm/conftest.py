import pytest
from pyspark.sql.types import LongType, StringType, StructField, StructType

DOCS = StructType([StructField("doc_id", LongType()), StructField("text", StringType()), StructField("lang", StringType()), StructField("score", StringType())])


@pytest.fixture(scope="session")
def make_docs(spark):
    """Documents from texts (ids by place), or from (id, text) rows, with extra columns."""

    def make(rows):
        rows = [r if isinstance(r, tuple) else (i, r) for i, r in enumerate(rows)]
        return spark.createDataFrame([(i, t, "en", "own") for i, t in rows], DOCS)

    return make

import pytest
from pyspark.sql import functions as F

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def make(spark):
    """A documents table from (doc_id, text[, source]) rows, with extra columns of clashing names."""

    def docs(rows):
        full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "a", len(r[1] or "")) for r in rows]
        df = spark.createDataFrame(full, DOCS).repartition(2)
        return df.withColumns({c: F.lit(1) for c in ("rep", "key", "a", "b", "rank", "size", "score", "component", "start")})

    return docs

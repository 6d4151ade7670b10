import pytest
from pyspark.sql import functions as F

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def make(spark):
    """Documents from texts, or from (doc_id, text) pairs; with two extra columns whose names operators use inside."""
    def build(texts):
        rows = [t if isinstance(t, tuple) else (i, t) for i, t in enumerate(texts)]
        df = spark.createDataFrame([(i, t, "en", "s0", len(t or "")) for i, t in rows], SCHEMA)
        return df.withColumn("h", F.lit(1)).withColumn("n", F.lit("x")).withColumn("size", F.lit(2.0))

    return build


@pytest.fixture(scope="session")
def oracle(sf):
    import os

    import duckdb

    con = duckdb.connect()
    for name in ("documents", "labels", "embeddings", "pages"):
        con.execute(f"CREATE VIEW {name} AS SELECT * FROM read_parquet('{os.path.join(sf, name)}.parquet')")
    return con

import pytest


@pytest.fixture(scope="session")
def texts(sf):
    """(doc_id, text) of the smallest documents table."""
    import pyarrow.parquet as pq

    t = pq.read_table(f"{sf}/documents.parquet", columns=["doc_id", "text"])
    return list(zip(t["doc_id"].to_pylist(), t["text"].to_pylist(), strict=True))


ODD = [
    (1, None, "en", "a"),
    (2, "", "en", "a"),
    (2, "", "en", "a"),
    (None, "some words without an id", None, None),
    (3, "same text here for all of us", "en", "b"),
    (4, "same text here for all of us", "en", "b"),
    (5, "ünï çødé 日本語 😀   and \t tabs\n\n\nlines", "de", "c"),
    (6, "long " * 60_000, "en", "c"),
    (7, "   ", "en", "c"),
    (8, "one", "en", "c"),
]


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empties, repeats, very long texts and columns whose names clash with internal ones."""
    from pyspark.sql import functions as F

    df = spark.createDataFrame(ODD, "doc_id long, text string, lang string, source string")
    for name in ("key", "spans", "score", "part", "h", "n", "blob", "rid", "component_id", "f0", "labels", "y", "n_chars", "length", "host"):
        df = df.withColumn(name, F.lit(1).cast("long"))
    return df


@pytest.fixture(scope="session")
def nothing(odd):
    return odd.limit(0)

import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture
def docs_of(spark):
    """Documents from (id, text) pairs, with columns whose names clash with the operators' own."""

    def make(rows, clash=True):
        full = [(i, t, "en", "src", None if t is None else len(t)) for i, t in rows]
        df = spark.createDataFrame(full, DOCS)
        if clash:
            from pyspark.sql import functions as F

            for c in ("score", "label", "key", "grp", "_row", "set_id", "edge", "piece"):
                df = df.withColumn(c, F.lit("x"))
        return df

    return make


#: Null, empty, blank, symbols only, very long, repeated and tied rows.
ODD = [(1, None), (2, ""), (3, " \n\t "), (4, "#$%"), (5, "word " * 30_000), (6, "same text here again"), (6, "same text here again"), (7, "same text here again"), (None, "no id")]


@pytest.fixture
def odd(docs_of):
    return docs_of(ODD)


@pytest.fixture
def labels_of(spark):
    return lambda rows: spark.createDataFrame(rows, "doc_id long, quality int, toxic int")

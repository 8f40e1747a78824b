import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture
def docs(spark):
    """Rows to documents; extra columns may follow."""

    def make(texts, extra=False):
        rows = [(i, t, ("en", "fr", None)[i % 3] if i is not None else None, ("a", "b", "c", None)[(i or 0) % 4], len(t or "")) for i, t in texts]
        df = spark.createDataFrame(rows, DOCS)
        if extra:  # names that the operators use or return themselves
            from pyspark.sql import functions as F

            df = df.select("*", *[F.lit("x").alias(c) for c in ("size", "score", "fp", "key", "d", "t", "node", "piece", "label", "id", "block")])
        return df

    return make


#: Nulls, empties, a very long text, ties and repeated rows.
ODD = [(0, None), (1, ""), (2, "   \n\t "), (3, "word"), (4, "word"), (4, "word"), (5, "long " * 60_000), (None, "no id"), (None, None), (6, "é中\U0001f600 x")]


@pytest.fixture
def odd():
    return ODD

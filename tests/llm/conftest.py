import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture
def docs(spark):
    """Builds a documents table of texts; a pair gives the doc_id too."""

    def make(*texts, extra=""):
        rows = [(t[0], t[1]) if isinstance(t, tuple) else (i, t) for i, t in enumerate(texts)]
        out = spark.createDataFrame([(i, t, "en", f"src{k % 2}", len(t or "")) for k, (i, t) in enumerate(rows)], DOCS)
        return out.selectExpr("*", *extra.split(";")) if extra else out

    return make

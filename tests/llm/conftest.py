import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def docs(spark):
    """Builds a documents table from (id, text) pairs."""

    def make(rows, extra=False):
        df = spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], DOC)
        if extra:
            for c in ("k1", "K2", "__spans", "__k1", "w", "t", "g", "__drop"):
                df = df.selectExpr("*", f"'x' as `{c}`")
        return df

    return make

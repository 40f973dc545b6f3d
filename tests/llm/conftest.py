import pytest


@pytest.fixture(scope="session")
def docs_schema():
    return "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def make(spark, docs_schema):
    """A documents frame of (doc_id, text[, source]) rows."""

    def build(rows, extra=None):
        full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "s", None if r[1] is None else len(r[1])) for r in rows]
        df = spark.createDataFrame(full, docs_schema)
        for name, value in (extra or {}).items():
            df = df.selectExpr("*", f"{value} AS {name}")
        return df

    return build

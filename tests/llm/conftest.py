import pytest



@pytest.fixture(scope="session")
def docs_of(spark):
    """Documents from texts: doc_id by position, or (doc_id, text) pairs."""

    def make(rows, extra=""):
        pairs = [r if isinstance(r, tuple) else (k, r) for k, r in enumerate(rows)]
        schema = "doc_id long, text string, lang string, source string, n_chars long" + (f", {extra}" if extra else "")
        tail = ("x",) if extra else ()
        return spark.createDataFrame([(i, t, "en", "s", len(t or ""), *tail) for i, t in pairs], schema).repartition(3)

    return make


@pytest.fixture(scope="session")
def data(small):
    return small

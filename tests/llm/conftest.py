import pytest


@pytest.fixture()
def docs(spark):
    """Makes documents from texts; rows may be given whole as (doc_id, text, lang)."""

    def make(texts, extra=""):
        rows = [t if isinstance(t, tuple) else (i, t, "en") for i, t in enumerate(texts)]
        return spark.createDataFrame(rows, "doc_id long, text string, lang string" + extra)

    return make

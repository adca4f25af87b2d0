import pytest


@pytest.fixture(scope="session")
def docs_of(spark):
    """Rows of documents from texts, with a further column whose name clashes with inner ones."""

    def make(texts, first=0, lang="en", source=None):
        rows = [(first + i, t, lang if isinstance(lang, str) else lang[i], (source[i] if source else "s"), None if t is None else len(t), "x") for i, t in enumerate(texts)]
        return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, size string")

    return make

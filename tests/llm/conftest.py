import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long, score double, set string"


@pytest.fixture(scope="session")
def docs_of(spark):
    """A documents table from texts, with extra columns whose names clash with columns of the operators."""

    def make(texts, langs=None, sources=None, ids=None):
        rows = []
        for i, x in enumerate(texts):
            rows.append((ids[i] if ids else i, x, langs[i] if langs else "en", sources[i] if sources else f"s{i % 3}", len(x or ""), 1.0, "x"))
        return spark.createDataFrame(rows, DOCS)

    return make

import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long, shard string"


@pytest.fixture(scope="session")
def make_docs(spark):
    def make(texts, ids=None):
        rows = [(i, t, None, "s", len(t) if t is not None else None, "x") for i, t in zip(ids or range(len(texts)), texts, strict=True)]
        return spark.createDataFrame(rows, DOCS)

    return make

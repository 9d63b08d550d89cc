import pytest


@pytest.fixture(scope="session")
def make_docs(spark):
    """Documents from texts (or whole rows), with the columns of the table and one that clashes."""

    def make(texts, ids=None, langs=None, sources=None):
        n = len(texts)
        rows = [(i if ids is None else ids[i], texts[i], langs[i] if langs else "en", sources[i] if sources else "s", len(texts[i] or ""), 7) for i in range(n)]
        return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, n_chars bigint, score int").repartition(3)

    return make


@pytest.fixture(scope="session")
def documents(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="session")
def texts(documents):
    return {r.doc_id: r.text for r in documents.collect()}


#: Texts that every operator on documents has to take.
ODD = [None, "", " \n\t ", "a", "É ß ñ", "x" * 3000, "one two", "one two", "word " * 30000, "日本 語 text", "a\x00b\x1c c\x85d\u3000e"]


@pytest.fixture(scope="session")
def odd():
    return list(ODD)

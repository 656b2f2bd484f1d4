import pytest

#: Texts for every edge: null, empty, no word, one word, long, repeated, ties, other scripts.
EDGE = [
    (1, None, "en", "a", 0, "x"),
    (2, "", "en", "a", 0, "x"),
    (3, " \t\n", None, "a", 3, "x"),
    (4, "word", "en", None, 4, "x"),
    (5, "word", "en", None, 4, "x"),
    (5, "word", "en", None, 4, "x"),
    (6, "the cat sat on the mat " * 3000, "en", "b", None, "x"),
    (7, "a" * 200_000, "en", "b", 200_000, "x"),
    (8, "日本語 ½ ٣ é ß", "xx", "b", 9, "x"),
    (None, "nobody", None, None, None, None),
]
# Extra columns whose names clash with those that the operators make.
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, keep_id string"


@pytest.fixture(scope="session")
def edge(spark):
    return spark.createDataFrame(EDGE, SCHEMA)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


@pytest.fixture(scope="session")
def texts(docs):
    return {r["doc_id"]: r["text"] for r in docs.collect()}

import pytest

#: Nulls, empty, blank and very long texts, ties, repeated rows and clashing extra columns.
AWKWARD = [
    (1, None, "en", "a", 0, 0.5),
    (2, "", "en", "a", 0, 0.5),
    (3, " \t\n ", None, "b", 4, 0.5),
    (4, "The cat and the dog sat on the mat with a hat. It was fun for all of them and they said so.\nThey sat.", "en", "b", 60, 0.5),
    (4, "The cat and the dog sat on the mat with a hat. It was fun for all of them and they said so.\nThey sat.", "en", "b", 60, 0.5),
    (5, "word " * 30_000, "en", None, 150_000, None),
    (None, "Ünï çödé \U0001f600 text without an id", "de", None, 30, 0.5),
    (7, "a\x1cb \x85 c\xa0d", "fr", "a", 9, 0.5),
]
COLUMNS = "doc_id long, text string, lang string, source string, n_chars long, score double"


@pytest.fixture(scope="session")
def awkward(spark):
    return spark.createDataFrame(AWKWARD, COLUMNS)


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], COLUMNS)


@pytest.fixture(scope="session")
def docs(spark, small):
    return spark.read.parquet(f"{small}/documents.parquet")


@pytest.fixture(scope="session")
def labels(spark, small):
    return spark.read.parquet(f"{small}/labels.parquet")

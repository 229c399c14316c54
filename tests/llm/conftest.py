import pytest

SF = "/root/testdata/sf0.001"
LONG = "abc " * 30_000 + "x" * 5_000 + " 1 2 3"
TEXTS = [None, "", " \n\t", "one", "Mail a.b@c.org now. Mail a.b@c.org now.", LONG, "naïve café – “quote” 日本語 👍🏽", "same words in every line of this little text here\nsame words in every line of this little text there", "same words in every line of this little text here"]


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture(scope="session")
def labels(spark):
    return spark.read.parquet(f"{SF}/labels.parquet")


SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, base string, spans string, words string, key long, line string, fp long, first string, score double"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls, empty and long texts, repeated rows, ids that repeat or are null, columns whose names clash with inner ones."""
    rows = [(i, t, None if i % 2 else "en", None, None if t is None else len(t), "b", "s", "w", 1, "l", 2, "f", 0.5) for i, t in enumerate(TEXTS)]
    rows += [rows[4], rows[4], (None, "no id at all", "fr", "x", 12, *rows[0][5:]), (1, "another text of id one", None, None, 22, *rows[0][5:])]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], SCHEMA)

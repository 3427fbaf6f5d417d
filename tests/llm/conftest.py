import pytest

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="session")
def make(spark):
    """Documents from {id: text}, or a list of pairs."""

    def build(texts, extra=""):
        rows = list(texts.items()) if isinstance(texts, dict) else texts
        return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], SCHEMA)

    return build


@pytest.fixture(scope="session")
def tables(spark, sf):
    return lambda name: spark.read.parquet(f"{sf}/{name}.parquet")


@pytest.fixture(scope="session")
def awkward(spark):
    """Nulls everywhere, empty and blank texts, a very long one, repeated rows, one id with two texts, clashing column names."""
    long = "lorem ipsum dolor sit amet " * 60_000
    rows = [(1, None), (2, ""), (3, "   \n"), (4, "!!! ..."), (5, long), (6, "same row here"), (6, "same row here"), (7, "one text of seven"), (7, "another text of seven"), (None, "no id at all"), (8, "ok")]
    df = spark.createDataFrame([(i, t, None, None, None, 1, "x", 0.5, 3, [1]) for i, t in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint, rank int, words string, score double, bin int, spots array<int>")
    return df

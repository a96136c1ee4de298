import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def documents(spark):
    """Makes a documents table from (id, text) pairs; the other columns are filled in."""

    def make(rows, extra=""):
        full = [(i, t, "en", "s0", None if t is None else len(t)) + ((7,) if extra else ()) for i, t in rows]
        return spark.createDataFrame(full, DOC + (f", {extra} int" if extra else ""))

    return make


ODD = [(1, None), (2, ""), (3, " \n\t"), (4, "a"), (5, "a"), (None, "b c d"), (6, "x" * 300_000), (7, "word " * 30_000)]


@pytest.fixture
def odd(documents):
    """Nulls, empties, repeats, very long texts."""
    return documents(ODD)

import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def docs(spark):
    """Build a documents table from texts; further columns carry nulls and clashing names."""

    def make(texts, first=0, langs=None, ids=None):
        rows = [((ids or range(first, first + len(texts)))[i], t, (langs or [None] * len(texts))[i], None, None, "x", 1.0) for i, t in enumerate(texts)]
        return spark.createDataFrame(rows, DOC + ", score string, key double")

    return make


#: Texts that every operator must survive.
ODD = [None, "", " \n\t ", "a", "A b.", "word " * 3000, "x" * 40_000, "é中\U0001f600 <|endoftext|> <s> ▁ \x00", "same text here", "same text here"]


@pytest.fixture(scope="session")
def odd():
    return ODD

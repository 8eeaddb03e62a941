import pytest

#: Nulls, empty texts, white space only, ties, repeated rows and a very long text.
TEXTS = [
    (1, "the cat sat on the mat and the dog sat on the rug"), (2, "the cat  sat on the mat and the\tdog sat on the rug"), (3, None), (4, ""), (5, " \n\t"),
    (6, "one"), (6, "one"), (7, "one two"), (8, "x" * 5000), (9, "lorem ipsum " * 3000), (None, "no id at all, but some words to read"), (10, "ONE"),
    (11, "a\u0301 \u00e9 \u6f22\u5b57 \U0001f600 </s>"),
]


@pytest.fixture(scope="session")
def edge(spark):
    """The hard rows, with extra columns whose names the operators also use."""
    rows = [(i, t, "en", None, 1, "kept", 0.5) for i, t in TEXTS]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_words int, row string, score double")


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")

import pytest

EDGE = [
    (1, "One two three four five six seven eight nine ten.\nA second line that is long enough to match."),
    (2, "one two three four five six seven eight nine ten.\nA second line that is long enough to match."),
    (3, "one two three four five six seven eight nine ten.\nA second line that is long enough to match!"),
    (3, "twice the same identifier with another text in this row"),
    (4, ""),
    (5, None),
    (None, "no identifier but a text, write to who@example.com now"),
    (6, "repeated row"),
    (6, "repeated row"),
    (7, "日本語のテキスト😀 é́ ▁ tab\tend " * 3),
    (8, "word " * 30_000),
    (9, "x" * 5_000),
    (10, "   \n\n \t "),
]


@pytest.fixture(scope="session")
def edge(spark):
    """Rows with every awkward case, and columns whose names the operators might use themselves."""
    rows = [(i, t, 1, "k", 2.0, "s") for i, t in EDGE]
    return spark.createDataFrame(rows, "doc_id long, text string, key int, removed string, n double, postings0 string").cache()


@pytest.fixture(scope="session")
def nothing(edge):
    return edge.where("false")

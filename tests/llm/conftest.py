import pytest

DOC = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def edge_docs(spark):
    """Nulls, empty and long texts, ties, repeated rows."""
    base = "one two three four five six seven eight nine ten eleven twelve thirteen fourteen fifteen sixteen seventeen eighteen nineteen twenty twenty-one"
    rows = [(5, base), (1, base), (1, base), (None, base), (2, None), (3, ""), (4, "   \n\t "), (6, "é" * 70), (7, "x" + "é" * 70), (8, "a b c"), (9, "a b c"), (10, " ".join(f"w{i % 37}" for i in range(4000))), (11, "z" * 5000), (None, None)]
    return spark.createDataFrame([(i, t, "en", "s", None if t is None else len(t)) for i, t in rows], DOC)

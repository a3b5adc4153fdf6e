import pytest

DOC = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture
def docs(spark):
    """Documents with nulls, empty and blank texts, ties, repeated rows, a very long text and clashing column names."""
    names = ("_row", "_counts", "_uid", "kept", "p", "licence_")
    schema = DOC + ", " + ", ".join(f"`{n}` string" for n in names)

    def make(texts):
        rows = [(i, t, "en" if (i or 0) % 3 else None, f"src{i % 2}" if (i or 0) % 5 else None, len(t) if t else None, *["x"] * len(names)) for i, t in texts]
        return spark.createDataFrame(rows, schema)

    return make


@pytest.fixture
def odd():
    """(id, text) of the hard cases."""
    word = " ".join(f"w{i % 977}" for i in range(40_000))
    return [(1, None), (2, ""), (3, " \n\t "), (4, "plain words of the text and more of it to read in the end"), (4, "plain words of the text and more of it to read in the end"), (None, "no id but words"), (6, word), (7, "x" * 200_000), (8, "日本語 😀 text here line")]

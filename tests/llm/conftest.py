import pytest


@pytest.fixture(scope="session")
def docs01(spark):
    return spark.read.parquet("/root/testdata/sf0.01/documents.parquet")


def frame(spark, rows, schema="doc_id long, text string, lang string, source string, n_chars long"):
    """Rows of documents; missing trailing fields are null."""
    width = len(schema.split(", "))
    return spark.createDataFrame([tuple(r) + (None,) * (width - len(r)) for r in rows], schema)


#: Nulls, empty and blank texts, repeated rows, a long text, and columns with names that operators use inside.
ODD = [
    (1, "The same text of a document that is long enough to have some words in it."),
    (1, "The same text of a document that is long enough to have some words in it."),
    (2, "The  same text of a document\nthat is long enough to have some words in it."),
    (3, None),
    (4, ""),
    (None, "The same text of a document that is long enough to have some words in it."),
    (None, None),
    (5, " \n\t "),
    (6, "word " * 20_000),
    (7, "été naïve 漢字 🙂 " * 3),
]

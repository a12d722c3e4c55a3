import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def doc(i, text, lang="en", source="s"):
    return (i, text, lang, source, len(text) if text is not None else None)


@pytest.fixture(scope="session")
def messy(spark):
    """Nulls in any column, empty and long texts, ties, repeated rows."""
    long_text = "\n".join(f"line number {i % 50} of a very long text indeed" for i in range(4000))
    shared = "this very line stands in many of the documents\nand another"
    rows = [
        doc(1, shared), doc(2, shared), doc(3, shared), doc(4, "  THIS very line stands in many of the documents\t\nown line of four"),
        doc(5, None), doc(6, ""), doc(7, " \t\n\n"), doc(8, long_text), doc(9, "é ñ ü 漢字 🙂 ① ﬁ"), doc(9, "é ñ ü 漢字 🙂 ① ﬁ"),
        doc(None, "no id but a mail x.y@example.com here"), doc(None, None), doc(10, "a b c", None, None), doc(11, "a b c", "de", None),
        doc(12, "mail anna.smith@example.org today, says Annasmithson"), doc(13, "again anna.smith@example.org writes, says Annasmithson"),
    ]
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="session")
def empty(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def documents(spark):
    return spark.read.parquet("/root/testdata/sf0.001/documents.parquet")

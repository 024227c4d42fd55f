import pytest

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")


@pytest.fixture
def odd(spark):
    """Nulls, empty and very long texts, ties, repeated rows, and extra columns with names that operators use themselves."""
    long = " ".join(f"w{i % 977}x{i}" for i in range(20_000))
    rows = [
        (1, "one two three four five six seven eight nine ten eleven twelve", 5), (2, None, 5), (3, "", 5), (4, long, 5), (5, long, 5), (None, "nobody knows whose text this is, or why it is here", 5),
        (6, "   \n\t ", None), (7, "tiny", 5), (8, "tiny", 5), (9, "1234 !!! ???", 5), (10, "a" * 5000, 5), (11, "é漢🙂   mixed\nlines\nlines", 5), (12, "x  y   z \n\n  end ", 5), (12, "x  y   z \n\n  end ", 5),
    ]
    return spark.createDataFrame([(i, t, "en", "s", n, 0, 0, "k", 1.0, "q") for i, t, n in rows], "doc_id long, text string, lang string, source string, n_chars long, chunk int, n_removed int, text_key string, score double, lang_pred string")


@pytest.fixture
def none(spark):
    return spark.createDataFrame([], "doc_id long, text string, lang string, source string, n_chars long")

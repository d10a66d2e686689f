import pytest

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, key string, size string, row string, digest string, kept string, copies string, score string"


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls everywhere, empty and very long texts, ties, repeated rows, clashing column names."""
    extra = ("k", "s", "r", "d", "k", "c", "x")
    long = " ".join(f"word{i * i % 977}" for i in range(30_000))
    rows = [
        (1, "the cat sat on the mat and it was happy there", "en", "a", 45, *extra),
        (1, "the cat sat on the mat and it was happy there", "en", "a", 45, *extra),  # repeated whole
        (2, "the  cat sat on the mat and\tit was happy there", "en", "b", 46, *extra),  # a copy but for blanks
        (3, None, "en", "a", None, *extra),
        (4, "", None, None, 0, *extra),
        (5, " \t\n", "fr", None, 3, *extra),
        (6, "123 456 !!", "fr", "b", 10, *extra),
        (7, long, "en", "c", len(long), *extra),
        (8, long + " end", "en", None, len(long) + 4, *extra),
        (None, "le chat est dans la maison avec les autres", "fr", "a", 42, *extra),
        (9, "le chat est dans la maison avec les autres", "fr", "a", 42, *extra),
        (10, "Ünïcödé ſtrange K \U0001f600 text", None, "b", 24, *extra),
    ]
    return spark.createDataFrame(rows, SCHEMA).repartition(3).cache()


@pytest.fixture(scope="session")
def no_docs(spark):
    return spark.createDataFrame([], SCHEMA)

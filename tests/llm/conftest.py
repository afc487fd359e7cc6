import pytest

ROWS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def odd(spark):
    """Documents with nulls in every column, empty and long texts, ties, repeated rows, and extra columns with clashing names."""
    long = " ".join(f"word{i % 977} thing{i % 31}" for i in range(30_000))
    rows = [(1, "The cat sat on the mat today and then it slept well.", "en", "a", 51), (1, "The cat sat on the mat today and then it slept well.", "en", "a", 51), (2, None, "en", "a", None), (3, "", "de", None, 0), (None, "Der Hund lief schnell über die Straße nach Hause.", "de", "b", 5), (4, long, "en", "b", len(long)), (5, long, None, "c", len(long)), (6, "*** 123 ###", "fr", "c", 11), (None, None, None, None, None), (7, "a", "en", "a", 1)]
    from pyspark.sql import functions as F

    df = spark.createDataFrame(rows, ROWS)
    return df.withColumns({"n": F.lit(1), "key": F.lit("k"), "node": F.lit(2), "slot": F.lit(3), "block": F.lit(4), "token": F.lit(5), "raw": F.lit("x"), "mix_key": F.lit("y")})


@pytest.fixture(scope="session")
def none(spark):
    return spark.createDataFrame([], ROWS)

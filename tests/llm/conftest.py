import pytest
from pyspark.sql import SparkSession

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def spark():
    return SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()


@pytest.fixture(scope="session")
def sf():
    return "/root/testdata/sf0.001"


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty and wordless texts, repeated rows, a long text, columns that clash with ours."""
    long = " ".join(f"Word{i % 977}" for i in range(30000))
    rows = [(1, None, None, None, None), (None, "some text here that is fine", "en", "a", 1), (2, "", "en", "a", 0), (3, " \t\n", None, "b", 3), (4, "one", "en", None, 3), (4, "one", "en", None, 3), (5, "two words", "fr", "b", 9), (6, long, "en", "a", len(long)), (7, long + " x", "en", "a", len(long) + 2), (8, "é ß 中文 \U0001f600", "fr", "c", 9), (9, "123 !!", "en", "c", 6)]
    df = spark.createDataFrame(rows, SCHEMA)
    return df.selectExpr("*", "1 as size", "'x' as shard", "2 as item_id", "3 as path", "'l' as lang_id", "0 as mix", "5 as n", "false as kept", "'d' as _doc", "6 as `a.b`")

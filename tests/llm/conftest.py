import pytest
from pyspark.sql import SparkSession


@pytest.fixture(scope="session")
def spark():
    s = SparkSession.builder.master("local[4]").config("spark.sql.shuffle.partitions", "4").config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    return s


SF = "/root/testdata/sf0.001"

#: Nulls in every column, empty and one-word texts, repeated rows, ties, and columns whose names clash with inner ones.
EDGE = [
    (1, "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda", "en", "a", 9, 7, "x"),
    (1, "Alpha beta gamma delta epsilon zeta eta theta iota kappa lambda", "en", "a", 9, 7, "x"),
    (2, "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda", "en", None, None, None, None),
    (3, None, None, None, None, 1, "y"),
    (None, "token = \"abcdef0123456789abcdef\" and nothing else here at all", "en", "b", 3, 2, "z"),
    (None, None, None, "b", 0, 0, None),
    (4, "", "de", "b", 0, 1, "q"),
    (5, "one", "de", "b", 3, 1, "q"),
    (6, "word " * 30_000, "de", "c", 150_000, 1, "q"),
    (7, "ÀÉ ÑÜ \n\n \t \n naïve", "fr", "c", 10, 1, "q"),
]
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, rank long, `line` string"


@pytest.fixture(scope="session")
def edge(spark):
    return spark.createDataFrame(EDGE, SCHEMA)


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], SCHEMA)


@pytest.fixture(scope="session")
def docs(spark):
    return spark.read.parquet(f"{SF}/documents.parquet")

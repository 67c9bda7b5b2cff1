import pytest
from pyspark.sql import functions as F


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls, empty and long texts, ties, repeated rows and a clashing extra column."""
    long_text = " ".join(f"w{i % 977} der" for i in range(4000))
    rows = [
        (1, "one two three four five six seven eight nine ten eleven twelve", "en", "x"), (2, None, None, None), (3, "", "en", "x"), (4, long_text, "de", "x"),
        (5, long_text, "de", None), (5, long_text, "de", None), (6, "   \n\n\t ", "en", "x"), (7, "ﬁ ① Ａ é́ 日本 <|endoftext|> ’", "fr", "x"),
        (None, "a row without an id that still has some words in it", "en", "x"), (8, "x" * 5000, "en", "x"), (9, "One TWO three", None, "x"),
    ]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, id string")
    return df.withColumn("n", F.lit(7)).withColumn("shard", F.lit("clash"))


@pytest.fixture(scope="session")
def empty_docs(odd_docs):
    return odd_docs.where("false")

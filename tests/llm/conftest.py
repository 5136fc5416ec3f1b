import zlib

import pytest
from pyspark.sql import types as T

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])

#: Nulls, empty and blank texts, one word, repeats, a long text, unusual letters, an added token.
ODD = [
    (1, None, "en", "a", 0), (2, "", "en", "a", 0), (3, " \t\n ", None, "b", 4), (4, "Word", "en", None, 4), (5, "Word", "en", "b", 4), (6, "word word word word word word", "de", "b", 29),
    (7, "x " * 30_000, "fr", "c", 60_000), (8, "Ünï日本 <|endoftext|> 🙂\u0085 end", "es", "c", 30), (9, "one two three four five six seven eight nine ten eleven twelve", "en", "a", 60),
    (9, "one two three four five six seven eight nine ten eleven twelve", "en", "a", 60), (11, "12345 !!! ???", "en", "b", 13), (12, "y" * 5000, "en", "a", 5000),
]


@pytest.fixture(scope="session")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS)


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], DOCS)


@pytest.fixture(scope="session")
def llm(spark):
    from snaplane.llm.queries import prepare

    prepare(spark)
    return spark


def fold_of(doc_id, folds):
    return zlib.crc32(str(doc_id).encode()) % folds

import random

import pytest
from pyspark.sql import functions as F

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def documents(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in every column, empty, blank and long texts, ties, repeated rows, and columns whose names clash."""
    rng = random.Random(3)
    words = ["lorem", "ipsum", "Dolor", "sit", "amet", "ñandú", "x"]
    long = " ".join(rng.choice(words) + str(rng.randrange(500)) for _ in range(20_000))
    rows = [
        (1, "one two three four five six\nAll rights reserved.\nend", "en", "a"),
        (1, "one two three four five six\nAll rights reserved.\nend", "en", "a"),
        (2, None, "en", "b"),
        (3, "", None, "a"),
        (4, " \n\t ", "de", None),
        (None, "text without an id, 4539 1488 0343 6467", "en", "c"),
        (5, long, "en", "b"),
        (6, long + " tail", None, "c"),
        (7, "x", "en", "a"),
        (8, "x", "de", "b"),
        (9, "123 456 !!!", "de", "b"),
        (10, "cc by cc by General Public-License", "fr", None),
        (11, "a  b \n c <|endoftext|> é́   z", "fr", "a"),
    ]
    df = spark.createDataFrame([(d, t, lang, s, len(t or "")) for d, t, lang, s in rows], DOCS)
    for name in ("h", "k", "u", "node", "rank", "start", "size", "component", "key", "label", "v", "r", "length", "part"):
        df = df.withColumn(name, F.lit("clash"))
    return df


@pytest.fixture(scope="session")
def nothing(spark):
    return spark.createDataFrame([], DOCS)

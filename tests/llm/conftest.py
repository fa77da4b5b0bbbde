import os
import sys

import pytest
from pyspark.sql import functions as F

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))

ODD = [
    (1, None, "en", "s", 0),
    (2, "", "en", "s", 0),
    (3, " \t\n ", None, "s", 4),
    (4, "The cat sat. The  cat\nsat.", "en", None, 26),
    (5, "The cat sat. The cat sat.", "en", "s", None),
    (5, "The cat sat. The cat sat.", "en", "s", None),
    (None, "The cat sat. The cat sat.", "en", "s", 25),
    (7, "naïve 日本語 🙂 <|endoftext|> \x00 tail", "fr", "s", 30),
    (8, "word " * 6000, "en", "s", 30000),
    (9, "x" * 40000, "en", "s", 40000),
    (10, "12345 !!! ???", "de", "s", 13),
]


@pytest.fixture(scope="session")
def odd(spark):
    """Nulls in any column, empty and very long texts, repeated rows, and extra columns with clashing names."""
    df = spark.createDataFrame(ODD, "doc_id long, text string, lang string, source string, n_chars long")
    return df.withColumns({"block": F.lit(1), "kept": F.lit("x"), "n_tokens": F.lit(1), "norm": F.lit("n"), "salt": F.lit(1), "prefix": F.lit("p"), "bucket": F.lit(2), "length": F.lit(3)}).repartition(3)


@pytest.fixture(scope="session")
def nothing(odd):
    return odd.limit(0)

from __future__ import annotations

import pytest
from pyspark.sql import functions as F

LONG = " ".join(f"w{i % 977}x{i % 31}" for i in range(30000))
TWICE = "same words here are ten at least in this text ok yes\nline two of it has some more words here"
ROWS = [
    (None, None, None, None, None), (1, "", "en", "a", 0), (2, " \n\t\n ", "en", None, 4), (3, LONG, "en", "a", 1), (3, LONG, "en", "a", 1),
    (4, TWICE, "de", "a", 2), (5, TWICE, "de", "b", 2), (2**60 + 1, "été à l'école 日本 😀\r\nx", "fr", "b", 9),
]


@pytest.fixture(scope="session")
def odd_docs(spark):
    """Nulls in every column, empty and long texts, repeated rows and ids, and extra columns whose names clash with internal ones."""
    extra = {"kept": F.lit(1), "KEY": F.array(F.lit(1)), "node": F.struct(F.lit(2).alias("d")), "__key": F.lit("k"), "host": F.lit("h"), "n_removed": F.lit(3), "home": F.lit(7), "lang_pred": F.lit("zz"), "words": F.lit(1)}
    return spark.createDataFrame(ROWS, "doc_id long, text string, lang string, source string, n_chars long").withColumns(extra)


@pytest.fixture(scope="session")
def odd_pages(odd_docs):
    return odd_docs.select(F.col("doc_id").alias("page_id"), F.col("text").alias("html"), F.col("lang").alias("url"), "kept", "source")

from __future__ import annotations

import pytest


@pytest.fixture(scope="session")
def docs(spark, sf_dir):
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


@pytest.fixture(scope="session")
def odd(spark, tmp_path_factory):
    """Nulls, empty and very long texts, ties, repeated rows, and columns whose names clash with inner ones."""
    rows = [
        (1, None, "en", "a"), (2, "", None, "a"), (3, " \t\n ", "en", None), (4, "one", "en", "a"), (5, "one", "fr", "b"), (5, "one", "fr", "b"), (6, " o n e ", "en", "a"),
        (None, "one", "en", "a"), (7, "12 34 !!", "en", "a"), (8, "é" * 3000 + " " + "word " * 40_000, "en", "a"), (9, "x  y\n z", "de", "b"), (10, "the same words here again", "en", "a"), (11, "The same words here again", "en", "a"),
    ]
    extra = "fp long, digest string, file string, row long, n long, kept boolean, ids binary, host string, hash long, tokens long, topic string, rep long, component long, label_id long"
    schema = f"doc_id long, text string, lang string, source string, {extra}"
    path = f"file://{tmp_path_factory.mktemp('odd')}/documents.parquet"
    spark.createDataFrame([(*r, *[None] * 14) for r in rows], schema).coalesce(2).write.parquet(path)
    return spark.read.parquet(path)


@pytest.fixture(scope="session")
def none(odd, tmp_path_factory):
    path = f"file://{tmp_path_factory.mktemp('none')}/documents.parquet"
    odd.limit(0).write.parquet(path)
    return odd.sparkSession.read.schema(odd.schema).parquet(path)

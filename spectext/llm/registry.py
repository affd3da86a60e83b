"""The subpackage's queries and their SQL, by the names that the driver runs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spectext.llm.common import table
from spectext.llm.exact_dedup import exact_dedup
from spectext.llm.html_text import main_text
from spectext.llm.language_id import language_id
from spectext.llm.media import media_columns
from spectext.llm.mixing import mix
from spectext.llm.packing import pack_documents
from spectext.llm.simhash import simhash_components
from spectext.llm.token_counts import token_counts
from spectext.llm.token_output import token_output
from spectext.llm.url_filter import url_filter


def op1_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"))


def op2_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_output(spark, table(spark, sf_dir, "documents"))


def op3_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Labels are the documents'; a page's url ends in the number of the document it shows."""
    labels = table(spark, sf_dir, "labels")
    bad = labels.select(F.col("doc_id").alias("label_id"), F.greatest(F.coalesce("toxic", F.lit(0)), 1 - F.coalesce("quality", F.lit(1))).alias("bad"))
    key = F.try_to_number(F.regexp_extract(F.col("url"), "://[^/?#]*/(?:[^?#]*/)?([0-9]{1,18})[^/?#]*/?(?:[?#]|$)", 1), F.lit("9" * 18)).cast("long")
    return url_filter(table(spark, sf_dir, "pages"), bad, key)


def op4_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return main_text(table(spark, sf_dir, "pages"))


def op5_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The time-coded arrays are columns of the result; feature is their digest."""
    found = media_columns(table(spark, sf_dir, "documents"))
    digest = F.lpad(F.lower(F.hex(F.xxhash64("hashes", "times"))), 16, "0")
    return found.withColumn("feature", F.concat_ws(":", F.size("hashes").cast("string"), digest))


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix(table(spark, sf_dir, "documents"))


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(table(spark, sf_dir, "documents")).drop("file", "row")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id(table(spark, sf_dir, "documents"))


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_components(table(spark, sf_dir, "documents"))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack_documents(table(spark, sf_dir, "documents"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    named = (op1_token_counts, op2_token_output, op3_url_filter, op4_html_text, op5_media, op6_mixing, op7_exact_dedup, op8_language_id, op9_simhash, op10_packing)
    return {f.__name__: f for f in named}


EXACT_SQL = """
WITH given AS (SELECT doc_id, coalesce(text, '') AS whole, regexp_replace(coalesce(text, ''), '[\\x20\\x09-\\x0D]', '', 'g') AS bare FROM documents)
SELECT doc_id, first_value(doc_id) OVER best AS keep_id, count(*) OVER (PARTITION BY bare) AS group_size, row_number() OVER best = 1 AS kept, sha256(bare) AS text_sha256
FROM given WINDOW best AS (PARTITION BY bare ORDER BY length(whole) DESC, doc_id)
"""


def oracle_sql() -> dict[str, str]:
    """Of the ten, only exact duplicates can be said in SQL whole; the others are tested against brute force."""
    return {"op7_exact_dedup": EXACT_SQL}

"""Operator 7: exact duplicates with keyed streaming state that never expires.

Documents are keyed by the SHA-256 of their text without white space. The keys, with
a stable identifier and a content locator (file and row), run through a Structured
Streaming aggregation whose state is kept by RocksDB on disk and in the checkpoint: a
row per digest, partly aggregated before the shuffle, so that a digest held by a
third of all rows costs its task no more than others. A later run on the same
checkpoint meets all that was seen before. The texts behind hits, those of earlier runs
included, are then fetched by their locators and grouped by their full bytes; digests
whose texts differ are split. The files of earlier runs must still be there.

Of equal texts the row with the most code points in the original text stays, then
the smallest doc_id, then the first by locator. Nulls: a null text is empty; a null
doc_id comes after all others. Repeated rows are a group of which one stays. An empty
table gives no row. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.errors import AnalysisException
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spectext.llm.common import fresh_names, fresh_path, staged, text_or_empty

#: The only way in which \s-like classes differ between engines is here: fixed by the contract.
WHITE_SPACE = "[\\x20\\x09-\\x0D]"
ROCKSDB = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
STATE_STORE = {
    "spark.sql.streaming.stateStore.providerClass": ROCKSDB,
    # Without it each of many small stores would reserve megabytes ahead of need.
    "spark.sql.streaming.stateStore.rocksdb.allowFAllocate": "false",
}
#: Hits' locators (some 100 bytes each) are broadcast up to so many, joined by shuffle beyond.
BROADCAST_HITS = 100_000

KEYED_SCHEMA = "doc_id long, n_chars long, digest string, file string, row long"


def normalised(text: Column) -> Column:
    return F.regexp_replace(text, WHITE_SPACE, "")


def _located(documents: DataFrame) -> DataFrame:
    """doc_id, text, file, row; documents that don't come straight from files are written first."""
    wanted = [F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")]
    try:
        return documents.select(*wanted, *_locator(documents))
    except AnalysisException:  # no file lies behind the rows
        written = staged(documents.select(*wanted), "content")
        return written.select("doc_id", "text", *_locator(written))


def _locator(documents: DataFrame) -> list[Column]:
    """file and row of each row, also where a column has the name of the metadata."""
    found = documents.metadataColumn("_metadata")
    return [found["file_path"].alias("file"), found["row_index"].alias("row")]


def _earlier(hits: DataFrame, located: DataFrame) -> DataFrame | None:
    """text, file, row of the files that hits name and located hasn't: those of earlier runs."""
    # Names of files alone come to the driver, which lists them for any scan.
    here = located.select("file").distinct()
    files = [r["file"] for r in hits.select("file").distinct().join(here, "file", "left_anti").collect()]
    if not files:
        return None
    before = located.sparkSession.read.schema("text string").parquet(*files)
    return before.select(text_or_empty().alias("text"), *_locator(before))


def _rank() -> Column:
    """Larger is better: most code points, then least doc_id, then first locator."""
    order = F.coalesce(-F.col("doc_id"), F.lit(-(1 << 63)))
    return F.struct("n_chars", order.alias("order"), (-F.col("row")).alias("back"), "file", "doc_id")


class StreamingExactDedup:
    """State over all documents that were ever given; ``add`` may be called again and again."""

    def __init__(self, spark: SparkSession, home: str | None = None):
        self.spark = spark
        self.home = home or fresh_path(spark, "exact-dedup")

    def add(self, keyed: DataFrame) -> DataFrame:
        """Write keyed rows to the inbox and run them through the state. Returns the digests' latest rows."""
        keyed.write.mode("append").option("compression", "zstd").parquet(f"{self.home}/inbox")
        return self.run()

    def run(self) -> DataFrame:
        home, spark = self.home, self.spark

        def keep(batch: DataFrame, number: int) -> None:
            # A batch that runs again after a failure writes the same rows to the same place.
            batch.write.mode("overwrite").option("compression", "zstd").parquet(f"{home}/state/batch={number}")

        before = {key: spark.conf.get(key, None) for key in STATE_STORE}
        for key, value in STATE_STORE.items():
            spark.conf.set(key, value)
        try:
            source = spark.readStream.schema(KEYED_SCHEMA).parquet(f"{home}/inbox")
            state = source.groupBy("digest").agg(F.max(_rank()).alias("best"), F.count("*").alias("group_size"))
            query = state.writeStream.outputMode("update").foreachBatch(keep).option("checkpointLocation", f"{home}/checkpoint").trigger(availableNow=True).start()
            query.awaitTermination()
        finally:
            for key, value in before.items():
                spark.conf.unset(key) if value is None else spark.conf.set(key, value)
        schema = "digest string, best struct<n_chars:long,order:long,back:long,file:string,doc_id:long>, group_size long, batch int"
        if spark.read.schema(KEYED_SCHEMA).parquet(f"{home}/inbox").isEmpty():
            return spark.createDataFrame([], schema).drop("batch")
        rows = spark.read.schema(schema).parquet(f"{home}/state")
        last = rows.groupBy("digest").agg(F.max("batch").alias("batch"))
        return rows.join(last, ["digest", "batch"]).drop("batch") if rows.agg(F.max("batch")).first()[0] else rows.drop("batch")


def _by_bytes(located: DataFrame, hits: DataFrame) -> DataFrame:
    """Hits by digest and full normalised bytes: group's best row and size. hits: digest, doc_id, n_chars, file, row."""
    few = hits.count() <= BROADCAST_HITS
    wanted = F.broadcast(hits) if few else hits
    held = located.select("file", "row", normalised(F.col("text")).alias("bytes")).join(wanted, ["file", "row"])
    return held.groupBy("digest", "bytes").agg(F.max(_rank()).alias("best"), F.count("*").alias("group_size"))


def sha256_hex(data: Column) -> Column:
    return F.sha2(data.cast("binary"), 256)


def exact_dedup(documents: DataFrame, dedup: StreamingExactDedup | None = None, digest: Callable[[Column], Column] = sha256_hex) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256, file and row: one row per document of this run and, on the same state, of earlier ones.

    digest: of the normalised text, as a string; texts are equal only if their full bytes are, whatever it is.
    """
    spark = documents.sparkSession
    dedup = dedup or StreamingExactDedup(spark)
    located = _located(documents)
    keys = digest(normalised(F.col("text"))).alias("digest")
    state = dedup.add(located.select("doc_id", F.length("text").cast("long").alias("n_chars"), keys, "file", "row"))
    keyed = spark.read.schema(KEYED_SCHEMA).parquet(f"{dedup.home}/inbox")
    result = keyed.join(state, "digest").select(*keyed.columns, "best", "group_size")

    hits = result.where("group_size > 1").select("digest", "doc_id", "n_chars", "file", "row")
    before = _earlier(hits, located)
    located = located.select("text", "file", "row")
    located = located if before is None else located.unionByName(before)
    groups = staged(_by_bytes(located, hits).withColumn("bytes_sha", F.sha2("bytes", 512)).select("digest", "bytes_sha", "best", "group_size"), "byte-groups")
    split = groups.groupBy("digest").agg(F.count("*").alias("n")).where("n > 1").select("digest")
    if not split.isEmpty():
        result = _split_collisions(located, result, groups, split)
    kept = (F.col("best.file") == F.col("file")) & (F.col("best.back") == -F.col("row"))
    return result.select("doc_id", F.col("best.doc_id").alias("keep_id"), "group_size", kept.alias("kept"), F.col("digest").alias("text_sha256"), "file", "row")


def _split_collisions(located: DataFrame, result: DataFrame, groups: DataFrame, split: DataFrame) -> DataFrame:
    """Rows of digests that different texts share, each with the best row of its own text."""
    whole = result.join(split, "digest", "left_anti")
    parts = result.join(split, "digest", "left_semi").drop("best", "group_size")
    shas = located.select("file", "row", F.sha2(normalised(F.col("text")).cast("binary"), 512).alias("bytes_sha"))
    parts = parts.join(shas, ["file", "row"]).join(groups, ["digest", "bytes_sha"])
    return whole.unionByName(parts.select(*whole.columns))


def distinct_documents(documents: DataFrame) -> DataFrame:
    """The rows of documents that stay; same columns, which may have any names.

    Null texts are empty texts, of which one stays; a null doc_id ranks behind all others; of repeated
    rows the first by locator stays. An empty table gives none. Rows that don't come straight from files
    are written first.
    """
    columns = documents.columns
    try:
        where = _locator(documents)
        documents.select(*where)
    except AnalysisException:
        documents = staged(documents, "content")
        where = _locator(documents)
    file, row, stay_file, stay_row = fresh_names(documents, "file", "row", "stay_file", "stay_row")
    stay = exact_dedup(documents).where("kept").select(F.col("file").alias(stay_file), F.col("row").alias(stay_row))
    given = documents.select(*(documents[c] for c in columns), where[0].alias(file), where[1].alias(row))
    return given.join(stay, (F.col(file) == F.col(stay_file)) & (F.col(row) == F.col(stay_row)), "left_semi").select(*columns)

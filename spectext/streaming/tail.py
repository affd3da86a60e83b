"""Streams over growing text files: tailing, windows, sessions, deduplication, unfinished records."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor
from pyspark.sql.types import StringType, StructField, StructType

from spectext.sources.datasource import register
from spectext.sources.dialect import Dialect
from spectext.sources.shared import shared_path


def tail(spark: SparkSession, path: str, dialect: Dialect, schema: StructType) -> DataFrame:
    """Rows of whole records as files under path grow; offsets are the files' cursors."""
    register(spark)
    return spark.readStream.format("spectext").schema(schema).option("dialect", dialect.to_json()).load(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there now, and give what it wrote."""
    spark = stream.sparkSession
    out, at = shared_path(spark, "stream-out"), shared_path(spark, "stream-checkpoint")

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    stream.writeStream.outputMode(mode).foreachBatch(keep).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/batch=*")


def tumbling(events: DataFrame, width: str = "1 hour", delay: str = "10 minutes", by: Column | None = None) -> DataFrame:
    keys = [F.window("ts", width), *([by] if by is not None else [])]
    return events.withWatermark("ts", delay).groupBy(*keys).agg(F.count("*").alias("n"))


def sliding(events: DataFrame, width: str = "1 hour", slide: str = "30 minutes", delay: str = "10 minutes") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy(F.window("ts", width, slide)).agg(F.count("*").alias("n"))


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str | None = "10 minutes", by: Column | None = None) -> DataFrame:
    """Without a delay no row is late: for complete output, which keeps all state anyway. A watermark starts in 1970 and drops what is older."""
    keys = [F.session_window("ts", gap), "user_id", *([by] if by is not None else [])]
    return (events if delay is None else events.withWatermark("ts", delay)).groupBy(*keys).agg(F.count("*").alias("n"))


def all_sessions(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """user_id, began, n by a complete drain; a row without a time, which a window leaves out, is a session of its own."""
    # Such rows stand together at one instant, under a key of their own, and are told apart at the end, some at a time.
    at = events.select("user_id", F.col("ts").isNull().alias("untimed"), F.coalesce("ts", F.lit("1970-01-01").cast(events.schema["ts"].dataType)).alias("ts"))
    out = drain(sessions(at, gap, None, F.col("untimed")), "complete")
    timed = out.where("not untimed").select("user_id", F.col("session_window.start").alias("began"), "n")
    runs = out.where("untimed").select("user_id", "n", F.explode(F.expr("sequence(0L, n - 1, 4096L)")).alias("first"))
    rest = runs.select("user_id", F.explode(F.expr("sequence(first, least(first + 4096, n) - 1)")))
    return timed.unionByName(rest.select("user_id", F.lit(None).cast(events.schema["ts"].dataType).alias("began"), F.lit(1).cast("long").alias("n")))


def distinct_within(events: DataFrame, keys: list[str], delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(keys)


class CarryRecord(StatefulProcessor):
    """Text fragments of one file to whole records: what is unfinished is the state, and waits for its rest."""

    def __init__(self, quote: str = '"', terminator: str = "\n"):
        self.quote, self.terminator = quote, terminator

    def init(self, handle) -> None:
        self.rest = handle.getValueState("rest", StructType([StructField("text", StringType())]))

    def handleInputRows(self, key, rows, timer_values):
        held = (self.rest.get() or ("",))[0] if self.rest.exists() else ""
        text = held + "".join(pd.concat(list(rows)).sort_values("n")["fragment"])
        parts, start, inside = [], 0, False
        for i, c in enumerate(text):
            if c == self.quote:
                inside = not inside
            elif c == self.terminator and not inside:
                parts.append(text[start:i])
                start = i + 1
        self.rest.update((text[start:],))
        yield pd.DataFrame({"file": pd.Series([key[0]] * len(parts), dtype=object), "record": pd.Series(parts, dtype=object)})

    def close(self) -> None:
        pass


def whole_records(fragments: DataFrame, factory: Callable[[], StatefulProcessor] = CarryRecord) -> DataFrame:
    """fragments: file, n, fragment -> file, record."""
    return fragments.groupBy("file").transformWithStateInPandas(factory(), "file string, record string", "Append", "None")

"""Helpers that the ten operators share: the shared folder and input columns."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share.

    It is what the cluster names in ``spark.checkpoint.dir``. Where that is unset, a
    master on this machine alone, as in tests, gets a temporary folder; any other is refused.
    """
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not found:
        if not spark.sparkContext.master.split("[")[0] == "local":
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        found = "file://" + tempfile.mkdtemp(prefix="spectext-")
        spark.sparkContext.setCheckpointDir(found)
        found = spark.sparkContext.getCheckpointDir() or found
    return found.rstrip("/")


#: Paths of intermediate tables, in the order in which they were named.
_named: list[str] = []


def fresh_path(spark: SparkSession, name: str) -> str:
    _named.append(f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}")
    return _named[-1]


def forget(spark: SparkSession, path: str) -> None:
    """Delete an intermediate table."""
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    if path in _named:
        _named.remove(path)


@contextmanager
def intermediate(spark: SparkSession) -> Iterator[None]:
    """Tables that are named inside are deleted at the end: for results that were written elsewhere."""
    before = len(_named)
    try:
        yield
    finally:
        for path in _named[before:]:
            forget(spark, path)


def fresh_names(df: DataFrame, *names: str) -> list[str]:
    """Column names like those given that df hasn't, whatever their case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it again: computed once, lineage cut.

    Unlike a cache, the files survive the loss of an executor.
    """
    path = fresh_path(df.sparkSession, name)
    df.write.option("compression", "zstd").parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.staged_at = path
    return out


def text_or_empty(name: str = "text") -> Column:
    return F.coalesce(F.col(name).cast("string"), F.lit(""))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")

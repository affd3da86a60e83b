"""Planning: files, chunks, and how they are dealt over tasks."""

from __future__ import annotations

import math
from bisect import bisect_right
from dataclasses import dataclass
from itertools import accumulate

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spectext.sources.shared import written

CHUNK_BYTES = 1 << 20
#: Files up to which a plan is a list on the driver (some 100 bytes each), beyond which it is a table.
FILES_HERE = 100_000
FILE_SCHEMA = "file_id long, path string, file_len long"


def _listing(spark: SparkSession, paths: list[str] | str) -> DataFrame:
    """path, file_len; a column-pruned listing, no content is read."""
    paths = [paths] if isinstance(paths, str) else list(paths)
    return spark.read.format("binaryFile").option("recursiveFileLookup", "true").load(paths).select("path", F.col("length").alias("file_len"))


def listed(spark: SparkSession, paths: list[str] | str) -> list[tuple[int, str, int]] | None:
    """(file_id, path, file_len) in path order; None where there are more than FILES_HERE."""
    rows = _listing(spark, paths).limit(FILES_HERE + 1).collect()
    return [(i, r["path"], r["file_len"]) for i, r in enumerate(sorted(rows))] if len(rows) <= FILES_HERE else None


def list_files(spark: SparkSession, paths: list[str] | str) -> DataFrame:
    """file_id, path, file_len in path order."""
    here = listed(spark, paths)
    if here is not None:
        return spark.createDataFrame(here, FILE_SCHEMA)
    return written(_listing(spark, paths).orderBy("path").select(F.monotonically_increasing_id().alias("file_id"), "path", "file_len"), "files")


def plan_chunks(files: DataFrame, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """Equal, byte-aligned chunks of every file, as rows of offsets."""
    last = F.ceil(F.col("file_len") / F.lit(chunk_bytes)).cast("long") - 1
    numbered = files.where("file_len > 0").select("*", F.explode(F.sequence(F.lit(0).cast("long"), last)).alias("chunk_no"))
    lo = F.col("chunk_no") * chunk_bytes
    return numbered.select("file_id", "path", "file_len", "chunk_no", lo.alias("lo"), F.least(lo + chunk_bytes, "file_len").alias("hi"), F.lit(None).cast("long").alias("cursor"))


@dataclass(frozen=True)
class ChunkPlan:
    """Chunks by number, of files that the driver knows: a task computes its chunks' offsets itself."""

    files: list[tuple[int, str, int]]
    chunk_bytes: int
    ends: list[int]

    @staticmethod
    def of(files: list[tuple[int, str, int]], chunk_bytes: int) -> ChunkPlan:
        return ChunkPlan(files, chunk_bytes, list(accumulate(-(-n // chunk_bytes) for _, _, n in files)))

    def chunk(self, number: int) -> dict:
        at = bisect_right(self.ends, number)
        file_id, path, file_len = self.files[at]
        chunk_no = number - (self.ends[at - 1] if at else 0)
        lo = chunk_no * self.chunk_bytes
        return {"file_id": file_id, "path": path, "file_len": file_len, "chunk_no": chunk_no, "lo": lo, "hi": min(lo + self.chunk_bytes, file_len), "cursor": None}


@dataclass
class Plan:
    """rows: what tasks get, chunk rows or, with known, their numbers (id); already dealt over tasks."""

    rows: DataFrame
    known: ChunkPlan | None
    n_chunks: int
    n_bytes: int


def planned(spark: SparkSession, paths: list[str] | str, chunk_bytes: int | None = None, limit: int | None = None) -> Plan:
    """The chunks of a job. Tasks get neighbouring chunks, so a file is read in long runs.

    chunk_bytes: None for adaptive_chunk_bytes of the whole. limit: tasks at most.
    """
    here, cores = listed(spark, paths), spark.sparkContext.defaultParallelism
    if here is not None:
        n_bytes = sum(n for _, _, n in here)
        size = chunk_bytes or adaptive_chunk_bytes(n_bytes)
        known = ChunkPlan.of([f for f in here if f[2]], size)
        n = known.ends[-1] if known.ends else 0
        return Plan(spark.range(0, n, 1, tasks_for(n, n_bytes, cores, limit)), known, n, n_bytes)
    files = list_files(spark, paths)
    n_bytes = files.agg(F.sum("file_len")).first()[0] or 0
    size = chunk_bytes or adaptive_chunk_bytes(n_bytes)
    n = files.agg(F.sum(F.ceil(F.col("file_len") / size))).first()[0] or 0
    return Plan(assign(plan_chunks(files, size), tasks_for(n, n_bytes, cores, limit)), None, n, n_bytes)


def parallelism(chunks: int, hardware: int, limit: int | None = None) -> int:
    """Tasks at once: no more than threads, chunks, or six times the whole root of the chunks."""
    return max(1, min(x for x in (hardware, chunks, 6 * math.isqrt(chunks), limit) if x is not None))


def adaptive_chunk_bytes(total: int, least: int = CHUNK_BYTES, most: int = 32 << 20, chunks: int = 1 << 20) -> int:
    """The least size, doubled until there are no more than a million chunks, within a bound that a worker's memory sets."""
    size = least
    while size < most and total > size * chunks:
        size *= 2
    return size


def assign(chunks: DataFrame, tasks: int) -> DataFrame:
    """Deal chunk rows (offsets, never file bytes) over tasks; the scheduler hands them to free cores."""
    return chunks.repartition(max(1, tasks), "file_id", "chunk_no")


#: A task gets so many bytes or chunks before another one is worth its start.
TASK_BYTES, TASK_CHUNKS = 4 << 20, 256


def tasks_for(chunks: int, n_bytes: int, cores: int, limit: int | None = None, waves: int = 4) -> int:
    """Tasks for a job: as much work in each as pays, and some waves of those that run at once where there is enough."""
    worth = max(-(-n_bytes // TASK_BYTES), -(-chunks // TASK_CHUNKS))
    wide = waves * parallelism(chunks, cores)
    return max(1, min(x for x in (worth, chunks, wide if worth <= 64 * wide else worth // 64, limit) if x is not None))

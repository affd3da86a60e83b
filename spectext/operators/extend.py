"""The method beyond delimited text: other line formats."""

from __future__ import annotations

import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spectext.plans import chunks as planning
from spectext.sources.ranges import RangeReader


#: Bytes from a line's start that a pattern may look at.
LOOK = 64 << 10


def _begins_at(block: bytes, at: int, begins: re.Pattern | None) -> bool:
    return begins is None or begins.match(memoryview(block)[at : at + LOOK]) is not None


def _first_record(reader: RangeReader, lo: int, hi: int, file_len: int, begins: re.Pattern | None) -> int | None:
    """The first position in [lo, hi) at which a record begins: behind a line break and, with begins, where that matches."""
    for at in range(lo, hi, LOOK):
        stop, base = min(hi, at + LOOK), max(0, at - 1)
        # Lines that begin before stop, and what the pattern may see of the last of them.
        block = bytes(reader.read(base, min(file_len, stop + LOOK)))
        if at == 0 and _begins_at(block, 0, begins):
            return 0
        for m in re.finditer(rb"\n", block[: stop - 1 - base]):
            if _begins_at(block, m.end(), begins):
                return base + m.end()
    return None


def _record_ranges(spark: SparkSession, paths, begins: str | None, chunk_bytes: int) -> DataFrame:
    """path, lo, hi of whole records, a row for each chunk in which one begins, dealt over tasks.

    A range ends where the next chunk's first record begins, so that each byte is read for one range, however many
    chunks a record covers. What stands before a file's first record is in none.
    """
    plan = planning.planned(spark, paths, chunk_bytes)

    def run(batches: Iterator[pa.RecordBatch], known=plan.known) -> Iterator[pa.RecordBatch]:
        pattern = None if begins is None else re.compile(begins.encode())
        for batch in batches:
            found = []
            for row in batch.to_pylist():
                c = known.chunk(row["id"]) if known else row
                reader = RangeReader(c["path"], 2 * LOOK)
                first = _first_record(reader, c["lo"], c["hi"], c["file_len"], pattern)
                reader.close()
                if first is not None:
                    found.append({k: c[k] for k in ("file_id", "path", "file_len", "chunk_no")} | {"lo": first})
            yield pa.RecordBatch.from_pylist(found, pa.schema([("file_id", pa.int64()), ("path", pa.string()), ("file_len", pa.int64()), ("chunk_no", pa.int64()), ("lo", pa.int64())]))

    firsts = plan.rows.mapInArrow(run, "file_id long, path string, file_len long, chunk_no long, lo long")
    behind = F.lead("lo").over(Window.partitionBy("file_id").orderBy("chunk_no"))
    ranges = firsts.select("file_id", "path", "chunk_no", "lo", F.coalesce(behind, F.col("file_len")).alias("hi"))
    return planning.assign(ranges, planning.tasks_for(plan.n_chunks, plan.n_bytes, spark.sparkContext.defaultParallelism))


def _ranges_of(batches: Iterator[pa.RecordBatch], ahead: int = 0) -> Iterator[tuple[int, int, bytes]]:
    """(position, bytes in the range, these bytes and those ahead)."""
    for batch in batches:
        for r in batch.to_pylist():
            reader = RangeReader(r["path"])
            data = bytes(reader.read(r["lo"], r["hi"] + ahead))
            reader.close()
            yield r["lo"], r["hi"] - r["lo"], data


def fold_jsonl(spark: SparkSession, paths, chunk_bytes: int = planning.CHUNK_BYTES) -> DataFrame:
    """JSON Lines: a line break is never inside a value, so one guess is enough; the parser is the oracle.

    start_pos, line (text that is valid JSON); a line that isn't raises.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for at, _, data in _ranges_of(batches):
            starts, lines = [], []
            for line in data.split(b"\n"):
                if line:
                    json.loads(line)
                    starts.append(at)
                    lines.append(line.decode())
                at += len(line) + 1
            yield pa.RecordBatch.from_pydict({"start_pos": pa.array(starts, pa.int64()), "line": pa.array(lines, pa.string())})

    return _record_ranges(spark, paths, None, chunk_bytes).mapInArrow(run, "start_pos long, line string")


def fold_multiline(spark: SparkSession, paths, start_regex: str, chunk_bytes: int = planning.CHUNK_BYTES) -> DataFrame:
    """Records of several lines, each begun by a line that matches; the pattern is the oracle. start_pos, record.

    The pattern sees LOOK bytes from a line's start. Lines before a file's first match are left out.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        begins = re.compile(start_regex.encode())
        for at, size, data in _ranges_of(batches, LOOK):
            cuts = [m.end() for m in re.finditer(rb"\n", data[: size - 1]) if _begins_at(data, m.end(), begins)]
            edges = [0, *cuts, size]
            records = [data[a:b].removesuffix(b"\n").decode() for a, b in zip(edges, edges[1:], strict=False)]
            yield pa.RecordBatch.from_pydict({"start_pos": pa.array([at + e for e in edges[:-1]], pa.int64()), "record": pa.array(records, pa.string())})

    return _record_ranges(spark, paths, start_regex, chunk_bytes).mapInArrow(run, "start_pos long, record string")


def sessionised_lines(spark: SparkSession, lines: DataFrame, start_regex: str) -> DataFrame:
    """The same by lines with an order: n, value. For comparison; one window over all lines of a file."""
    marked = lines.withColumn("record_no", F.sum(F.col("value").rlike(start_regex).cast("int")).over(Window.orderBy("n")))
    grouped = marked.groupBy("record_no").agg(F.array_sort(F.collect_list(F.struct("n", "value"))).alias("lines"))
    return grouped.select("record_no", F.array_join("lines.value", "\n").alias("record"))

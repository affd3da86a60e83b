"""spark.read.format("spectext") and spark.readStream.format("spectext").

Batch: a data source can't run a job while it is planned, so ``load`` runs the speculative
one first and hands over its boundary index: every range is a partition. Without an index
a file is a partition, and files over ``whole_file_bytes`` are refused. Stream: files of
one folder are tailed; the offset holds each file's cursor, the end of its last whole
record, so an unfinished record waits for its rest. A batch takes all whole records that
are there, since Spark asks for the end once where a run is to take what is available,
and is split at ends of records into ranges that are read in parallel.
"""

from __future__ import annotations

import json
import os
from dataclasses import dataclass

import pyarrow as pa
from pyspark.sql.datasource import DataSource, DataSourceReader, DataSourceStreamReader, InputPartition
from pyspark.sql.types import StructType

from spectext.operators.attempt import Rules, data_start, escaped_at, run_attempt
from spectext.operators.records import arrow_types, batches_of, typed_columns
from spectext.sources.dialect import Dialect, ParseError
from spectext.sources.ranges import RangeReader, local_path


#: Without an index, larger files are refused; bytes of a range of a stream's batch.
WHOLE_FILE_BYTES, RANGE_BYTES = 64 << 20, 16 << 20


@dataclass
class TextRange(InputPartition):
    path: str
    lo: int
    hi: int


def _files(options: dict) -> list[tuple[str, int]]:
    at = local_path(options["path"])
    if at is None:
        from pyarrow import fs

        store, inner = fs.FileSystem.from_uri(options["path"])
        return sorted((options["path"].split("://")[0] + "://" + f.path, f.size) for f in store.get_file_info(fs.FileSelector(inner)) if f.is_file and f.base_name[0] not in "._")
    if os.path.isfile(at):
        return [(at, os.path.getsize(at))]
    return sorted((os.path.join(at, n), os.path.getsize(os.path.join(at, n))) for n in os.listdir(at) if n[0] not in "._")


def _read(part: TextRange, dialect: Dialect, schema: StructType):
    rules = Rules(dialect, len(schema), "none")
    reader = RangeReader(part.path)
    attempt = run_attempt(reader, part.lo, part.hi, part.hi, rules, cursor=part.lo)
    if attempt.outcome == "rejected":
        raise ParseError(part.path, -1, attempt.err_pos, attempt.err_code)
    if attempt.outcome == "ok":
        yield from batches_of(typed_columns(attempt.parsed, schema, schema.names), schema.names, arrow_types(schema))


class SpecTextReader(DataSourceReader):
    def __init__(self, schema: StructType, options: dict):
        self.schema, self.options = schema, options
        self.dialect = Dialect.from_json(options["dialect"]) if "dialect" in options else Dialect()

    def partitions(self):
        index = self.options.get("boundary_index")
        if index:
            import pyarrow.dataset as ds

            rows = ds.dataset(local_path(index) or index, format="parquet", exclude_invalid_files=True).to_table(columns=["path", "first_pos", "end_pos"]).to_pylist()
            return [TextRange(r["path"], r["first_pos"], r["end_pos"]) for r in rows]
        files, most = _files(self.options), int(self.options.get("whole_file_bytes", WHOLE_FILE_BYTES))
        for path, size in files:
            if size > most:
                raise ValueError(f"{path} has {size} bytes: read it with spectext.sources.datasource.load, or give a boundary_index (whole_file_bytes is {most})")
        return [TextRange(p, data_start(RangeReader(p), self.dialect, n), n) for p, n in files if n]

    def read(self, partition: TextRange):
        yield from _read(partition, self.dialect, self.schema)


class SpecTextStreamReader(DataSourceStreamReader):
    def __init__(self, schema: StructType, options: dict):
        self.schema, self.options = schema, options
        self.dialect = Dialect.from_json(options["dialect"]) if "dialect" in options else Dialect()
        self.cursors: dict[str, int] = {}
        # Ends of records at which a batch's ranges are cut, by file.
        self.cuts: dict[str, list[int]] = {}

    def initialOffset(self) -> dict:
        return {"cursors": "{}"}

    def _ends(self, path: str, at: int, size: int) -> list[int]:
        """The last end of a record in each range of RANGE_BYTES that has one, from a record's start on."""
        from spectext.functions.kernel import compile_kernel
        import numpy as np

        kernel, reader, inside, out = compile_kernel(self.dialect), RangeReader(path), False, []
        for start in range(at, size, RANGE_BYTES):
            escaped = start > at and escaped_at(reader, start, self.dialect)
            scan = kernel(np.frombuffer(reader.read(start, min(size, start + RANGE_BYTES)), np.uint8), inside, escaped)
            if len(scan.ends):
                out.append(start + int(scan.ends[-1]) + 1)
            inside = scan.inside_after
        reader.close()
        return out

    def latestOffset(self) -> dict:
        """Each file's last whole record: looked for behind the cursor that is known, to the file's end."""
        for path, size in _files(self.options):
            at = self.cursors.get(path)
            if at is None:
                at = data_start(RangeReader(path), self.dialect, size)
            if size < at:
                raise ParseError(path, -1, size, "misaligned", "the file has become shorter than its cursor")
            found = self._ends(path, at, size)
            self.cuts.setdefault(path, []).extend(found)
            self.cursors[path] = found[-1] if found else at
        return {"cursors": json.dumps(self.cursors, sort_keys=True)}

    def partitions(self, start: dict, end: dict):
        old, new = json.loads(start["cursors"]), json.loads(end["cursors"])
        out = []
        for path, hi in sorted(new.items()):
            lo = old.get(path)
            lo = data_start(RangeReader(path), self.dialect, hi) if lo is None else lo
            if hi - lo > RANGE_BYTES and hi not in self.cuts.get(path, []):  # planned anew, after a restart
                self.cuts.setdefault(path, []).extend(self._ends(path, lo, hi))
            edges = [lo, *(c for c in sorted(set(self.cuts.get(path, []))) if lo < c < hi), hi]
            out += [TextRange(path, a, b) for a, b in zip(edges, edges[1:], strict=False) if a < b]
        return out

    def read(self, partition: TextRange):
        yield from _read(partition, self.dialect, self.schema)

    def commit(self, end: dict) -> None:
        done = json.loads(end["cursors"])
        self.cuts = {p: [c for c in cuts if c > done.get(p, 0)] for p, cuts in self.cuts.items()}


class SpecTextSource(DataSource):
    @classmethod
    def name(cls) -> str:
        return "spectext"

    def schema(self):
        from spectext.sources.sniff import read_sample, sniff_dialect, sniff_schema

        path, _ = _files(self.options)[0]
        sample = read_sample(path)
        dialect = Dialect.from_json(self.options["dialect"]) if "dialect" in self.options else sniff_dialect(sample).dialect
        return sniff_schema(sample, dialect)

    def reader(self, schema: StructType) -> SpecTextReader:
        return SpecTextReader(schema, dict(self.options))

    def streamReader(self, schema: StructType) -> SpecTextStreamReader:
        return SpecTextStreamReader(schema, dict(self.options))


def register(spark) -> None:
    spark.dataSource.register(SpecTextSource)


def load(spark, path: str, dialect: Dialect, schema: StructType, chunk_bytes: int | None = None):
    """The format's scan over ranges that the speculative job has proved, so that any file is read in parallel."""
    from spectext.operators.fold import count_records, speculative_fold
    from spectext.operators.records import save_index
    from spectext.sources.shared import shared_path

    register(spark)
    index = shared_path(spark, "boundary-index")
    save_index(speculative_fold(spark, path, dialect, len(schema), count_records(), chunk_bytes=chunk_bytes), index)
    return spark.read.format("spectext").schema(schema).option("dialect", dialect.to_json()).option("boundary_index", index).load(path)


__all__ = ["SpecTextSource", "load", "register", "pa"]

"""The approaches that speculation is compared with, by kind."""

from __future__ import annotations

import csv
import io
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from spectext.functions.kernel import compile_kernel, strict_faults
from spectext.operators import oracle as oracles
from spectext.operators.fold import count_records, speculative_fold
from spectext.operators.records import records_iter
from spectext.plans import chunks as planning
from spectext.sources.dialect import Dialect
from spectext.sources.ranges import RangeReader, open_file
from spectext.sources.shared import written


def _per_file(spark: SparkSession, paths, run, schema: str) -> DataFrame:
    files = planning.list_files(spark, paths)
    return files.repartition(max(1, files.count()), "file_id").mapInArrow(run, schema)


def sequential(spark: SparkSession, paths, dialect: Dialect) -> DataFrame:
    """One state machine and one task for each file: path, n_records."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in batch.to_pylist():
                with io.TextIOWrapper(io.BufferedReader(open_file(row["path"])), "utf-8", newline="") as f:
                    csv.field_size_limit(1 << 30)
                    rules = {"delimiter": dialect.delimiter, "doublequote": dialect.escape is None, "escapechar": dialect.escape}
                    n = sum(1 for _ in csv.reader(f, quotechar=dialect.quote, **rules) if _) if dialect.quoting else sum(1 for _ in csv.reader(f, delimiter=dialect.delimiter, quoting=csv.QUOTE_NONE))
                yield pa.RecordBatch.from_pydict({"path": [row["path"]], "n_records": pa.array([n - dialect.header], pa.int64())})

    return _per_file(spark, paths, run, "path string, n_records long")


def spark_multiline(spark: SparkSession, path: str, dialect: Dialect, schema: StructType) -> DataFrame:
    """The built-in quoted scan: right for standard quoting, one task for a file."""
    return spark.read.schema(schema).option("multiLine", True).option("sep", dialect.delimiter).option("quote", dialect.quote).option("escape", dialect.escape or dialect.quote).option("header", dialect.header).csv(path)


def spark_lines(spark: SparkSession, path: str, dialect: Dialect, schema: StructType) -> DataFrame:
    """The built-in line-split scan: parallel, and right only where no field holds a line break."""
    return spark.read.schema(schema).option("sep", dialect.delimiter).option("quote", dialect.quote).option("escape", dialect.escape or dialect.quote).option("header", dialect.header).csv(path)


def newline_count(spark: SparkSession, path: str) -> int:
    """Counts line breaks, in quotes or not: fast, and wrong on quoted files."""
    return spark.read.text(path).count()


def schema_oracle_reader(spark: SparkSession, paths, dialect: Dialect, n_cols: int, kinds: dict[int, pa.DataType], chunk_bytes: int = planning.CHUNK_BYTES) -> DataFrame:
    """Types and counts alone choose the state, with no strict grammar: attempts per chunk, and no stitch to prove them."""
    from spectext.operators.attempt import Rules
    from spectext.operators.fold import attempts_of

    return attempts_of(planning.planned(spark, paths, chunk_bytes), Rules(dialect, n_cols, "none"), count_records(), oracles.typed(kinds)).where("outcome = 'ok'")


#: Neighbouring transition maps that one row of the next level composes.
FAN_IN = 1024


def _chained(rows: DataFrame, states: int, last: bool) -> DataFrame:
    """Transition maps (ends, n by start state) of neighbours, composed FAN_IN at a time, in order; all of a file's if last."""
    group = F.lit(0) if last else F.floor(F.col("chunk_no") / FAN_IN)
    start = F.struct(F.array(*(F.lit(i) for i in range(states))).alias("ends"), F.array(*[F.lit(0).cast("long")] * states).alias("n"))

    def then(done, following):
        reached = [done["ends"][i] for i in range(states)]
        ends = F.array(*(F.get(following["ends"], at) for at in reached))
        n = F.array(*(done["n"][i] + F.get(following["n"], at) for i, at in enumerate(reached)))
        return F.struct(ends.alias("ends"), n.alias("n"))

    in_order = F.array_sort(F.collect_list(F.struct("chunk_no", "ends", "n")))
    composed = rows.groupBy("file_id", "path", group.cast("long").alias("chunk_no")).agg(in_order.alias("maps"))
    return composed.select("file_id", "path", "chunk_no", F.aggregate("maps", start, then).alias("c")).select("file_id", "path", "chunk_no", "c.*")


def all_states(spark: SparkSession, paths, dialect: Dialect, chunk_bytes: int = planning.CHUNK_BYTES) -> DataFrame:
    """Every chunk is scanned in every start state; the chunks' transition maps are composed in order, in a tree: path, n_records.

    A state is in quotes or not and, with an escape byte, whether the next byte is escaped.
    """
    starts = [(inside, escaped) for escaped in ((False, True) if dialect.quoting and dialect.escape else (False,)) for inside in ((False, True) if dialect.quoting else (False,))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = compile_kernel(dialect)
        for batch in batches:
            for c in batch.to_pylist():
                reader = RangeReader(c["path"])
                block = np.frombuffer(reader.read(c["lo"], c["hi"]), np.uint8)
                ends, counts = [], []
                for inside, escaped in starts:
                    scan = kernel(block, inside, escaped)
                    pending = bool(len(scan.escapes)) and int(scan.escapes[-1]) == len(block) - 1
                    unfinished = c["hi"] == c["file_len"] and not (len(scan.ends) and scan.ends[-1] == len(block) - 1)
                    ends.append(starts.index((scan.inside_after, pending)))
                    counts.append(len(scan.ends) + unfinished)
                row = {"file_id": c["file_id"], "path": c["path"], "chunk_no": c["chunk_no"], "ends": ends, "n": counts}
                yield pa.RecordBatch.from_pylist([row], pa.schema([("file_id", pa.int64()), ("path", pa.string()), ("chunk_no", pa.int64()), ("ends", pa.list_(pa.int32())), ("n", pa.list_(pa.int64()))]))
                reader.close()

    files = planning.list_files(spark, paths)
    most = -(-(files.agg(F.max("file_len")).first()[0] or 0) // chunk_bytes)
    chunks = planning.plan_chunks(files, chunk_bytes)
    maps = planning.assign(chunks, spark.sparkContext.defaultParallelism).mapInArrow(run, "file_id long, path string, chunk_no long, ends array<int>, n array<long>")
    while most > FAN_IN:
        maps, most = _chained(maps, len(starts), False), -(-most // FAN_IN)
    return _chained(maps, len(starts), True).select("path", (F.col("n")[0] - int(dialect.header)).alias("n_records"))


def quote_pattern_two_pass(spark: SparkSession, paths, dialect: Dialect, chunk_bytes: int = planning.CHUNK_BYTES) -> DataFrame:
    """Standard quoting only: a quote's neighbours betray the state; where none does, quote parities of all chunks are summed first.

    path, n_records, decided (chunks whose state the pattern gave), chunks.
    """

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = compile_kernel(dialect)
        for batch in batches:
            for c in batch.to_pylist():
                reader = RangeReader(c["path"])
                before = int(reader.read(c["lo"] - 1, c["lo"])[0]) if c["lo"] else -1
                block = np.frombuffer(reader.read(c["lo"], c["hi"]), np.uint8)
                wrong = [len(strict_faults(block, kernel(block, inside, False), dialect, before, c["hi"] == c["file_len"])) > 0 for inside in (False, True)]
                guess = 0 if c["lo"] == 0 or (wrong[1] and not wrong[0]) else 1 if wrong[0] and not wrong[1] else -1
                quotes = int((block == ord(dialect.quote)).sum())
                row = {k: c[k] for k in ("file_id", "path", "file_len", "chunk_no", "lo", "hi")} | {"guess": guess, "quotes": quotes}
                yield pa.RecordBatch.from_pylist([row], pa.schema([("file_id", pa.int32()), ("path", pa.string()), ("file_len", pa.int64()), ("chunk_no", pa.int64()), ("lo", pa.int64()), ("hi", pa.int64()), ("guess", pa.int32()), ("quotes", pa.int64())]))

    def second(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = compile_kernel(dialect)
        for batch in batches:
            for c in batch.to_pylist():
                block = np.frombuffer(RangeReader(c["path"]).read(c["lo"], c["hi"]), np.uint8)
                tail = c["hi"] == c["file_len"] and len(block) and block[-1] != dialect.line_byte
                n = int(kernel(block, bool(c["inside"]), False).is_end.sum() + tail)
                yield pa.RecordBatch.from_pydict({"path": [c["path"]], "decided": pa.array([int(c["guess"] >= 0)], pa.int64()), "n": pa.array([n], pa.int64())})

    chunks = planning.plan_chunks(planning.list_files(spark, paths), chunk_bytes)
    tasks = spark.sparkContext.defaultParallelism
    guesses = written(planning.assign(chunks, tasks).mapInArrow(first, "file_id int, path string, file_len long, chunk_no long, lo long, hi long, guess int, quotes long"), "guesses")
    before = Window.partitionBy("file_id").orderBy("chunk_no").rowsBetween(Window.unboundedPreceding, -1)
    parity = (F.coalesce(F.sum("quotes").over(before), F.lit(0)) % 2).cast("int")
    states = guesses.withColumn("parity", parity).withColumn("inside", F.when(F.col("guess") >= 0, F.col("guess")).otherwise(F.col("parity")))
    counted = states.repartition(tasks, "file_id", "chunk_no").mapInArrow(second, "path string, decided long, n long")
    return counted.groupBy("path").agg(F.sum("n").alias("n_records"), F.sum("decided").alias("decided"), F.count("*").alias("chunks"))


def dense_mask(spark: SparkSession, paths, dialect: Dialect, resident: bool = False, chunk_bytes: int = planning.CHUNK_BYTES, column_limit: int = 32, n_cols: int = 1) -> DataFrame:
    """Counts with a mask for every byte; no UTF-8 check or unescaping, few columns. resident: chunk bytes are held in memory."""
    from spectext.sources.dialect import RejectRecord

    if n_cols > column_limit:
        raise RejectRecord("column_limit", f"{n_cols} columns")

    def load(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for c in batch.to_pylist():
                data = bytes(RangeReader(c["path"]).read(c["lo"], c["hi"]))
                yield pa.RecordBatch.from_pydict({"file_id": pa.array([c["file_id"]], pa.int32()), "path": [c["path"]], "chunk_no": pa.array([c["chunk_no"]], pa.int64()), "data": [data]})

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for c in batch.to_pylist():
                block = np.frombuffer(c["data"], np.uint8)
                inside = np.logical_xor.accumulate(block == ord(dialect.quote)) if dialect.quoting else np.zeros(len(block), bool)
                ends = block == dialect.line_byte
                row = {"file_id": c["file_id"], "path": c["path"], "chunk_no": c["chunk_no"], "flip": int(inside[-1]), "plain": int((ends & ~inside).sum()), "flipped": int((ends & inside).sum())}
                yield pa.RecordBatch.from_pylist([row], pa.schema([("file_id", pa.int32()), ("path", pa.string()), ("chunk_no", pa.int64()), ("flip", pa.int32()), ("plain", pa.int64()), ("flipped", pa.int64())]))

    chunks = planning.assign(planning.plan_chunks(planning.list_files(spark, paths), chunk_bytes), spark.sparkContext.defaultParallelism)
    data = chunks.mapInArrow(load, "file_id int, path string, chunk_no long, data binary")
    if resident:
        data = data.cache()
        data.count()
    maps = data.mapInArrow(count, "file_id int, path string, chunk_no long, flip int, plain long, flipped long")
    before = Window.partitionBy("file_id").orderBy("chunk_no").rowsBetween(Window.unboundedPreceding, -1)
    state = maps.withColumn("inside", F.coalesce(F.sum("flip").over(before), F.lit(0)) % 2)
    return state.groupBy("path").agg(F.sum(F.when(F.col("inside") == 1, F.col("flipped")).otherwise(F.col("plain"))).alias("n_records"))


def lazy_iterator(spark: SparkSession, paths, dialect: Dialect, n_cols: int) -> int:
    """Records pulled one by one on the driver."""
    return sum(1 for _ in records_iter(spark, paths, dialect, n_cols))


def materialise_then_cast(spark: SparkSession, paths, dialect: Dialect, schema: StructType) -> DataFrame:
    """Text columns are written whole, read again, and cast: two jobs instead of a fused one."""
    from spectext.operators.records import read_spectext

    text = StructType([StructField(n, StringType()) for n in schema.names])
    stored = written(read_spectext(spark, paths, dialect, text), "all-text")
    return stored.select(*(F.col(f.name).cast(f.dataType).alias(f.name) for f in schema))


def byte_scan_bound(spark: SparkSession, mib: int = 256, tasks: int | None = None) -> float:
    """GB/s at which tasks behind a barrier touch one 8-byte word of every 64 bytes of their memory."""
    n = tasks or spark.sparkContext.defaultParallelism

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import time

        from pyspark import BarrierTaskContext

        for _ in batches:
            pass
        data = np.ones(mib << 17, dtype=np.int64)
        BarrierTaskContext.get().barrier()
        began = time.perf_counter()
        total = int(data[::8].sum())
        yield pa.RecordBatch.from_pydict({"seconds": [time.perf_counter() - began], "total": pa.array([total], pa.int64())})

    rows = spark.range(n).repartition(n).mapInArrow(run, "seconds double, total long", barrier=True).collect()
    return n * mib / 1024 * 1.073741824 / max(r["seconds"] for r in rows)


def speculative_count(spark: SparkSession, paths, dialect: Dialect, n_cols: int, chunk_bytes: int = planning.CHUNK_BYTES) -> int:
    return speculative_fold(spark, paths, dialect, n_cols, count_records(), chunk_bytes=chunk_bytes).value

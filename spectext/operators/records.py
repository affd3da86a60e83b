"""Records as DataFrames: two passes, one optimistic pass, or along a saved index."""

from __future__ import annotations

import re
from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import ByteType, IntegerType, LongType, StringType, StructField, StructType

from spectext.functions.fields import cast_column, first_bad_value
from spectext.operators import oracle as oracles
from spectext.operators.attempt import Attempt, Parsed, Rules, run_attempt, run_chunk, run_skipping
from spectext.operators.fold import FoldResult, attempts_of, count_records, kept_attempts, resolve, speculative_fold
from spectext.plans import chunks as planning
from spectext.operators.stitch import first_error
from spectext.sources.dialect import CHUNK_SCHEMA, Dialect, ParseError, RejectRecord
from spectext.sources.ranges import RangeReader
from spectext.sources.shared import written

BOUNDARY_SCHEMA = "file_id long, path string, chunk_no long, first_pos long, end_pos long, n_records long, first_row long"
POSITION = StructType([StructField("_file", StringType()), StructField("_chunk_no", LongType()), StructField("_start_pos", LongType()), StructField("_row_no", LongType())])
#: Bytes of a batch that goes to the JVM.
BATCH_BYTES = 8 << 20


def arrow_types(schema: StructType) -> list[pa.DataType]:
    from pyspark.sql.pandas.types import to_arrow_schema

    return [f.type for f in to_arrow_schema(schema)]


def boundaries(choices: DataFrame) -> DataFrame:
    """The stitched ranges with each one's first row number over all files."""
    taken = choices.where("err_code is null")
    per_file = taken.groupBy("file_id").agg(F.sum("n_records").alias("rows")).withColumn("some", F.floor(F.col("file_id") / 4096))
    # Files are summed in groups, so that one task sees a row for thousands of them.
    groups = per_file.groupBy("some").agg(F.sum("rows").alias("rows"))
    groups = groups.select("some", (F.sum("rows").over(Window.orderBy("some")) - F.col("rows")).alias("base"))
    at = Window.partitionBy("some").orderBy("file_id")
    bases = per_file.withColumn("within", F.sum("rows").over(at) - F.col("rows")).join(groups, "some").select("file_id", (F.col("base") + F.col("within")).alias("base"))
    inside = Window.partitionBy("file_id").orderBy("chunk_no")
    numbered = taken.withColumn("before", F.sum("n_records").over(inside) - F.col("n_records")).join(bases, "file_id")
    return numbered.select("file_id", "path", "chunk_no", "first_pos", "end_pos", "n_records", (F.col("base") + F.col("before")).alias("first_row"))


def save_index(result: FoldResult, path: str) -> None:
    boundaries(result.choices).write.mode("overwrite").parquet(path)


def load_index(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(BOUNDARY_SCHEMA).parquet(path)


def typed_columns(parsed: Parsed, schema: StructType, columns: list[str]) -> list[pa.Array]:
    """The wanted columns in their types; a value of another type rejects its record."""
    kinds = dict(zip(schema.names, arrow_types(schema), strict=True))
    out = []
    for name in columns:
        text = parsed.column(schema.names.index(name))
        try:
            out.append(cast_column(text, kinds[name]))
        except (pa.ArrowInvalid, ValueError):
            raise RejectRecord("type", f"column {name}", first_bad_value(text, kinds[name])) from None
    return out


def batches_of(arrays: list[pa.Array], names: list[str], kinds: list[pa.DataType]) -> Iterator[pa.RecordBatch]:
    batch = pa.RecordBatch.from_arrays([a.cast(k) if a.type != k else a for a, k in zip(arrays, kinds, strict=True)], names=names)
    size = max(1, batch.nbytes)
    step = max(1, min(batch.num_rows, batch.num_rows * BATCH_BYTES // size)) if batch.num_rows else 1
    for at in range(0, batch.num_rows, step):
        yield batch.slice(at, step)


def emit(spark: SparkSession, index: DataFrame, dialect: Dialect, schema: StructType, columns: list[str], row_filter: Callable[[pa.RecordBatch], pa.Array] | None, with_position: bool, on_error: str = "fail", tasks: int | None = None, oracle: oracles.Oracle | None = None) -> DataFrame:
    """Typed rows of exact ranges. Parsing repeats no guess: every range begins at a record. What was skipped for is looked for again where records are skipped."""
    out_schema = StructType([*(schema[c] for c in columns), *(POSITION if with_position else [])])
    kinds, n_cols = arrow_types(out_schema), len(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        skipping = on_error != "fail"
        rules = Rules(dialect, n_cols, "none", check_utf8=skipping)
        reader, path = None, None

        def judge(attempt: Attempt) -> None:
            if skipping and oracle is not None:
                oracle(attempt.parsed.columns())
            attempt.arrays = typed_columns(attempt.parsed, schema, columns)

        for batch in batches:
            for row in batch.to_pylist():
                if row["path"] != path:
                    path, reader = row["path"], RangeReader(row["path"])
                lo, hi = row["first_pos"], row["end_pos"]
                if skipping:
                    (attempt,) = run_skipping(reader, {"lo": lo, "hi": hi, "file_len": hi, "cursor": lo}, rules, judge)
                else:
                    attempt = run_attempt(reader, lo, hi, hi, rules, cursor=lo)
                if attempt.outcome != "ok":
                    if attempt.outcome == "no_record":
                        continue
                    raise ParseError(path, row["chunk_no"], attempt.err_pos, attempt.err_code)
                if not skipping:
                    judge(attempt)
                arrays = attempt.arrays
                if with_position:
                    n, starts = attempt.n_records, attempt.parsed.starts
                    arrays += [pa.array([path] * n), pa.array([row["chunk_no"]] * n, pa.int64()), pa.array(starts + lo), pa.array(range(row["first_row"], row["first_row"] + n), pa.int64())]
                if row_filter is not None:
                    mask = row_filter(pa.RecordBatch.from_arrays(arrays, names=out_schema.names))
                    arrays = [pc.filter(a, mask) for a in arrays]
                yield from batches_of(arrays, out_schema.names, kinds)

    size = index.agg(F.count("*"), F.sum(F.col("end_pos") - F.col("first_pos"))).first()
    wanted = tasks or planning.tasks_for(size[0], size[1] or 0, spark.sparkContext.defaultParallelism)
    dealt = index.select("path", "chunk_no", "first_pos", "end_pos", "first_row").repartition(wanted, "path", "chunk_no")
    return sized(dealt.mapInArrow(run, out_schema), size[1] or 0)


def sized(rows: DataFrame, n_bytes: int) -> DataFrame:
    """rows of a scan of so many bytes. The planner sees an index's few bytes in their place, and would broadcast any table: a large one is marked."""
    found = re.fullmatch(r"(-?[0-9]+)([kmgt]?)b?", str(rows.sparkSession.conf.get("spark.sql.autoBroadcastJoinThreshold")).strip().lower())
    most = int(found[1]) << 10 * " kmgt".index(found[2] or " ") if found else 10 << 20
    return rows.hint("merge") if n_bytes > most >= 0 else rows


def optimistic(spark: SparkSession, paths, dialect: Dialect, schema: StructType, columns: list[str], chunk_bytes: int | None, priority: str, strict_scope: str) -> DataFrame:
    """One pass over the bytes: rows of every success are staged, and those of wrong guesses dropped by a join."""
    from spectext.sources.dialect import ATTEMPT_SCHEMA

    rules = Rules(dialect, len(schema), strict_scope, priority)
    wanted = StructType([schema[c] for c in columns])
    slim = [p.split() for p in ATTEMPT_SCHEMA.split(", ") if not p.startswith("state ")]
    kinds = {"int": IntegerType(), "long": LongType(), "string": StringType(), "byte": ByteType()}
    staged_schema = StructType([*(StructField(f"_{n}", kinds[k]) for n, k in slim), *wanted])
    data_kinds, all_kinds = arrow_types(wanted), arrow_types(staged_schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reader, path = None, None
        for batch in batches:
            for row in batch.to_pylist():
                chunk = known.chunk(row["id"]) if known else row
                if chunk["path"] != path:
                    path, reader = chunk["path"], RangeReader(chunk["path"])
                built: dict[int, list[pa.Array]] = {}

                def judge(attempt: Attempt, built=built) -> None:
                    built[id(attempt)] = typed_columns(attempt.parsed, schema, columns)

                for number, a in enumerate(run_chunk(reader, chunk, rules, judge), 1):
                    trailer = {k: chunk[k] for k in ("file_id", "path", "file_len", "chunk_no", "lo", "hi")} | {"attempt_no": number}
                    trailer |= {n: getattr(a, n) for n, _ in slim if n not in trailer}
                    rows = [[trailer[n]] for n, _ in slim]
                    yield pa.RecordBatch.from_arrays([*(pa.array(v, t) for v, t in zip(rows, all_kinds, strict=False)), *(pa.nulls(1, t) for t in data_kinds)], names=staged_schema.names)
                    if a.outcome == "ok":
                        n = a.n_records
                        keys = [pa.array([trailer[name]] * n, t) if name in ("file_id", "chunk_no", "attempt_no") else pa.nulls(n, t) for (name, _), t in zip(slim, all_kinds, strict=False)]
                        yield from batches_of([*keys, *built[id(a)]], staged_schema.names, all_kinds)

    plan = planning.planned(spark, paths, chunk_bytes)
    known, rows_in = plan.known, plan.rows
    staged = written(rows_in.mapInArrow(run, staged_schema), "staged-rows")
    attempts = staged.where("_outcome is not null").select(*(F.col(f"_{n}").alias(n) for n, _ in slim)).withColumn("state", F.lit(None).cast("binary"))
    choices = resolve(attempts, rules, None, oracles.typed(dict(enumerate(arrow_types(schema))))).choices
    error = first_error(choices)
    if error:
        raise error
    kept = choices.where("source = 'attempt' and err_code is null").select(*(F.col(c).alias(f"_{c}") for c in ("file_id", "chunk_no", "attempt_no")))
    rows = staged.where("_outcome is null").join(kept, ["_file_id", "_chunk_no", "_attempt_no"], "left_semi").select(*columns)
    repaired = boundaries(choices).join(choices.where("source = 'repaired'").select("file_id", "chunk_no"), ["file_id", "chunk_no"], "left_semi")
    return rows.unionByName(emit(spark, repaired, dialect, schema, columns, None, False))


def read_spectext(
    spark: SparkSession, paths: list[str] | str, dialect: Dialect, schema: StructType, *, mode: str = "two_pass", columns: list[str] | None = None, row_filter: Callable[[pa.RecordBatch], pa.Array] | None = None,
    oracle: oracles.Oracle | None = None, chunk_bytes: int | None = None, on_error: str = "fail", with_position: bool = False, boundary: DataFrame | None = None,
    priority: str = "outside", strict_scope: str = "attempt",
) -> DataFrame:
    """Typed rows of delimited text. columns and row_filter act in the workers: the scan is opaque to the planner."""
    columns = columns or schema.names
    if mode == "optimistic":
        return optimistic(spark, paths, dialect, schema, columns, chunk_bytes, priority, strict_scope)
    if on_error != "fail":  # a value of another type is a fault like any other
        oracle = oracles.all_of(oracle, oracles.typed(dict(enumerate(arrow_types(schema)))))
    if mode == "two_pass":
        result = speculative_fold(spark, paths, dialect, len(schema), count_records(), chunk_bytes=chunk_bytes, priority=priority, strict_scope=strict_scope, oracle=oracle, on_error=on_error)
        boundary = written(boundaries(result.choices), "boundaries")
    elif mode != "indexed" or boundary is None:
        raise ValueError("mode is two_pass, optimistic, or indexed with a boundary table")
    return emit(spark, boundary, dialect, schema, columns, row_filter, with_position, on_error, oracle=oracle)


def read_ragged(spark: SparkSession, paths, dialect: Dialect, chunk_bytes: int | None = None, least: int = 1, most: int | None = None) -> DataFrame:
    """Records of any width, as arrays of text. Without a fixed count, the width's bounds are the oracle."""
    from spectext.operators.fold import Fold

    def step(state, record):
        if not least <= len(record) <= (most or len(record)):
            raise RejectRecord("predicate", f"{len(record)} fields")
        return state + 1

    result = speculative_fold(spark, paths, dialect, None, Fold(lambda: 0, step=step, combine=sum), chunk_bytes=chunk_bytes)
    index = written(boundaries(result.choices), "boundaries")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rules = Rules(dialect, None, "none", check_utf8=False)
        for batch in batches:
            for row in batch.to_pylist():
                a = run_attempt(RangeReader(row["path"]), row["first_pos"], row["end_pos"], row["end_pos"], rules, cursor=row["first_pos"])
                yield pa.RecordBatch.from_arrays([pa.array(range(row["first_row"], row["first_row"] + a.n_records), pa.int64()), a.parsed.lists()], names=["row_no", "fields"])

    return index.repartition(spark.sparkContext.defaultParallelism, "path", "chunk_no").mapInArrow(run, "row_no long, fields array<string>")


def records_iter(spark: SparkSession, paths, dialect: Dialect, n_cols: int) -> Iterator[tuple[str, ...]]:
    """All records in file order on the driver, a partition at a time."""
    schema = StructType([StructField(f"c{i}", StringType()) for i in range(n_cols)])
    rows = read_spectext(spark, paths, dialect, schema, with_position=True).orderBy("_row_no").select(*schema.names)
    yield from (tuple(r) for r in rows.toLocalIterator())


__all__ = ["attempts_of", "boundaries", "kept_attempts", "load_index", "read_ragged", "read_spectext", "records_iter", "save_index", "CHUNK_SCHEMA"]

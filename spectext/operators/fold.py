"""Parsing fused with processing: a fold over records, combined in file order."""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import groupby
from typing import Any

import pyarrow as pa
from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spectext.operators import stitch
from spectext.operators.attempt import Attempt, Rules, first_start, run_chunk, run_skipping
from spectext.operators.grouped import Judge, Mender, run_group, together
from spectext.operators.oracle import Oracle
from spectext.plans import chunks as planning
from spectext.sources.dialect import ATTEMPT_SCHEMA, Dialect, RejectRecord
from spectext.sources.ranges import RangeReader
from spectext.sources.shared import written


@dataclass(frozen=True)
class Fold:
    """seed() makes a state; step(state, record) or step_batch(state, columns) takes records.

    combine gets the states in file order. Steps may raise RejectRecord, which refutes the
    guess; they must be pure, as states of refuted guesses are thrown away. pairwise
    merges two neighbouring states, for trees of merges. columns: numbers that step_batch
    needs, in its order; None for all, [] for none.
    """

    seed: Callable[[], Any]
    step: Callable[[Any, tuple], Any] | None = None
    step_batch: Callable[[Any, list[pa.Array], int], Any] | None = None
    combine: Callable[[list[Any]], Any] | None = None
    pairwise: Callable[[Any, Any], Any] | None = None
    columns: list[int] | None = None


@dataclass
class FoldResult:
    value: Any
    attempts: DataFrame
    choices: DataFrame
    rejects: DataFrame


def count_records() -> Fold:
    return Fold(lambda: 0, step_batch=lambda s, cols, n: s + n, combine=sum, pairwise=lambda a, b: a + b, columns=[])


def sum_int(column: int) -> Fold:
    """The sum of a column's whole part."""
    import pyarrow.compute as pc

    def step(state: int, cols: list[pa.Array], n: int) -> int:
        return state + (pc.sum(pc.cast(cols[0].cast(pa.string()), pa.float64()).cast(pa.int64(), safe=False)).as_py() or 0)

    return Fold(lambda: 0, step_batch=step, combine=sum, pairwise=lambda a, b: a + b, columns=[column])


def min_max(column: int) -> Fold:
    import pyarrow.compute as pc

    def step(state, cols, n):
        found = pc.min_max(pc.cast(cols[0].cast(pa.string()), pa.float64())).as_py()
        return merge(state, (found["min"], found["max"]))

    def merge(a, b):
        lows, highs = [x[0] for x in (a, b) if x[0] is not None], [x[1] for x in (a, b) if x[1] is not None]
        return (min(lows, default=None), max(highs, default=None))

    def combine(states):
        out = (None, None)
        for s in states:
            out = merge(out, s)
        return out

    return Fold(lambda: (None, None), step_batch=step, combine=combine, pairwise=merge, columns=[column])


def fold_state(fold: Fold, attempt: Attempt) -> Any:
    state = fold.seed()
    if fold.step_batch is not None:
        wanted = fold.columns if fold.columns is not None else list(range(attempt.parsed.n_cols))
        began = time.perf_counter_ns()
        cols = attempt.parsed.columns(wanted)
        attempt.build_ns = time.perf_counter_ns() - began
        state = fold.step_batch(state, cols, attempt.n_records)
        attempt.step_ns = time.perf_counter_ns() - began - attempt.build_ns
    elif fold.step is not None:
        records = zip(*(c.to_pylist() for c in attempt.parsed.columns()), strict=True) if attempt.parsed.n_cols is not None else map(tuple, attempt.parsed.lists().to_pylist())
        for number, record in enumerate(records):
            try:
                state = fold.step(state, record)
            except RejectRecord as no:
                raise RejectRecord(no.code, no.message, number) from None
    return state


ARROW_KINDS: dict[str, pa.DataType] = {"int": pa.int32(), "long": pa.int64(), "string": pa.string(), "byte": pa.int8(), "binary": pa.binary()}


def arrow_batch(rows: list[dict], schema: str) -> pa.RecordBatch:
    parts = [c.split() for c in schema.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array([r.get(n) for r in rows], ARROW_KINDS[k]) for n, k in parts], names=[n for n, _ in parts])


def _row(chunk: dict, number: int, a: Attempt) -> dict:
    row = {k: chunk[k] for k in ("file_id", "path", "file_len", "chunk_no", "lo", "hi")}
    row |= {k: getattr(a, k) for k in ("start_state", "grammar", "outcome", "first_pos", "end_pos", "n_records", "bytes_read", "err_code", "err_pos", "err_msg", "classify_ns", "build_ns", "step_ns", "state")}
    row["attempt_no"] = number
    if a.parsed is not None and a.parsed.rejects:
        row["err_msg"] = ";".join(f"{code}@{at}" for at, code in a.parsed.rejects)
    return row


def judge_of(fold: Fold | None, oracle: Oracle | None) -> Callable[[Attempt], None]:
    """Shows an attempt's records to the oracle, then folds them into its state."""

    def judge(attempt: Attempt) -> None:
        if oracle is not None:
            oracle(attempt.parsed.columns())
        if fold is not None:
            attempt.state = cloudpickle.dumps(fold_state(fold, attempt))

    return judge


class Readers(dict):
    """One open file at a time."""

    def __missing__(self, path: str) -> RangeReader:
        for reader in self.values():
            reader.close()
        self.clear()
        self[path] = RangeReader(path)
        return self[path]


#: Attempts, and bytes of their states, that leave a worker at once.
BATCH_ROWS, BATCH_BYTES = 1024, 4 << 20


def in_batches(rows: Iterator[dict], schema: str) -> Iterator[pa.RecordBatch]:
    held, size = [], 0
    for row in rows:
        held.append(row)
        size += len(row.get("state") or b"")
        if len(held) >= BATCH_ROWS or size >= BATCH_BYTES:
            yield arrow_batch(held, schema)
            held, size = [], 0
    yield arrow_batch(held, schema)


def attempts_of(plan: planning.Plan, rules: Rules, fold: Fold | None, oracle: Oracle | None) -> DataFrame:
    """ATTEMPT rows of a plan's chunks."""
    known = plan.known

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        readers, judge, sliced = Readers(), judge_of(fold, oracle), Judge(fold, oracle, cloudpickle.dumps)
        rows = (row for batch in batches for row in batch.to_pylist())

        def found() -> Iterator[dict]:
            for group in together(known.chunk(row["id"]) if known else row for row in rows):
                for chunk, tried in run_group(readers[group[0]["path"]], group, rules, judge, sliced):
                    for number, a in enumerate(tried, 1):
                        yield _row(chunk, number, a)

        yield from in_batches(found(), ATTEMPT_SCHEMA)

    return plan.rows.mapInArrow(run, ATTEMPT_SCHEMA)


#: Chunks that one task walks in a row; source is "walk" in the row that says where the walk of a segment began and ended.
SEGMENT = 1024
WALK_SCHEMA = f"{ATTEMPT_SCHEMA}, source string, segment long, guess byte"
WALKS = "file_id long, segment long, guess byte"
SLIM = [c.split()[0] for c in ATTEMPT_SCHEMA.split(", ") if not c.startswith("state ")]


def _repairs(rules: Rules, fold: Fold | None, oracle: Oracle | None) -> stitch.Repair:
    """Parses chunks again, for a task's walks."""
    readers, judge = Readers(), judge_of(fold, oracle)
    mend = Mender(rules, judge, Judge(fold, oracle, cloudpickle.dumps))

    def repair(chunk: dict, skip: bool) -> list[dict]:
        reader = readers[chunk["path"]]
        tried = run_skipping(reader, chunk, rules, judge) if skip else mend(reader, chunk)
        return [_row(chunk, stitch.REPAIR, a) for a in tried]

    repair.readers = readers
    return repair


def walked(attempts: DataFrame, rules: Rules, fold: Fold | None, oracle: Oracle | None) -> DataFrame:
    """The right attempts of whole files, with source: a task streams a file's rows in order and parses again where none fits.

    Stored attempts come without their states, repaired ones with them.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        repair = _repairs(rules, fold, oracle)
        rows = (row for batch in batches for row in batch.to_pylist())
        best = (b for _, of_file in groupby(rows, key=lambda r: r["file_id"]) for b in stitch.walk(of_file, repair, rules.on_error == "skip_at_stitch"))
        yield from in_batches(best, WALK_SCHEMA)

    return attempts.select(*SLIM).repartition("file_id").sortWithinPartitions("file_id", "chunk_no", "attempt_no").mapInArrow(run, WALK_SCHEMA)


def walked_in_segments(attempts: DataFrame, rules: Rules, fold: Fold | None, oracle: Oracle | None, tasks: int) -> DataFrame:
    """The walk of every segment of the files from both states at its first byte, one of which is the file's, each with its row of source "walk".

    A record begins where the walk before ends, which is the first place at or behind the segment's first byte that ends a record under
    the state there. So the walks that are right follow from where they begin and end alone.
    """
    states = (False, True) if rules.dialect.quoting else (False,)

    def begins(reader: RangeReader, lo: int, hi: int, inside: bool) -> int | None:
        """Where the first record begins from lo to hi under a state at lo."""
        size = 64 << 10
        while True:
            stop = min(hi, lo + size)
            at = first_start(reader, lo, stop, rules, inside)
            if at is not None or stop == hi:
                return at
            size *= 4

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        repair = _repairs(rules, fold, oracle)
        rows = (row for batch in batches for row in batch.to_pylist())

        def found() -> Iterator[dict]:
            for (_, segment), of_segment in groupby(rows, key=lambda r: (r["file_id"], r["chunk_no"] // SEGMENT)):
                held = list(of_segment)
                lo, hi = held[0]["lo"], held[-1]["hi"]
                for guess, inside in enumerate(states if segment else states[:1]):
                    start = begins(repair.readers[held[0]["path"]], lo, hi, inside) if segment else None
                    about = {"segment": segment, "guess": guess}
                    end, outcome = start, "ok"
                    if start is not None or not segment:
                        for best in stitch.walk(held, repair, False, start):
                            yield best | about
                            end, outcome = best["end_pos"], best["outcome"]
                        if end is None:  # a header alone, that ends behind the segment or the file
                            end = next((r["first_pos"] for r in held if r["start_state"] == "known"), 0) or 0
                    yield held[0] | about | {"hi": hi, "first_pos": start, "end_pos": end, "outcome": outcome, "source": "walk", "state": None}

        yield from in_batches(found(), WALK_SCHEMA)

    dealt = attempts.select(*SLIM).repartition(tasks, "file_id", F.floor(F.col("chunk_no") / SEGMENT))
    return dealt.sortWithinPartitions("file_id", "chunk_no", "attempt_no").mapInArrow(run, WALK_SCHEMA)


def right_walks(walks: DataFrame) -> DataFrame:
    """file_id, segment and guess of the walks that make up the files; a null guess where a file's don't link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = (row for batch in batches for row in batch.to_pylist())
        for file_id, of_file in groupby(rows, key=lambda r: r["file_id"]):
            right = list(stitch.linked_walks(of_file))
            yield pa.RecordBatch.from_arrays([pa.array([file_id] * len(right), pa.int64()), pa.array([s for s, _ in right], pa.int64()), pa.array([g for _, g in right], pa.int8())], names=["file_id", "segment", "guess"])

    slim = walks.where("source = 'walk'").select("file_id", "segment", "guess", "hi", "first_pos", "end_pos", "outcome")
    return slim.repartition("file_id").sortWithinPartitions("file_id", "segment", "guess").mapInArrow(run, WALKS)


@dataclass
class Stitched:
    """attempts with repairs, choices, the kept attempts' count and the bytes of their states."""

    attempts: DataFrame
    choices: DataFrame
    n_kept: int
    state_bytes: int


def resolve(attempts: DataFrame, rules: Rules, fold: Fold | None, oracle: Oracle | None) -> Stitched:
    """Files whose chain of successes holds are done by that; the others are walked, with repairs on the way."""
    linked = stitch.chain(attempts.withColumn("state_bytes", F.octet_length("state")).drop("state"))
    sizes = linked.agg(F.count_if(F.col("outcome") == "ok"), F.sum("state_bytes"))
    broken = stitch.broken_files(linked)
    n_broken = broken.agg(F.count("*").alias("n"))
    row = sizes.crossJoin(n_broken).first()  # one row each
    if not row["n"]:
        return Stitched(attempts, stitch.chosen(linked), row[0], row[1] or 0)
    broken = written(broken, "broken-files")
    names = [c.split()[0] for c in ATTEMPT_SCHEMA.split(", ")]
    at_fault = attempts.join(broken, "file_id", "left_semi")
    if rules.on_error == "skip_at_stitch":
        found = written(walked(at_fault, rules, fold, oracle), "walked")
    else:
        segments = at_fault.select(F.count_distinct("file_id", F.floor(F.col("chunk_no") / SEGMENT))).first()[0]
        tasks = max(1, min(segments, 8 * attempts.sparkSession.sparkContext.defaultParallelism))
        walks = written(walked_in_segments(at_fault, rules, fold, oracle, tasks), "walks")
        right = written(right_walks(walks), "right-walks")
        found = walks.where("source <> 'walk'").join(right, ["file_id", "segment", "guess"], "left_semi").select(*walks.columns)
        apart = right.where("guess is null").select("file_id")
        if not apart.isEmpty():  # can't be, by the argument above; such a file is walked from its start
            again = written(walked(at_fault.join(apart, "file_id", "left_semi"), rules, fold, oracle), "walked")
            found = found.join(apart, "file_id", "left_anti").select(*walks.columns).unionByName(again)
    easy = written(stitch.chosen(linked).join(broken, "file_id", "left_anti"), "easy")
    everything = attempts.unionByName(found.where("source = 'repaired'").select(*names))
    more = found.agg(F.count("*"), F.sum(F.octet_length("state"))).first()
    return Stitched(everything, easy.unionByName(found.select(*stitch.NAMES)), row[0] + more[0], (row[1] or 0) + (more[1] or 0))


def speculative_fold(
    spark: SparkSession, paths: list[str] | str, dialect: Dialect, n_cols: int | None, fold: Fold, *, chunk_bytes: int | None = None, priority: str = "outside",
    strict_scope: str = "attempt", oracle: Oracle | None = None, max_parallel: int | None = None, on_error: str = "fail", check_utf8: bool = True,
) -> FoldResult:
    """Parse the files once, in parallel from arbitrary offsets, and fold their records."""
    rules = Rules(dialect, n_cols, strict_scope, priority, check_utf8, on_error)
    plan = planning.planned(spark, paths, chunk_bytes, max_parallel)
    attempts = written(attempts_of(plan, rules, fold, oracle), "attempts")
    done = resolve(attempts, rules, fold, oracle)
    if on_error == "fail":
        error = stitch.first_error(done.choices) if done.attempts is not attempts else None
        if error:
            raise error
    value = combine_ordered(done.attempts, done.choices, fold, done.n_kept, done.state_bytes)
    return FoldResult(value, done.attempts, done.choices, rejects_of(done.attempts, done.choices))


def kept_attempts(attempts: DataFrame, choices: DataFrame) -> DataFrame:
    return attempts.join(choices.select("file_id", "chunk_no", "attempt_no"), ["file_id", "chunk_no", "attempt_no"], "left_semi")


def rejects_of(attempts: DataFrame, choices: DataFrame) -> DataFrame:
    """path, cause, err_pos, msg: dropped records of kept attempts, and failed choices."""
    kept = kept_attempts(attempts, choices)
    dropped = kept.where("outcome = 'ok' and err_msg is not null").select("path", F.explode(F.split("err_msg", ";")).alias("e"))
    dropped = dropped.select("path", F.substring_index("e", "@", 1).alias("cause"), F.substring_index("e", "@", -1).cast("long").alias("err_pos"), F.lit(None).cast("string").alias("msg"))
    failed = kept.where("outcome = 'rejected'").select("path", F.col("err_code").alias("cause"), "err_pos", F.col("err_msg").alias("msg"))
    return dropped.unionByName(failed)


#: Bytes of states that come to the driver at once; more are merged in a tree first, or come one by one.
STATE_BYTES, MERGE_BYTES = 32 << 20, 1 << 20


def combine_ordered(attempts: DataFrame, choices: DataFrame, fold: Fold, n_kept: int, state_bytes: int, fan_in: int | None = None) -> Any:
    """Kept states to the result, in file and chunk order.

    Few bytes are collected. With pairwise, more are merged by neighbours in a tree on executors until
    they are few; without it, or where states don't shrink, combine gets them all, a partition at a time.
    fan_in: chunks whose states are merged at once; None for 64, or more where states are small.
    """
    kept = kept_attempts(attempts, choices).where("outcome = 'ok'").select("file_id", "chunk_no", "state")
    merge = fold.pairwise
    while merge is not None and state_bytes > STATE_BYTES and n_kept > 1:

        def merged(key, frame):
            import pandas as pd

            states = [cloudpickle.loads(s) for s in frame.sort_values(["file_id", "chunk_no"])["state"]]
            while len(states) > 1:
                states = [merge(*states[i : i + 2]) if i + 1 < len(states) else states[i] for i in range(0, len(states), 2)]
            return pd.DataFrame({"file_id": [key[0]], "chunk_no": [key[1]], "state": [cloudpickle.dumps(states[0])]})

        # Up to 1 MiB of states at once, in some hundreds of groups.
        wide = fan_in or max(64, min(MERGE_BYTES * n_kept // state_bytes, n_kept // 256))
        kept = kept.withColumn("g", F.floor(F.col("chunk_no") / wide)).groupBy("file_id", "g").applyInPandas(merged, "file_id long, chunk_no long, state binary")
        kept = written(kept, "states")
        before, (n_kept, state_bytes) = n_kept, kept.agg(F.count("*"), F.coalesce(F.sum(F.octet_length("state")), F.lit(0))).first()
        if n_kept == before:
            break
    if state_bytes <= STATE_BYTES:
        rows = iter(sorted(kept.collect(), key=lambda r: (r["file_id"], r["chunk_no"])))
    else:
        rows = kept.orderBy("file_id", "chunk_no").toLocalIterator()
    states = [cloudpickle.loads(r["state"]) for r in rows]
    return fold.combine(states) if fold.combine else states

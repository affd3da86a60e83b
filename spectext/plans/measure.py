"""Cost and accuracy measures over attempts, choices and timings."""

from __future__ import annotations

import random
import time
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spectext.functions.words import positions_loop, positions_unrolled
from spectext.plans import chunks as planning
from spectext.sources.ranges import MmapReader, PrefetchReader, RangeReader


def timed(run: Callable[[], object], warm: int = 1, runs: int = 10) -> float:
    """Mean seconds of runs after warm ones."""
    for _ in range(warm):
        run()
    began = time.perf_counter()
    for _ in range(runs):
        run()
    return (time.perf_counter() - began) / runs


def throughput(n_bytes: int, seconds: float) -> float:
    """GB/s."""
    return n_bytes / seconds / 1e9


def noop(df: DataFrame) -> None:
    df.write.format("noop").mode("overwrite").save()


def speedup_by_size(timings: DataFrame) -> DataFrame:
    """timings: file_len, ours, baseline (seconds) -> median speedup for each power of ten of the size."""
    return timings.groupBy(F.floor(F.log10("file_len")).alias("log10_size")).agg(F.count("*").alias("files"), F.percentile_approx(F.col("baseline") / F.col("ours"), 0.5).alias("speedup"))


def phases(attempts: DataFrame) -> DataFrame:
    """Nanoseconds a byte for finding boundaries, building fields, and the user's step, by kept attempts."""
    ok = attempts.where("outcome = 'ok'")
    size = F.sum(F.col("end_pos") - F.col("first_pos"))
    return ok.agg(*((F.sum(f"{p}_ns") / size).alias(f"{p}_ns_per_byte") for p in ("classify", "build", "step")))


def pass_rates(attempts: DataFrame) -> DataFrame:
    """Of the chunks that any attempt parsed: how many at the first, the second, and by the strict grammar."""
    ok = attempts.where("outcome = 'ok'")
    strict = F.col("grammar").isin("strict", "known")
    return ok.agg(
        F.count("*").alias("chunks"), F.count_if(F.col("attempt_no") == 1).alias("first_pass"), F.count_if(F.col("attempt_no") == 2).alias("second_pass"),
        F.count_if(strict).alias("strict"), F.count_if(F.col("attempt_no") >= 100).alias("repaired"),
    )


def choice_rates(choices: DataFrame) -> DataFrame:
    """Of the chunks that own records: at which attempt the right one came, how many were repaired, and whether all came at the first."""
    stored = F.col("source") == "attempt"
    return choices.agg(
        F.count("*").alias("chunks"), F.count_if(stored & (F.col("attempt_no") == 1)).alias("first_pass"), F.count_if(stored & (F.col("attempt_no") == 2)).alias("second_pass"),
        F.count_if(stored & (F.col("attempt_no") > 2)).cast("int").alias("later"), F.count_if(~stored).cast("int").alias("repaired"), F.coalesce(F.min(stored & (F.col("attempt_no") == 1)), F.lit(True)).alias("all_first"),
    )


def first_pass_files(attempts: DataFrame) -> DataFrame:
    """Files, and those whose chunks all passed at the first attempt."""
    worst = attempts.where("outcome = 'ok'").groupBy("file_id").agg(F.max("attempt_no").alias("worst"))
    return worst.agg(F.count("*").alias("files"), F.count_if(F.col("worst") == 1).alias("all_first"))


def repairs(choices: DataFrame) -> DataFrame:
    return choices.agg(F.count_if(F.col("source") == "repaired").alias("repaired"), F.count("*").alias("chosen"))


def abort_bytes(attempts: DataFrame) -> DataFrame:
    """How far into a chunk refuted guesses got."""
    far = F.greatest(F.col("err_pos") - F.col("lo"), F.lit(0))
    return attempts.where("outcome = 'rejected'").agg(F.count("*").alias("refuted"), F.percentile_approx(far, 0.5).alias("median_bytes"), F.max(far).alias("most_bytes"))


def work_amplification(attempts: DataFrame) -> DataFrame:
    """Bytes looked at in all attempts over bytes of the files."""
    files = attempts.groupBy("file_id").agg(F.max("file_len").alias("n")).agg(F.sum("n").alias("file_bytes"))
    return attempts.agg(F.sum("bytes_read").alias("bytes_read")).crossJoin(files).select("bytes_read", "file_bytes", (F.col("bytes_read") / F.col("file_bytes")).alias("ratio"))


def reject_table(rejects: DataFrame) -> DataFrame:
    return rejects.groupBy("cause").agg(F.countDistinct("path").alias("files"), F.count("*").alias("records"))


def count_error(found: DataFrame, truth: DataFrame) -> DataFrame:
    """name, n against name, n_true."""
    return found.join(truth, "name").select("name", "n", "n_true", (F.col("n") - F.col("n_true")).alias("error"))


def density(places: DataFrame, width: int = 64) -> DataFrame:
    """Structural bytes of each block of 64: place -> block, n."""
    return places.groupBy(F.floor(F.col("place") / width).alias("block")).agg(F.count("*").alias("n"))


def slowdown(base: float, other: float) -> float:
    return other / base


#: Readers by way; a task opens one for each file and keeps it, as the engine does.
WAYS: dict[str, Callable] = {"read": RangeReader, "mmap": MmapReader, "prefault": lambda path: MmapReader(path, True), "prefetch": PrefetchReader}


def reading_rates(spark: SparkSession, paths, ways: tuple[str, ...] = ("read", "mmap", "prefault", "prefetch"), chunk_bytes: int | None = None, runs: int = 1) -> dict[str, float]:
    """GB/s at which tasks read every chunk and count its line breaks, by way, behind a warm run each.

    Mappings of a store's files are of local copies, made on the way. prefault touches each range ahead.
    """
    plan = planning.planned(spark, paths, chunk_bytes)
    out, seen = {}, set()
    for way in ways:

        def run(batches: Iterator[pa.RecordBatch], known=plan.known, way=way) -> Iterator[pa.RecordBatch]:
            path = reader = None
            for batch in batches:
                found = []
                for row in batch.to_pylist():
                    c = known.chunk(row["id"]) if known else row
                    if c["path"] != path:
                        path, reader = c["path"], WAYS[way](c["path"])
                    blocks = reader.blocks(c["lo"], c["hi"]) if way == "prefetch" else [reader.read(c["lo"], c["hi"])]
                    found.append(sum(int((np.frombuffer(b, np.uint8) == 10).sum()) for b in blocks))
                yield pa.RecordBatch.from_pydict({"n": pa.array(found, pa.int64())})

        counted = plan.rows.mapInArrow(run, "n long").agg(F.sum("n"))
        out[way] = throughput(plan.n_bytes, timed(lambda: seen.add(counted.first()[0]), 1, runs))  # noqa: B023
    if len(seen) > 1:
        raise ValueError(f"the ways to read differ: {seen}")
    return out


def index_costs(densities: tuple[int, ...] = (1, 4, 16, 48), words: int = 2000, seed: int = 0) -> dict[int, dict[str, float]]:
    """Nanoseconds a set bit for listing the bits of 64-bit words, by bits set: one by one, eight at a time, and over all words at once."""
    draw, out = random.Random(seed), {}
    for bits in densities:
        held = [sum(1 << i for i in draw.sample(range(64), bits)) for _ in range(words)]
        flags = np.unpackbits(np.array(held, dtype="<u8").view(np.uint8), bitorder="little")
        ways = {"loop": lambda: [positions_loop(w) for w in held], "unrolled": lambda: [positions_unrolled(w) for w in held], "whole": lambda: np.flatnonzero(flags)}  # noqa: B023
        out[bits] = {way: timed(run, 1, 3) / (words * bits) * 1e9 for way, run in ways.items()}
    return out

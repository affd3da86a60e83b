"""Operator 2: token ids as range-coded segments, written and read through Spark.

Documents are dealt by ranges of doc_id and sorted, so that segments ascend in
doc_id from shard to shard; each shard's task tokenises, cuts its stream into
segments of whole documents and codes each with ``rans.encode_segment``. A
segment is one row of a Parquet table in the shared folder: written atomically
by Spark on any store, decoded alone, its document index beside it.

Nulls: a null text is empty (its ids are the end id alone); null doc_ids sort
first. Repeated rows: each keeps its own ids, ordered by doc_id, then text. An
empty table gives no row. Other columns are ignored, whatever their names.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spectext.llm import rans
from spectext.llm.common import fresh_path, text_or_empty
from spectext.llm.tokens import encoder, ids_crc32

#: Ids in a segment before it is closed after a whole document; one table each.
SEGMENT_IDS = 4_000_000
#: Words in a generation of a worker's cache: some 200 bytes each, in two generations.
CACHE_WORDS = 1_000_000

SEGMENT_SCHEMA = "shard int, part int, first long, n_ids long, n_docs long, docs binary, segment binary"
RESULT_SCHEMA = "doc_id long, start long, n_tokens long, ids_crc32 long"


def pack_docs(doc_ids: list[int | None], lengths: list[int]) -> bytes:
    null = np.array([d is None for d in doc_ids], dtype=np.uint8)
    ids = np.array([0 if d is None else d for d in doc_ids], dtype="<i8")
    return zlib.compress(null.tobytes() + ids.tobytes() + np.array(lengths, dtype="<i8").tobytes(), 1)


def unpack_docs(data: bytes, n: int) -> tuple[list[int | None], np.ndarray]:
    raw = zlib.decompress(data)
    null = np.frombuffer(raw, np.uint8, n)
    ids = np.frombuffer(raw, "<i8", n, n)
    return [None if z else int(i) for i, z in zip(ids, null, strict=True)], np.frombuffer(raw, "<i8", n, 9 * n)


def write_segments(documents: DataFrame, path: str, vocabulary: str, end_id: int = 0, segment_ids: int = SEGMENT_IDS) -> None:
    """Tokenise whole texts and write them as segments in ascending doc_id order."""

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        shard = TaskContext.get().partitionId()
        tokens, end = encoder(vocabulary, CACHE_WORDS), np.array([end_id], "<u2").tobytes()
        ids: list[int | None] = []
        held: list[bytes] = []
        part = first = n = 0

        def closed() -> pa.RecordBatch:
            stream = np.frombuffer(b"".join(held), "<u2")
            row = [[shard], [part], [first], [len(stream)], [len(ids)], [pack_docs(ids, [len(h) // 2 for h in held])], [rans.encode_segment(stream)]]
            return pa.RecordBatch.from_arrays([pa.array(v, t) for v, t in zip(row, kinds, strict=True)], names=names)

        names = [c.split()[0] for c in SEGMENT_SCHEMA.split(", ")]
        kinds = [pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary()]
        for batch in batches:
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                held.append(tokens.encode(text.as_py()) + end)
                ids.append(doc)
                n += len(held[-1]) // 2
                if n >= segment_ids:
                    yield closed()
                    part, first, n, ids, held = part + 1, first + n, 0, [], []
        if held:
            yield closed()

    dealt = documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    dealt = dealt.repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    dealt.mapInArrow(encode, SEGMENT_SCHEMA).write.option("compression", "none").parquet(path)


def read_segments(spark: SparkSession, path: str) -> DataFrame:
    """Decode every segment: doc_id, start among all ids, n_tokens, ids_crc32."""
    segments = spark.read.schema(SEGMENT_SCHEMA).parquet(path)
    # One small row a shard: their ids before it are summed on the driver.
    totals = segments.groupBy("shard").agg(F.sum("n_ids").alias("n")).orderBy("shard").collect()
    bases, at = {}, 0
    for row in totals:
        bases[row["shard"]] = at
        at += row["n"]

    def decode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                row = {name: batch.column(k)[i].as_py() for k, name in enumerate(batch.schema.names)}
                doc_ids, lengths = unpack_docs(row["docs"], row["n_docs"])
                ids = rans.decode_segment(row["segment"])
                ends = np.cumsum(lengths)
                starts = ends - lengths
                crcs = [ids_crc32(ids[a:b]) for a, b in zip(starts, ends, strict=True)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array(doc_ids, pa.int64()), pa.array(starts + (bases[row["shard"]] + row["first"])), pa.array(lengths), pa.array(crcs, pa.int64())],
                    names=["doc_id", "start", "n_tokens", "ids_crc32"],
                )

    return segments.mapInArrow(decode, RESULT_SCHEMA)


def token_output(spark: SparkSession, documents: DataFrame, vocabulary: str = "byte_bpe_50k.json", end_id: int = 0) -> DataFrame:
    """Write the segments of documents, read the files back, and return their digest."""
    path = fresh_path(spark, "token-segments")
    write_segments(documents, path, vocabulary, end_id)
    return read_segments(spark, path)

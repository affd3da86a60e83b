"""Operator 10: best-fit decreasing packing of tokenised documents into windows.

Tokenising tasks cut overlong documents into full windows, which are sequences of
their own and move no further. What is left of each document, shorter than a
window, is dealt over packing tasks and ordered there by a hash, so that every
block of a task is a fair sample of all lengths. Each block is packed for itself,
long pieces first, into the open window with the least room that still fits, found
in a segment tree indexed by the room left.

Nulls: a null text is empty (its end id alone); a null doc_id stays null. Repeated
rows are packed each on its own. An empty table gives no row. Other columns are
ignored. The padding of a sequence up to the window is left to the reader.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spectext.llm.common import staged, text_or_empty
from spectext.llm.tokens import encoder, ids_crc32

WINDOW = 4096
#: Pieces packed at once: bounds a task's memory. Blocks are samples of one another, so more of them don't mean more padding.
BLOCK = 200_000

PIECE_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, own_sequence long"
NAMES = [c.split()[0] for c in PIECE_SCHEMA.split(", ")]
RESULT_SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class RoomTree:
    """Segment tree over rooms 0..window: how many open windows have each room."""

    def __init__(self, window: int):
        self.leaves = 1 << window.bit_length()
        self.count = [0] * (2 * self.leaves)
        self.open: list[list[int]] = [[] for _ in range(window + 1)]

    def add(self, room: int, sequence: int) -> None:
        self.open[room].append(sequence)
        at = room + self.leaves
        while at:
            self.count[at] += 1
            at >>= 1

    def take(self, need: int) -> tuple[int, int] | None:
        """(room, sequence) of the open window with the least room of at least need."""
        count, at = self.count, need + self.leaves
        if not count[at]:
            while True:
                if at == 1:
                    return None
                if not at & 1 and count[at + 1]:
                    at += 1
                    break
                at >>= 1
            while at < self.leaves:
                at = 2 * at if count[2 * at] else 2 * at + 1
        room = at - self.leaves
        sequence = self.open[room].pop()
        while at:
            count[at] -= 1
            at >>= 1
        return room, sequence


def best_fit_decreasing(lengths: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(sequence, offset) of each piece, and the number of sequences."""
    sequence, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    tree, opened = RoomTree(window), 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        n = int(lengths[i])
        found = tree.take(n)
        if found is None:
            found = (window, opened)
            opened += 1
        room, at = found
        sequence[i], offset[i] = at, window - room
        if room > n:
            tree.add(room - n, at)
    return sequence, offset, opened


def cut_pieces(documents: DataFrame, vocabulary: str, end_id: int, window: int) -> DataFrame:
    """Tokenise whole texts and cut them: full windows have own_sequence 0, 1, ... in their task."""

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        tokens, end = encoder(vocabulary), np.array([end_id], "<u2").tobytes()
        own = TaskContext.get().partitionId() << 40
        for batch in batches:
            columns: list[list] = [[] for _ in NAMES]
            for doc, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = np.frombuffer(tokens.encode(text.as_py()) + end, "<u2")
                for at in range(0, len(ids), window):
                    piece = ids[at : at + window]
                    full = len(piece) == window
                    for held, value in zip(columns, (doc, at, len(piece), ids_crc32(piece), len(ids), own if full else None), strict=True):
                        held.append(value)
                    own += full
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], names=NAMES)

    given = documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    return given.mapInArrow(cut, PIECE_SCHEMA)


def pack_documents(documents: DataFrame, vocabulary: str = "word_bpe_49k.json", end_id: int = 2, window: int = WINDOW, block: int = BLOCK) -> DataFrame:
    """One row per piece: its place in its document and in its sequence."""
    pieces = staged(cut_pieces(documents, vocabulary, end_id, window), "pieces")

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        opened = (TaskContext.get().partitionId() << 40) + (1 << 62)
        held: list[pa.RecordBatch] = []

        def packed() -> pa.RecordBatch:
            nonlocal opened
            rows = pa.Table.from_batches(held).combine_chunks()
            sequence, offset, n = best_fit_decreasing(rows.column("length").to_numpy(), window)
            out = [*(rows.column(name).combine_chunks() for name in NAMES[:5]), pa.array(sequence + opened), pa.array(offset)]
            opened += n
            return pa.RecordBatch.from_arrays([c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in out], names=[*NAMES[:5], "sequence_id", "offset"])

        for batch in batches:
            held.append(batch)
            if sum(b.num_rows for b in held) >= block:
                yield packed()
                held = []
        if held and sum(b.num_rows for b in held):
            yield packed()

    whole = pieces.where("own_sequence is not null").select(*NAMES[:5], F.col("own_sequence").alias("sequence_id"), F.lit(0).cast("long").alias("offset"))
    # A piece's task and place hang on its values alone, so a task that runs again gets the same pieces in the same order.
    # The order is by another hash than the dealing, and not by length: a block of like lengths would have nothing to fill its windows with.
    rest = pieces.where("own_sequence is null")
    dealt = rest.repartition(F.xxhash64("doc_id", "start", "ids_crc32")).sortWithinPartitions(F.xxhash64(F.lit(7), "ids_crc32", "doc_id"), "doc_id", "start", "ids_crc32", "length")
    return whole.unionByName(dealt.mapInArrow(pack, RESULT_SCHEMA))

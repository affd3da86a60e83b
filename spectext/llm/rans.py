"""Static range asymmetric numeral system over token ids, vectorised over lanes.

A segment holds one frequency table and the independent blocks that share it. A
block deals its ids over interleaved lanes (id i goes to lane i mod lanes) whose
32-bit words form one stream. Every ``every`` rows a checkpoint notes each lane's
state and the place in the stream, so that a block can be decoded from any
checkpoint, many at once, and each block carries the crc32 of its ids.

States are 64-bit in [2^31, 2^63), table frequencies sum to 2^20, words are 32-bit.
"""

from __future__ import annotations

import struct
import zlib
from dataclasses import dataclass

import numpy as np

SCALE_BITS = 20
_LOW = np.uint64(1 << 31)
_MASK = np.uint64((1 << SCALE_BITS) - 1)
_U32 = np.uint64(0xFFFFFFFF)
MAGIC = b"SRS1"


class CorruptSegment(ValueError):
    """The bytes aren't a segment, or a checksum doesn't fit."""


@dataclass(frozen=True)
class FrequencyTable:
    """freq and cum by symbol rank; symbols: the ids, ascending."""

    symbols: np.ndarray
    freq: np.ndarray
    cum: np.ndarray

    @staticmethod
    def of(symbols: np.ndarray, freq: np.ndarray) -> FrequencyTable:
        cum = np.concatenate([[0], np.cumsum(freq)[:-1]]).astype(np.uint64)
        return FrequencyTable(symbols.astype(np.uint32), freq.astype(np.uint64), cum)

    @staticmethod
    def fit(ids: np.ndarray) -> FrequencyTable:
        """Exact counts of ids, scaled to 2^20 with at least 1 for each id that occurs."""
        tally = np.bincount(ids)
        symbols = np.flatnonzero(tally)
        counts = tally[symbols]
        total = 1 << SCALE_BITS
        if len(symbols) > total:
            raise ValueError("more distinct ids than slots")
        freq = np.maximum(1, np.floor(counts * (total / max(1, counts.sum())))).astype(np.int64)
        rest = total - int(freq.sum())
        order = np.argsort(-counts, kind="stable")
        while rest < 0:  # many rare ids took a slot each: the frequent ones give some back
            take = np.minimum(freq[order] - 1, np.maximum(1, freq[order] * -rest // total + 1))
            take = np.minimum(take, np.maximum(0, -rest - np.concatenate([[0], np.cumsum(take)[:-1]])))
            freq[order] -= take
            rest += int(take.sum())
        freq[order[0]] += rest
        return FrequencyTable.of(symbols, freq)

    def dump(self) -> bytes:
        return zlib.compress(np.diff(self.symbols, prepend=np.uint32(0)).astype("<u4").tobytes() + self.freq.astype("<u4").tobytes(), 6)

    @staticmethod
    def load(data: bytes) -> FrequencyTable:
        both = np.frombuffer(zlib.decompress(data), dtype="<u4")
        n = len(both) // 2
        return FrequencyTable.of(np.cumsum(both[:n], dtype=np.uint32), both[n:])


def _lanes(n: int) -> int:
    return max(1, min(2048, 1 << max(0, (n // 128).bit_length() - 1)))


def encode_block(ranks: np.ndarray, table: FrequencyTable, every: int = 256) -> bytes:
    """Bytes of one block; ranks: places of its ids in the table."""
    n = len(ranks)
    lanes = _lanes(n)
    rows = -(-n // lanes)
    state = np.full(lanes, _LOW, dtype=np.uint64)
    freq, cum = table.freq[ranks], table.cum[ranks]
    words: list[np.ndarray] = []
    marks: list[tuple[np.ndarray, int]] = []
    written = 0
    for r in range(rows - 1, -1, -1):
        f, c = freq[r * lanes : (r + 1) * lanes], cum[r * lanes : (r + 1) * lanes]
        x = state[: len(f)]
        full = x >= (f << np.uint64(63 - SCALE_BITS))
        if full.any():
            words.append((x[full] & _U32).astype("<u4"))
            written += len(words[-1])
            x = np.where(full, x >> np.uint64(32), x)
        q, m = np.divmod(x, f)
        state[: len(f)] = (q << np.uint64(SCALE_BITS)) + m + c
        if r % every == 0:
            marks.append((state.copy(), written))
    stream = np.concatenate(words[::-1]) if words else np.zeros(0, "<u4")
    states = np.stack([s for s, _ in marks[::-1]]) if marks else np.zeros((0, lanes), np.uint64)
    at = np.array([written - w for _, w in marks[::-1]], dtype="<u4")
    head = struct.pack("<IIIII", n, lanes, every, len(at), written)
    return head + at.tobytes() + states.astype("<u8").tobytes() + stream.tobytes()


def _block(data: memoryview) -> tuple[int, int, int, np.ndarray, np.ndarray, np.ndarray]:
    n, lanes, every, marks, written = struct.unpack_from("<IIIII", data)
    at = np.frombuffer(data, "<u4", marks, 20)
    states = np.frombuffer(data, "<u8", marks * lanes, 20 + 4 * marks).reshape(marks, lanes)
    stream = np.frombuffer(data, "<u4", written, 20 + 4 * marks + 8 * marks * lanes)
    return n, lanes, every, at, states, stream


def decode_block(data: memoryview, table: FrequencyTable, slots: np.ndarray, parts: range | None = None) -> np.ndarray:
    """Ranks of a block, or of those of its checkpoints that parts names.

    All checkpoints are decoded side by side: row k of each is one vector step.
    """
    n, lanes, every, at, states, stream = _block(data)
    parts = range(len(at)) if parts is None else parts
    if not n or not len(parts):
        return np.zeros(0, np.uint32)
    chosen = np.fromiter(parts, dtype=np.int64)
    x = states[chosen].astype(np.uint64)
    place = at[chosen].astype(np.int64)
    last_rows = -(-n // lanes)
    depth = np.minimum(every, last_rows - chosen * every)
    out = np.zeros((len(chosen), every, lanes), dtype=np.uint32)
    tail = n - (last_rows - 1) * lanes  # lanes in use in the very last row
    for k in range(int(depth.max())):
        live = depth > k
        slot = x & _MASK
        rank = slots[slot]
        step = table.freq[rank] * (x >> np.uint64(SCALE_BITS)) + slot - table.cum[rank]
        out[:, k, :] = rank
        short = live[-1] and chosen[-1] * every + k == last_rows - 1 and tail < lanes
        if short or not live.all():
            use = np.repeat(live[:, None], lanes, axis=1)
            if short:
                use[-1, tail:] = False
            x = np.where(use, step, x)
            need = use & (x < _LOW)
        else:
            x = step
            need = x < _LOW
        hit = np.flatnonzero(need)
        if len(hit):
            took = np.count_nonzero(need, axis=1)
            before = np.cumsum(took) - took
            where = np.arange(len(hit)) + np.repeat(place - before, took)
            flat_x = x.reshape(-1)
            flat_x[hit] = (flat_x[hit] << np.uint64(32)) | stream[where]
            place += took
    flat = out.reshape(-1)
    end = (n - int(chosen[-1]) * every * lanes) if chosen[-1] == len(at) - 1 else every * lanes
    return flat[: (len(chosen) - 1) * every * lanes + end]


def encode_segment(ids: np.ndarray, block_ids: int = 1 << 19) -> bytes:
    """One table and the blocks of ids that share it."""
    table = FrequencyTable.fit(ids) if len(ids) else FrequencyTable.of(np.zeros(0), np.zeros(0))
    rank_of = np.zeros(int(table.symbols[-1]) + 1 if len(ids) else 1, dtype=np.int32)
    rank_of[table.symbols] = np.arange(len(table.symbols))
    ranks = rank_of[ids]
    head = table.dump()
    cuts = range(0, len(ids), block_ids)
    blocks = [encode_block(ranks[i : i + block_ids], table) for i in cuts]
    sums = [zlib.crc32(ids[i : i + block_ids].astype("<u4").tobytes()) for i in cuts]
    index = b"".join(struct.pack("<III", len(b), min(block_ids, len(ids) - i), s) for b, i, s in zip(blocks, cuts, sums, strict=True))
    body = struct.pack("<II", len(head), len(blocks)) + index + head + b"".join(blocks)
    return MAGIC + struct.pack("<I", zlib.crc32(body)) + body


def decode_segment(data: bytes, blocks: range | None = None) -> np.ndarray:
    """The ids of a segment, or of those of its blocks that are named."""
    if data[:4] != MAGIC or zlib.crc32(data[8:]) != struct.unpack_from("<I", data, 4)[0]:
        raise CorruptSegment("not a segment, or its checksum doesn't fit")
    n_head, n_blocks = struct.unpack_from("<II", data, 8)
    index = [struct.unpack_from("<III", data, 16 + 12 * i) for i in range(n_blocks)]
    start = 16 + 12 * n_blocks
    table = FrequencyTable.load(data[start : start + n_head])
    slots = np.repeat(np.arange(len(table.freq), dtype=np.uint32), table.freq.astype(np.int64))
    view, at, out = memoryview(data), start + n_head, []
    for i, (size, n, crc) in enumerate(index):
        if blocks is None or i in blocks:
            ids = table.symbols[decode_block(view[at : at + size], table, slots)]
            if len(ids) != n or zlib.crc32(ids.astype("<u4").tobytes()) != crc:
                raise CorruptSegment(f"block {i}: checksum doesn't fit")
            out.append(ids)
        at += size
    return np.concatenate(out) if out else np.zeros(0, np.uint32)

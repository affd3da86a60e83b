"""Field values as Arrow columns, from boundaries and bytes to drop."""

from __future__ import annotations

import numpy as np
import pyarrow as pa


def build_column(block: np.ndarray, opens: np.ndarray, closes: np.ndarray, drop: np.ndarray, null: np.ndarray | None = None) -> pa.Array:
    """A large_string array of block[open:close] without dropped bytes; null: which are null."""
    lengths = np.maximum(closes - opens, 0)
    ends = np.cumsum(lengths)
    # Places fit 32 bits in all blocks but those of very long records.
    small = np.int32 if len(block) < 1 << 31 and (not len(ends) or ends[-1] < 1 << 31) else np.int64
    places = np.arange(int(ends[-1]) if len(ends) else 0, dtype=small)
    places -= np.repeat((ends - lengths - opens).astype(small), lengths)
    data = block.take(places)
    if len(drop):
        lost = np.zeros(len(block) + 1, dtype=bool)
        lost[drop] = True
        gone = lost[places]
        if gone.any():
            below = np.concatenate([[0], np.cumsum(gone)])
            lengths = lengths - (below[ends] - below[ends - lengths])
            ends = np.cumsum(lengths)
            data = data[~gone]
    offsets = np.concatenate([[0], ends]).astype(np.int64)
    valid = None
    if null is not None and null.any():
        valid = pa.py_buffer(np.packbits(~null, bitorder="little").tobytes())
    return pa.Array.from_buffers(pa.large_string(), len(opens), [valid, pa.py_buffer(offsets.tobytes()), pa.py_buffer(data.tobytes())])


def cast_column(column: pa.Array, kind: pa.DataType) -> pa.Array:
    """Text to a type; raises pa.ArrowInvalid where a value isn't of it."""
    if pa.types.is_string(kind) or pa.types.is_large_string(kind):
        return column.cast(kind)
    if pa.types.is_list(kind):
        import json

        return pa.array([None if v is None else json.loads(v) for v in column.to_pylist()], kind)
    return column.cast(pa.string()).cast(kind, safe=True)


def first_bad_value(column: pa.Array, kind: pa.DataType) -> int:
    """Row of the first value that can't be cast, by halving."""
    lo, hi = 0, len(column)
    while hi - lo > 1:
        mid = (lo + hi) // 2
        try:
            cast_column(column.slice(lo, mid - lo), kind)
            lo = mid
        except (pa.ArrowInvalid, ValueError):
            hi = mid
    return lo


def unescape_field(raw: str, quote: str = '"') -> str:
    """One field's value by the stitched-field rule, for the UDF surface and tests."""
    out, inside, i, n = [], False, 0, len(raw)
    while i < n:
        if raw[i] != quote:
            out.append(raw[i])
        elif inside and i + 1 < n and raw[i + 1] == quote:
            out.append(quote)
            i += 1
        else:
            inside = not inside
        i += 1
    return "".join(out)

"""Oracles: what refutes a wrong guess, and validates right ones.

An oracle takes the columns of a chunk's records, as text, and raises RejectRecord
with the first record that it doesn't accept. Counting fields and UTF-8 validation are
always done before; these are stronger.
"""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa

from spectext.functions.fields import cast_column, first_bad_value
from spectext.sources.dialect import RejectRecord

Oracle = Callable[[list[pa.Array]], None]


def structural() -> Oracle | None:
    """Field counts and UTF-8 only: the weakest."""
    return None


def typed(kinds: dict[int, pa.DataType]) -> Oracle:
    """Columns, by number, must be of their types."""

    def check(columns: list[pa.Array]) -> None:
        worst: tuple[int, int] | None = None
        for number, kind in kinds.items():
            try:
                cast_column(columns[number], kind)
            except (pa.ArrowInvalid, ValueError):
                bad = first_bad_value(columns[number], kind)
                worst = min(worst or (bad, number), (bad, number))
        if worst:
            raise RejectRecord("type", f"column {worst[1]}", worst[0])

    return check


def predicate(accepts: Callable[[tuple], bool]) -> Oracle:
    """Every record, as a tuple of text, must be accepted."""

    def check(columns: list[pa.Array]) -> None:
        for number, record in enumerate(zip(*(c.to_pylist() for c in columns), strict=True)):
            if not accepts(record):
                raise RejectRecord("predicate", "", number)

    return check


def all_of(*oracles: Oracle | None) -> Oracle:
    def check(columns: list[pa.Array]) -> None:
        for oracle in oracles:
            if oracle is not None:
                oracle(columns)

    return check

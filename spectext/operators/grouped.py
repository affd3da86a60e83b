"""Neighbouring small chunks, parsed together: the same attempts as chunk by chunk, from one scan for each state.

What a chunk finds under a guess depends on nothing but the state of quotes at its first byte, which is the parity
there of a scan that began earlier, or the opposite. So two scans over a run of chunks, one from either state, hold the
attempts of all its chunks, whatever each one guesses. A chunk with any fault, and one without records, is left to
``run_chunk``, which knows the later guesses and what to report.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Iterator
from functools import cached_property
from typing import Any

import numpy as np
import pyarrow as pa

from spectext.functions.kernel import strict_faults
from spectext.operators.attempt import Attempt, Rules, assumptions, run_attempt, run_chunk
from spectext.sources.dialect import RejectRecord
from spectext.sources.ranges import RangeReader

#: Chunks up to this size are taken together, so many bytes of them at once.
SMALL, TOGETHER = 4 << 10, 128 << 10


class Family:
    """All records that begin in a run of chunks under one state at its first byte, and the places of faults."""

    def __init__(self, attempt: Attempt, rules: Rules, before: int, at_eof: bool, file_len: int):
        parsed = attempt.parsed
        self.parsed, self.rules, self.before, self.at_eof, self.file_len = parsed, rules, before, at_eof, file_len
        self.starts = parsed.starts + parsed.base
        ends = parsed.scan.ends
        self.stops = np.minimum(ends[np.searchsorted(ends, parsed.starts)] + 1 + parsed.base, file_len)
        self.faults = np.array([at for at, _ in parsed.rejects], np.int64)
        self.spent_ns, self.bytes_read, self.built = attempt.classify_ns, attempt.bytes_read, {}

    @cached_property
    def strict(self) -> np.ndarray:
        """Places of quotes that the strict grammar forbids."""
        if self.rules.strict_scope == "none":
            return np.zeros(0, np.int64)
        return strict_faults(self.parsed.block, self.parsed.scan, self.rules.dialect, self.before, self.at_eof) + self.parsed.base

    def columns(self, wanted: list[int] | None) -> list[pa.Array]:
        """Columns of all records, built when first asked for."""
        out = []
        for number in range(self.parsed.n_cols) if wanted is None else wanted:
            if number not in self.built:
                self.built[number] = self.parsed.column(number)
            out.append(self.built[number])
        return out

    def within(self, lo: int, hi: int, strictly: bool) -> tuple[int, int] | None:
        """The records i to j that begin from lo to hi, if there are any and nothing is at fault."""
        i, j = np.searchsorted(self.starts, (lo, hi)).tolist()
        if i == j or _any(self.faults, lo, hi):
            return None
        return None if strictly and _any(self.strict, lo, int(self.stops[j - 1])) else (i, j)


def _any(places: np.ndarray, lo: int, hi: int) -> bool:
    return len(places) > 0 and bool(np.diff(np.searchsorted(places, (lo, hi)))[0])


def family(reader: RangeReader, lo: int, hi: int, file_len: int, rules: Rules, inside: bool = False, cursor: int | None = None) -> Family | None:
    """The records from lo to hi under a state at lo, or from a cursor where one begins; None where that can't be told at once."""
    attempt = run_attempt(reader, lo, hi, file_len, rules, inside, "lenient", cursor, True)
    if attempt.outcome != "ok" or attempt.parsed is None:
        return None
    begin = lo if cursor is None else cursor
    size = attempt.bytes_read
    block = attempt.parsed.block
    if not block.flags.owndata:  # the reader's buffer is used again
        attempt.parsed.block = block.copy()
    before = int(reader.read(begin - 1, begin)[0]) if begin else -1
    return Family(attempt, rules, before, begin + size >= file_len, file_len)


class Judge:
    """Shows records of a family to the oracle, then folds them."""

    def __init__(self, fold, oracle, dumps: Callable[[Any], bytes]):
        self.fold, self.oracle, self.dumps = fold, oracle, dumps

    def __call__(self, found: Family, i: int, j: int, attempt: Attempt) -> bool:
        """Sets the attempt's state; False where a record is refused."""
        fold, n = self.fold, j - i
        try:
            if self.oracle is not None:
                self.oracle([c.slice(i, n) for c in found.columns(None)])
            if fold is None:
                return True
            began = time.perf_counter_ns()
            state = fold.seed()
            if fold.step_batch is not None:
                cols = [c.slice(i, n) for c in found.columns(fold.columns)]
                attempt.build_ns = time.perf_counter_ns() - began
                state = fold.step_batch(state, cols, n)
                attempt.step_ns = time.perf_counter_ns() - began - attempt.build_ns
            elif fold.step is not None:
                for record in zip(*(c.slice(i, n).to_pylist() for c in found.columns(None)), strict=True):
                    state = fold.step(state, record)
            attempt.state = self.dumps(state)
        except RejectRecord:
            return False
        return True


def _taken(found: Family, span: tuple[int, int], start_state: str, grammar: str, chunks: int) -> Attempt:
    i, j = span
    return Attempt(start_state, grammar, "ok", int(found.starts[i]), int(found.stops[j - 1]), j - i, found.bytes_read // chunks, classify_ns=found.spent_ns // chunks)


def together(chunks: Iterator[dict]) -> Iterator[list[dict]]:
    """Runs of small neighbours in one file; other chunks, and a file's first one, alone."""
    held: list[dict] = []
    for chunk in chunks:
        fits = held and chunk["path"] == held[0]["path"] and chunk["lo"] == held[-1]["hi"] and chunk["hi"] - held[0]["lo"] <= TOGETHER
        small = chunk["hi"] - chunk["lo"] <= SMALL and chunk["lo"] > 0 and chunk["cursor"] is None
        if held and not (fits and small):
            yield held
            held = []
        held.append(chunk)
        if not small:
            yield held
            held = []
    if held:
        yield held


def run_group(reader: RangeReader, chunks: list[dict], rules: Rules, judge: Callable[[Attempt], None], sliced: Judge) -> Iterator[tuple[dict, list[Attempt]]]:
    """Each chunk of a run with its attempts."""
    lo, hi, file_len = chunks[0]["lo"], chunks[-1]["hi"], chunks[0]["file_len"]
    plain = len(chunks) < 2 or rules.n_cols is None
    inside, grammar = assumptions(rules.dialect, rules.priority)[0]
    families: dict[bool, Family | None] = {}
    if not plain:
        families[False] = family(reader, lo, hi, file_len, rules)
        # Where the scan from outside holds no record at all, the states within aren't known.
        plain = families[False] is None
    flags = None if plain else families[False].parsed.scan.within
    for chunk in chunks:
        taken = None
        if not plain:
            at = chunk["lo"] - lo
            state = bool(flags[at - 1]) if at and flags is not None else False
            state ^= inside
            if state not in families:
                families[state] = family(reader, lo, hi, file_len, rules, state)
            found = families[state]
            span = found.within(chunk["lo"], chunk["hi"], rules.strict_scope != "none") if found else None
            if span:
                taken = _taken(found, span, "inside" if inside else "outside", grammar, len(chunks))
                taken = taken if sliced(found, *span, taken) else None
        yield chunk, [taken] if taken else run_chunk(reader, chunk, rules, judge)


class Mender:
    """Parses chunks from known starts, those behind the asked one at once: a wrong guess is seldom alone."""

    def __init__(self, rules: Rules, judge: Callable[[Attempt], None], sliced: Judge):
        self.rules, self.judge, self.sliced = rules, judge, sliced
        self.found, self.path, self.lo, self.hi = None, None, 0, 0

    def __call__(self, reader: RangeReader, chunk: dict) -> list[Attempt]:
        lo, hi, cursor, size = chunk["lo"], chunk["hi"], chunk["cursor"], chunk["hi"] - chunk["lo"]
        if size > SMALL or self.rules.n_cols is None or not lo <= cursor < hi:
            return run_chunk(reader, chunk, self.rules, self.judge)
        if self.path != chunk["path"] or not self.lo <= cursor < self.hi or hi > self.hi:
            self.path, self.lo = chunk["path"], cursor
            self.hi = min(chunk["file_len"], lo + max(1, TOGETHER // 4 // size) * size)
            self.found = family(reader, lo, self.hi, chunk["file_len"], self.rules, cursor=cursor)
        span = self.found.within(cursor, hi, False) if self.found else None
        if span and self.found.starts[span[0]] == cursor:
            taken = _taken(self.found, span, "known", "known", max(1, (self.hi - self.lo) // size))
            if self.sliced(self.found, *span, taken):
                return [taken]
        return run_chunk(reader, chunk, self.rules, self.judge)

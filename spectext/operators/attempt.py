"""Speculative parsing of one chunk: attempts under guessed start states.

A chunk owns the records whose first byte lies in it. Its first record is found under
a guess, outside or inside quotes, by the strict grammar or the lenient one; then all
owned records are taken, the last one read past the chunk's edge. An attempt that meets
a fault is refuted, and the next guess starts afresh.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np
import pyarrow as pa

from spectext.functions.fields import build_column
from spectext.functions.kernel import Scan, compile_kernel, field_masks, strict_faults
from spectext.functions.utf8 import first_bad_byte
from spectext.sources.dialect import Dialect, RejectRecord
from spectext.sources.ranges import RangeReader

#: Bytes behind a chunk that are read with it, for its last record: twice the chunk, within these bounds; four times as many where that is too few.
LEAST_MARGIN, MARGIN = 1 << 10, 16 << 10
#: A guess is tried on so many bytes before the whole chunk.
PROBE = 16 << 10


def assumptions(dialect: Dialect, priority: str = "outside") -> list[tuple[bool, str]]:
    """(inside quotes, grammar) in the order they are tried."""
    if not dialect.quoting:
        return [(False, "strict")]
    states = (True, False) if priority == "inside" else (False, True)
    return [(inside, grammar) for grammar in ("strict", "lenient") for inside in states]


@dataclass
class Parsed:
    """The records of an attempt: boundaries in its block."""

    block: np.ndarray
    scan: Scan
    dialect: Dialect
    base: int
    first: int
    end: int
    n_cols: int | None
    n_records: int
    starts: np.ndarray
    widths: np.ndarray
    stop_marks: int
    bad: np.ndarray | None = None
    rejects: list[tuple[int, str]] = field(default_factory=list)

    @cached_property
    def fields(self) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(open, close, quoted, drop): found when a field is first asked for, so that counting never does."""
        opens, closes, quoted, drop = field_masks(self.scan, self.dialect, self.first, self.stop_marks, len(self.block))
        if self.bad is not None:
            keep = np.repeat(~self.bad, self.widths)
            opens, closes, quoted = opens[keep], closes[keep], quoted[keep]
        return opens, closes, quoted, drop

    def _null(self, opens: np.ndarray, closes: np.ndarray, quoted: np.ndarray) -> np.ndarray:
        empty = opens >= closes
        return empty & (~quoted | self.dialect.empty_quoted_is_null) if self.dialect.null_value == "" else np.zeros(len(opens), bool)

    def _built(self, opens: np.ndarray, closes: np.ndarray, quoted: np.ndarray) -> pa.Array:
        column = build_column(self.block, opens, closes, self.fields[3], self._null(opens, closes, quoted))
        if self.dialect.null_value:
            import pyarrow.compute as pc

            null = pc.and_(pc.equal(column, self.dialect.null_value), pa.array(~quoted))
            column = pc.if_else(null, pa.scalar(None, column.type), column)
        return column

    def column(self, number: int) -> pa.Array:
        at = slice(number, None, self.n_cols)
        opens, closes, quoted, _ = self.fields
        return self._built(opens[at], closes[at], quoted[at])

    def columns(self, wanted: list[int] | None = None) -> list[pa.Array]:
        return [self.column(i) for i in (range(self.n_cols) if wanted is None else wanted)]

    def drop(self, number: int, code: str) -> None:
        """Leave out one more of the records that are kept."""
        self.rejects = sorted([*self.rejects, (self.base + int(self.starts[number]), code)])
        bad = np.zeros(len(self.widths), dtype=bool) if self.bad is None else self.bad.copy()
        bad[np.flatnonzero(~bad)[number]] = True
        self.bad, self.starts, self.n_records = bad, np.delete(self.starts, number), self.n_records - 1
        self.__dict__.pop("fields", None)

    def lists(self) -> pa.Array:
        """Records of any width, as lists."""
        flat = self._built(*self.fields[:3])
        widths = self.widths if self.bad is None else self.widths[~self.bad]
        offsets = np.concatenate([[0], np.cumsum(widths)]).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(offsets), flat.cast(pa.string()))


@dataclass
class Attempt:
    start_state: str
    grammar: str
    outcome: str
    first_pos: int | None = None
    end_pos: int | None = None
    n_records: int = 0
    bytes_read: int = 0
    err_code: str | None = None
    err_pos: int | None = None
    err_msg: str | None = None
    classify_ns: int = 0
    build_ns: int = 0
    step_ns: int = 0
    state: bytes | None = None
    parsed: Parsed | None = None
    arrays: list[pa.Array] | None = None


@dataclass
class Rules:
    """What all attempts of a run share."""

    dialect: Dialect
    n_cols: int | None
    strict_scope: str = "attempt"
    priority: str = "outside"
    check_utf8: bool = True
    on_error: str = "fail"

    def __post_init__(self):
        if self.strict_scope not in ("attempt", "prologue", "none"):
            raise ValueError("strict_scope is attempt, prologue or none")
        self.kernel = compile_kernel(self.dialect)


def data_start(reader: RangeReader, dialect: Dialect, file_len: int) -> int:
    """Where records begin: behind a byte order mark and a header."""
    start = 3 if dialect.skip_bom and bytes(reader.read(0, min(3, file_len))) == b"\xef\xbb\xbf" else 0
    if not dialect.header:
        return start
    size = 64 << 10
    while True:
        block = np.frombuffer(reader.read(start, min(file_len, start + size)), np.uint8)
        scan = compile_kernel(dialect)(block, False, False)
        ends = scan.ends
        if len(ends):
            return start + int(ends[0]) + 1
        if start + size >= file_len:
            return file_len
        size *= 2


def escaped_at(reader: RangeReader, lo: int, dialect: Dialect) -> bool:
    """Whether the byte at lo is escaped: the run of escape bytes before it is odd."""
    if not (dialect.escape and dialect.quoting) or not lo:
        return False
    size = 64
    while True:
        back = bytes(reader.read(max(0, lo - size), lo))
        run = len(back) - len(back.rstrip(dialect.escape.encode()))
        if run < len(back) or size >= min(lo, dialect.max_record_bytes):
            return bool(run & 1)
        size *= 2


def run_attempt(reader: RangeReader, lo: int, hi: int, file_len: int, rules: Rules, inside: bool = False, grammar: str = "lenient", cursor: int | None = None, skip: bool = False, most: int | None = None) -> Attempt:
    """One guess over one chunk. cursor: the known start of a record, instead of a guess. most: bytes after which a record without an end is given up."""
    dialect, began = rules.dialect, time.perf_counter_ns()
    most = dialect.max_record_bytes if most is None else most
    out = Attempt("known" if cursor is not None else "inside" if inside else "outside", "skip" if skip else grammar, "no_record")
    begin = lo if cursor is None else cursor
    if cursor is not None:
        out.first_pos = cursor
    if begin >= min(hi, file_len):
        return out
    before = int(reader.read(begin - 1, begin)[0]) if begin else -1
    first_escaped = cursor is None and escaped_at(reader, begin, dialect)
    strict = grammar == "strict" and cursor is None and rules.strict_scope != "none"
    line = dialect.line_byte

    if strict and hi - begin >= 4 * PROBE:  # most wrong guesses fail here
        block = np.frombuffer(reader.read(begin, begin + PROBE), np.uint8)
        scan = rules.kernel(block, inside, first_escaped)
        faults = strict_faults(block, scan, dialect, before, False)
        start = _first(scan, inside, before, line)
        if rules.strict_scope == "prologue":
            faults = faults[faults < (start or 0)]
        whole = scan.ends
        wrong = None
        if start is not None and len(whole) and whole[-1] >= start:
            _, wrong = _records(block, scan, rules, begin, start, int(whole[-1]) + 1, False)
        early = [(int(faults[0]), "strict_quote")] if len(faults) else []
        if early or wrong:
            at, code = min([*early, *([wrong] if wrong else [])])
            return _refuted(out, code, begin + at, begin, start, PROBE, began)

    margin = min(MARGIN, max(LEAST_MARGIN, 2 * (hi - lo)))
    stop = min(file_len, hi + margin)
    while True:
        block = np.frombuffer(reader.read(begin, stop), np.uint8)
        at_eof, scan = stop >= file_len, None
        if at_eof:
            scan = rules.kernel(block, inside, first_escaped)
            if not len(scan.marks) or scan.marks[-1] != len(block) - 1 or not scan.is_end[-1]:
                # The last record has no terminator: one is put behind it.
                block = np.concatenate([block, np.frombuffer(dialect.terminator.encode(), np.uint8)])
                scan = None
        scan = scan or rules.kernel(block, inside, first_escaped)
        out.bytes_read = len(block)
        first = 0 if cursor is not None else _first(scan, inside, before, line)
        if strict:
            faults = strict_faults(block, scan, dialect, before, at_eof)
            edge = min(hi - begin, len(block)) if first is None or first >= hi - begin else first if rules.strict_scope == "prologue" else len(block)
            if len(faults) and faults[0] < edge:
                ends = scan.ends
                past = ends[ends + 1 >= hi - begin]
                if first is None or first >= hi - begin or not len(past) or faults[0] <= past[0]:
                    return _refuted(out, "strict_quote", begin + int(faults[0]), begin, first, len(block), began)
        if first is None and not at_eof and stop < hi:
            stop = hi
            continue
        if first is None or first >= hi - begin or begin + first >= file_len:
            out.classify_ns = time.perf_counter_ns() - began
            return out
        ends = scan.ends
        past = ends[ends + 1 >= min(hi, file_len) - begin]
        if len(past):
            end = int(past[0]) + 1
            break
        known = ends[ends >= first]
        last_start = int(known[-1]) + 1 if len(known) else first
        if at_eof:
            if skip:
                out.err_code, out.err_pos = "unterminated_quote", begin + last_start
                end = last_start
                break
            return _refuted(out, "unterminated_quote", begin + last_start, begin, first, len(block), began)
        if stop - begin - last_start > most:
            return _refuted(out, "record_too_large", begin + last_start, begin, first, len(block), began)
        margin *= 4
        stop = min(file_len, hi + margin)

    parsed, fault = _records(block, scan, rules, begin, first, end, skip)
    if skip and out.err_code:
        parsed.rejects.append((out.err_pos, out.err_code))
        out.err_code = out.err_pos = None
        parsed.end = file_len - begin
    out.classify_ns = time.perf_counter_ns() - began
    if fault:
        return _refuted(out, fault[1], begin + fault[0], begin, first, len(block), began)
    out.outcome, out.first_pos, out.end_pos, out.n_records, out.parsed = "ok", begin + first, min(begin + parsed.end, file_len), parsed.n_records, parsed
    return out


def _first(scan: Scan, inside: bool, before: int, line: int) -> int | None:
    """Offset of the first record that begins in the block, under the guess."""
    if not inside and before == line:
        return 0
    ends = scan.ends
    return int(ends[0]) + 1 if len(ends) else None


def first_start(reader: RangeReader, lo: int, hi: int, rules: Rules, inside: bool) -> int | None:
    """Where the first record begins from lo to hi, under a state at lo."""
    escaped = escaped_at(reader, lo, rules.dialect)
    before = int(reader.read(lo - 1, lo)[0]) if lo else -1
    first = _first(rules.kernel(np.frombuffer(reader.read(lo, hi), np.uint8), inside, escaped), inside, before, rules.dialect.line_byte)
    return lo + first if first is not None and lo + first < hi else None


def _refuted(out: Attempt, code: str, position: int, begin: int, first: int | None, size: int, began: int) -> Attempt:
    out.outcome, out.err_code, out.err_pos, out.bytes_read = "rejected", code, position, size
    out.first_pos = out.first_pos if first is None else begin + first
    out.classify_ns = time.perf_counter_ns() - began
    return out


def _records(block: np.ndarray, scan: Scan, rules: Rules, begin: int, first: int, end: int, skip: bool) -> tuple[Parsed | None, tuple[int, str] | None]:
    """The records from first to end, or the earliest fault (offset, code)."""
    dialect, n = rules.dialect, rules.n_cols
    a, b = np.searchsorted(scan.marks, (first, end))
    marks, is_end = scan.marks[a:b], scan.is_end[a:b]
    end_at = np.flatnonzero(is_end)
    stops = marks[end_at]
    starts = np.concatenate([[first], stops[:-1] + 1]) if len(stops) else np.zeros(0, np.int64)
    widths = np.diff(end_at, prepend=-1)
    faults: list[tuple[int, str]] = []
    bad = np.zeros(len(starts), dtype=bool)

    def note(where: np.ndarray, code: str) -> None:
        where = where[(where >= first) & (where < end)]
        if not len(where):
            return
        if skip:
            rows = np.searchsorted(starts, where, side="right") - 1
            fresh = np.unique(rows[~bad[rows]])
            faults.extend((begin + int(starts[r]), code) for r in fresh)
            bad[rows] = True
        else:
            faults.append((int(where[0]), code))

    long = np.flatnonzero(stops + 1 - starts > dialect.max_record_bytes)
    note(starts[long], "record_too_large")
    if n is not None:
        note(starts[widths != n], "field_count")
    if dialect.crlf:
        note(scan.bare_lf, "line_ending")
    if rules.check_utf8:
        at = first
        while (wrong := first_bad_byte(memoryview(block)[at:end])) is not None:
            note(np.array([at + wrong]), "utf8")
            if not skip:
                break
            row = int(np.searchsorted(starts, at + wrong, side="right")) - 1
            at = int(stops[row]) + 1
    if faults and not skip:
        return None, min(faults)
    dropped = bad if skip and bad.any() else None
    kept = starts if dropped is None else starts[~bad]
    return Parsed(block, scan, dialect, begin, first, end, n, len(kept), kept, widths, int(b), dropped, sorted(faults)), None


def run_skipping(reader: RangeReader, chunk: dict, rules: Rules, judge: Callable[[Attempt], None], inside: bool = False, grammar: str = "lenient", cursor: int | None = None) -> list[Attempt]:
    """A chunk from its cursor, or under a guess, without the records at fault, those that judge rejects included."""
    cursor = chunk["cursor"] if cursor is None else cursor
    # A record that is too large is read to its end, so that what is behind it can be found; under a guess, within reason.
    most = chunk["file_len"] if cursor is not None else 4 * rules.dialect.max_record_bytes
    attempt = run_attempt(reader, chunk["lo"], chunk["hi"], chunk["file_len"], rules, inside, grammar, cursor, True, most)
    while attempt.outcome == "ok":
        try:
            judge(attempt)
            break
        except RejectRecord as no:
            attempt.parsed.drop(min(no.record, attempt.n_records - 1), no.code)
            attempt.n_records = attempt.parsed.n_records
    return [attempt]


def run_chunk(reader: RangeReader, chunk: dict, rules: Rules, judge: Callable[[Attempt], None]) -> list[Attempt]:
    """Attempts in order until one has records and no fault; all are kept.

    judge looks at an attempt's records, may raise RejectRecord, and sets its state.
    """
    lo, hi, file_len, cursor = chunk["lo"], chunk["hi"], chunk["file_len"], chunk["cursor"]
    if cursor is None and lo == 0:
        cursor = data_start(reader, rules.dialect, file_len)
    guesses = [(False, "known")] if cursor is not None else assumptions(rules.dialect, rules.priority)
    out: list[Attempt] = []

    def attempted(inside: bool, grammar: str) -> bool:
        attempt = run_attempt(reader, lo, hi, file_len, rules, inside, grammar, cursor)
        if attempt.outcome == "ok":
            try:
                judge(attempt)
            except RejectRecord as no:
                at = attempt.parsed.base + int(attempt.parsed.starts[min(no.record, attempt.n_records - 1)])
                attempt.outcome, attempt.err_code, attempt.err_pos, attempt.err_msg, attempt.state = "rejected", no.code, at, no.message, None
        out.append(attempt)
        return attempt.outcome == "ok"

    for inside, grammar in guesses:
        if attempted(inside, grammar):
            return out
    if rules.on_error == "skip_shadow" and any(a.outcome == "rejected" for a in out):
        # The guesses' shadows, that drop what is wrong; the one that drops least is kept.
        shadows = []
        for inside, grammar in dict.fromkeys((i, g) for i, g in guesses if g != "strict" or len(guesses) == 1):
            shadows += [a for a in run_skipping(reader, chunk, rules, judge, inside, grammar, cursor) if a.outcome == "ok"]
        out += sorted(shadows, key=lambda a: len(a.parsed.rejects))[:1]
    return out

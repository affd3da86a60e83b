"""Structural bytes, field boundaries and bytes to drop, for a whole block at once.

Symbols are found by comparing the block; whether a byte lies in quotes is the parity
of the quotes up to it, summed in words of eight bytes and then over the words. Places
of quotes are listed only when fields are asked for. The 64-bit words of ``words`` are
the same by another way, and what this is tested against.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

import numpy as np

from spectext.sources.dialect import Dialect

NONE = np.zeros(0, dtype=np.int64)


@dataclass
class Scan:
    """Places in a block. marks: structural delimiters and terminators; is_end: which are terminators.

    By place, where the dialect quotes: quotes flags those that act, within is 1 behind an opening one, and plain
    flags delimiters and terminators, structural or not. inside: whether the block begins in quotes.
    """

    marks: np.ndarray
    is_end: np.ndarray
    escapes: np.ndarray
    bare_lf: np.ndarray
    inside_after: bool
    quotes: np.ndarray | None = None
    within: np.ndarray | None = None
    plain: np.ndarray | None = None
    inside: bool = False

    @cached_property
    def ends(self) -> np.ndarray:
        return self.marks[self.is_end]

    @cached_property
    def _quote_places(self) -> np.ndarray:
        return NONE if self.quotes is None else np.flatnonzero(self.quotes)

    # Quotes take turns in opening and closing.

    @cached_property
    def opening(self) -> np.ndarray:
        return self._quote_places[int(self.inside) :: 2]

    @cached_property
    def closing(self) -> np.ndarray:
        return self._quote_places[1 - int(self.inside) :: 2]


_SPREAD = np.uint64(0x0101010101010101)


def parity(flags: np.ndarray, begin: bool = False) -> np.ndarray:
    """Bytes of 1 where the flags up to and with a place are odd in number, begin being one more."""
    size = len(flags)
    words = np.zeros(-(-size // 8), dtype="<u8")
    words.view(np.uint8)[:size] = flags
    for shift in (8, 16, 32):
        words ^= words << np.uint64(shift)
    carried = np.bitwise_xor.accumulate((words >> np.uint64(56)).astype(np.uint8))
    before = np.empty(len(words), dtype=np.uint64)
    before[:1] = 0
    before[1:] = carried[:-1]
    if begin:
        before ^= np.uint64(1)
    words ^= before * _SPREAD
    return words.view(np.uint8)[:size]


def escape_runs(escapes: np.ndarray, first_escaped: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(escape bytes that act, places of escaped bytes), from the places of all escape bytes.

    In a run the bytes alternate: one acts, the next is what it escapes. first_escaped:
    the block's first byte is escaped by one before it.
    """
    if not len(escapes):
        return NONE, np.array([0], np.int64) if first_escaped else NONE
    starts = np.concatenate([[True], np.diff(escapes) != 1])
    run = np.cumsum(starts) - 1
    shift = np.zeros(run[-1] + 1, dtype=np.int64)
    if first_escaped and escapes[0] == 0:
        shift[0] = 1
    order = np.arange(len(escapes)) - np.flatnonzero(starts)[run] + shift[run]
    acting = escapes[order % 2 == 0]
    escaped = acting + 1
    return acting, np.concatenate([[0], escaped]) if first_escaped else escaped


def compile_kernel(dialect: Dialect) -> Callable[[np.ndarray, bool, bool], Scan]:
    """The scan of one dialect: options are looked at here, not for each block."""
    delimiter, line = ord(dialect.delimiter), dialect.line_byte
    quote = ord(dialect.quote) if dialect.quoting else None
    escape = ord(dialect.escape) if dialect.escape and dialect.quoting else None

    def bare(block: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Line feeds without a carriage return before them; the first byte's is the caller's to know."""
        if not dialect.crlf:
            return NONE
        return ends[(ends > 0) & (block[np.maximum(ends - 1, 0)] != 13)]

    def scanned(block: np.ndarray, found: np.ndarray, escapes: np.ndarray = NONE, inside_after: bool = False, *more) -> Scan:
        marks = np.flatnonzero(found)
        out = Scan(marks, block[marks] == line, escapes, NONE, inside_after, *more)
        out.bare_lf = bare(block, out.ends)
        return out

    def plainly(block: np.ndarray) -> np.ndarray:
        found = block == delimiter
        found |= block == line
        return found

    def unquoted(block: np.ndarray, inside: bool = False, first_escaped: bool = False) -> Scan:
        return scanned(block, plainly(block))

    def quoted(block: np.ndarray, inside: bool = False, first_escaped: bool = False) -> Scan:
        plain, quotes, acting = plainly(block), block == quote, NONE
        if escape is not None:
            acting, escaped = escape_runs(np.flatnonzero(block == escape), first_escaped)
            quotes[escaped[escaped < len(block)]] = False
        if not quotes.any():
            return scanned(block, np.zeros_like(plain) if inside else plain, acting, inside, None, None, None, inside)
        within = parity(quotes, inside)
        return scanned(block, plain & (within == 0), acting, bool(within[-1]), quotes, within, plain, inside)

    return unquoted if quote is None else quoted


def _marked(size: int, places: np.ndarray) -> np.ndarray:
    """Flags by place, with two to spare behind the block, so that -1 is unset too."""
    out = np.zeros(size + 2, dtype=bool)
    out[places] = True
    return out


def field_masks(scan: Scan, dialect: Dialect, start: int, stop_marks: int, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(open, close, quoted, drop) of the fields that begin at start and end at the first stop_marks marks.

    open is a field's first byte, behind an opening quote; close the byte after its last,
    before a closing quote; drop the bytes inside that aren't part of the value: an opening
    quote that isn't at a field's start, a closing one neither at its end nor, where quotes
    are doubled, before another quote; and escape bytes that act.
    """
    marks, is_end = scan.marks[:stop_marks], scan.is_end[:stop_marks]
    marks_from = np.searchsorted(marks, start)
    marks, is_end = marks[marks_from:], is_end[marks_from:]
    begins = np.concatenate([[start], marks[:-1] + 1]) if len(marks) else NONE
    last = marks - (is_end & dialect.crlf)
    if not (len(scan.opening) or len(scan.closing)):
        return begins, last, np.zeros(len(begins), bool), scan.escapes
    opening = _marked(size, scan.opening)
    at_start = opening[begins]
    opens = begins + at_start
    at_end = _marked(size, scan.closing)[last - 1] & (last - 1 >= opens)
    closes = last - at_end
    spare_open = scan.opening[~_marked(size, begins[begins <= size])[scan.opening]]
    kept_close = _marked(size, last)[scan.closing + 1]
    if dialect.escape is None:
        kept_close |= opening[scan.closing + 1]
    drop = np.concatenate([spare_open, scan.closing[~kept_close], scan.escapes])
    drop.sort()
    return opens, closes, at_start, drop


def strict_faults(block: np.ndarray, scan: Scan, dialect: Dialect, before: int, at_eof: bool) -> np.ndarray:
    """Places of quotes that the strict grammar forbids.

    A quote may open at the start of a field, or behind a closing quote; it may close
    before a delimiter, a terminator, a quote or the end. before: the byte ahead of the
    block, -1 if there is none.
    """
    if not dialect.quoting:
        return NONE
    if scan.quotes is None:
        return NONE
    symbols = (ord(dialect.delimiter), ord(dialect.terminator[0]), dialect.line_byte, ord(dialect.quote))
    other = scan.plain | scan.quotes
    if dialect.crlf:
        other |= block == 13
    if dialect.escape:
        other |= block == ord(dialect.quote)
    np.logical_not(other, out=other)
    opens = scan.quotes & scan.within.view(bool)
    closes = scan.quotes ^ opens
    # The byte behind the last one isn't known, or is the end.
    wrong = opens[1:] & other[:-1]
    wrong[:-1] |= closes[1:-1] & other[2:]
    out = np.flatnonzero(wrong) + 1 if wrong.any() else NONE
    first = opens[0] and before >= 0 and before not in symbols or len(block) > 1 and closes[0] and other[1]
    return np.concatenate([[0], out]) if first else out

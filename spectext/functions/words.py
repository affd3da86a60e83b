"""The block kernel over 64-bit words with explicit carries: exact reference for tests.

Bit i of a word is byte i of its block of 64. Each step is written for one word, with
what it takes from the word before and gives to the next.
"""

from __future__ import annotations

from dataclasses import dataclass

from spectext.sources.dialect import Dialect

FULL = (1 << 64) - 1


def mask_of(block: bytes, byte: int) -> int:
    return sum(1 << i for i, b in enumerate(block) if b == byte)


def prefix_xor(word: int, carry: bool = False) -> int:
    """Bit i: the parity of the word's bits 0..i, flipped by the carry."""
    for step in (1, 2, 4, 8, 16, 32):
        word ^= word << step & FULL
    return word ^ (FULL if carry else 0)


def bit_gather(word: int, mask: int) -> int:
    """The word's bits at the mask's places, pushed together."""
    out = at = 0
    while mask:
        low = mask & -mask
        out |= bool(word & low) << at
        at += 1
        mask ^= low
    return out


def bit_scatter(word: int, mask: int) -> int:
    """The word's low bits, dealt out to the mask's places."""
    out = at = 0
    while mask:
        low = mask & -mask
        out |= low if word >> at & 1 else 0
        at += 1
        mask ^= low
    return out


def positions_loop(word: int) -> list[int]:
    out = []
    while word:
        low = word & -word
        out.append(low.bit_length() - 1)
        word ^= low
    return out


def positions_unrolled(word: int, width: int = 8) -> list[int]:
    """Takes width bits at a time, and then as many as there were."""
    out: list[int] = []
    n = word.bit_count()
    while len(out) < n:
        for _ in range(width):
            low = word & -word
            out.append(low.bit_length() - 1)
            word &= word - 1 if word else 0
    return out[:n]


def count_ok_narrow(ends: int, structural: int, phase: int, n_fields: int) -> bool:
    """Fewer than 64 fields: terminators are at every n-th structural byte. phase: fields so far."""
    seen = bit_gather(ends, structural)
    wanted = sum(1 << i for i in range(structural.bit_count()) if (phase + i) % n_fields == n_fields - 1)
    return seen == wanted


def count_ok_wide(ends: int, structural: int, phase: int, n_fields: int) -> bool:
    """64 fields or more: a word holds one terminator at most, and it must be the n-th."""
    n = structural.bit_count()
    if not ends:
        return phase + n < n_fields
    if ends & (ends - 1):
        return False
    before = (structural & ((ends & -ends) - 1)).bit_count()
    return phase + before == n_fields - 1


@dataclass
class Carry:
    """What a word gives to the next one."""

    inside: bool = False
    odd_escape: bool = False
    after_structural: bool = True
    phase: int = 0
    last_cr: bool = False


@dataclass
class WordMasks:
    """Masks of one block; close and drop may depend on the next one's first byte."""

    delimiters: int
    ends: int
    quotes: int
    inside: int
    structural: int
    opening: int
    closing: int
    escapes: int
    begins: int


def escape_words(mask: int, odd: bool) -> tuple[int, int, bool]:
    """(acting escapes, escaped bytes, whether the last byte acts)."""
    acting = escaped = 0
    live = odd
    for i in range(64):
        bit = 1 << i
        if live:
            escaped |= bit
            live = False
        elif mask & bit:
            acting |= bit
            live = True
    return acting, escaped, live


def block_masks(block: bytes, dialect: Dialect, carry: Carry) -> tuple[WordMasks, Carry]:
    """First stage: all that hangs on earlier blocks only."""
    size = (1 << len(block)) - 1
    delimiters, ends = mask_of(block, ord(dialect.delimiter)), mask_of(block, dialect.line_byte)
    quotes = mask_of(block, ord(dialect.quote)) if dialect.quoting else 0
    acting, live = 0, False
    if dialect.quoting and dialect.escape:
        acting, escaped, live = escape_words(mask_of(block, ord(dialect.escape)), carry.odd_escape)
        quotes &= ~escaped
    inside = prefix_xor(quotes, carry.inside) if dialect.quoting else 0
    structural = (delimiters | ends) & ~inside & size
    begins = (structural << 1 | carry.after_structural) & FULL
    out = WordMasks(delimiters, ends & structural, quotes, inside & size, structural, quotes & inside, quotes & ~inside, acting, begins & size)
    top = 1 << len(block) - 1 if block else 0
    after = Carry(bool(inside & top), live, bool(structural & top), 0, bool(block) and block[-1] == 13)
    return out, after


def all_masks(data: bytes, dialect: Dialect) -> dict[str, list[int]]:
    """Places of every mask over a whole input that starts outside quotes, at a record."""
    carry, out = Carry(), {k: [] for k in ("quotes", "inside", "structural", "ends", "open", "close", "drop")}
    blocks = [data[i : i + 64] for i in range(0, len(data), 64)]
    masks = []
    for block in blocks:
        found, carry = block_masks(block, dialect, carry)
        masks.append(found)
    for i, m in enumerate(masks):  # second stage: with the next block's first bits at hand
        base, following = 64 * i, masks[i + 1] if i + 1 < len(masks) else None
        next_structural = following.structural & 1 if following else 0
        next_opening = following.opening & 1 if following else 0
        if dialect.crlf:
            cr = mask_of(blocks[i], 13)
            next_end = following.ends & 1 if following else 0
            lasts = (m.structural & ~m.ends) | ((m.ends >> 1 | next_end << 63) & cr)
            next_last = (following.structural & ~following.ends & 1) | (bool(following.ends & 2) and blocks[i + 1][:1] == b"\r") if following else 0
        else:
            lasts, next_last = m.structural, next_structural
        start_quotes = m.opening & m.begins
        end_quotes = m.closing & (lasts >> 1 | int(next_last) << 63)
        doubled = m.closing & (m.opening >> 1 | next_opening << 63) if dialect.escape is None else 0
        drop = (m.opening & ~start_quotes) | (m.closing & ~end_quotes & ~doubled) | m.escapes
        opens = (m.begins & ~start_quotes) | (start_quotes << 1 & FULL)
        closes = (lasts & ~(end_quotes << 1 & FULL)) | end_quotes
        if i:
            before = masks[i - 1]
            if before.opening & before.begins & 1 << 63:
                opens |= 1
            if before.closing >> 63 and lasts & 1:
                closes &= ~1
        for name, word in (("quotes", m.quotes), ("inside", m.inside), ("structural", m.structural), ("ends", m.ends), ("open", opens), ("close", closes), ("drop", drop)):
            out[name] += [base + p for p in positions_loop(word)]
    out["open"] = [p for p in out["open"] if p < len(data)]
    return out

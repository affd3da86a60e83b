"""Dialects, schemas and error codes: what the rest of the engine agrees on."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass

CHUNK_SCHEMA = "file_id long, path string, file_len long, chunk_no long, lo long, hi long, cursor long"
ATTEMPT_SCHEMA = (
    "file_id long, path string, file_len long, chunk_no long, lo long, hi long, attempt_no byte, start_state string, grammar string, outcome string, "
    "first_pos long, end_pos long, n_records long, bytes_read long, err_code string, err_pos long, err_msg string, classify_ns long, build_ns long, step_ns long, state binary"
)
CHOICE_SCHEMA = "file_id long, path string, chunk_no long, attempt_no byte, first_pos long, end_pos long, n_records long, source string, err_code string, err_pos long, err_msg string"

#: Error codes, by what went wrong.
ERROR_CODES = (
    "field_count", "utf8", "line_ending", "type", "predicate", "record_too_large", "unterminated_quote", "strict_quote", "sniff", "column_limit", "misaligned",
)


class RejectRecord(Exception):
    """Raised by a step or an oracle: the record isn't what the caller expects."""

    def __init__(self, code: str, message: str = "", record: int = 0):
        super().__init__(message or code)
        self.code, self.message, self.record = code, message, record


class ParseError(Exception):
    """The chosen attempt of the least chunk failed."""

    def __init__(self, path: str, chunk_no: int, position: int, code: str, message: str = ""):
        super().__init__(f"{path}: {code} at byte {position} (chunk {chunk_no}) {message}".rstrip())
        self.path, self.chunk_no, self.position, self.code = path, chunk_no, position, code


@dataclass(frozen=True)
class Dialect:
    """One-byte symbols and rules of a delimited text file.

    escape: None doubles quotes; another byte escapes them. quoting False: no symbol
    quotes. quotes of written fields: "minimal", "all", "text" or "none".
    """

    delimiter: str = ","
    terminator: str = "\n"
    quote: str = '"'
    escape: str | None = None
    quoting: bool = True
    header: bool = False
    max_record_bytes: int = 16 << 20
    null_value: str = ""
    empty_quoted_is_null: bool = False
    skip_bom: bool = True

    def __post_init__(self):
        symbols = [self.delimiter, self.terminator[-1:], *([self.quote] if self.quoting else []), *([self.escape] if self.escape else [])]
        if self.terminator not in ("\n", "\r\n", "\r") and len(self.terminator) != 1:
            raise ValueError("the terminator is one byte, or CR LF")
        if any(len(s) != 1 or ord(s) > 127 for s in symbols) or len(set(symbols)) != len(symbols):
            raise ValueError("symbols are single bytes, all different")

    @property
    def crlf(self) -> bool:
        return self.terminator == "\r\n"

    @property
    def line_byte(self) -> int:
        return ord(self.terminator[-1])

    def to_json(self) -> str:
        return json.dumps(asdict(self), sort_keys=True)

    @staticmethod
    def from_json(text: str) -> Dialect:
        return Dialect(**json.loads(text))

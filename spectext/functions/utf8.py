"""UTF-8 validation of a span that starts at a record boundary."""

from __future__ import annotations


def first_bad_byte(data: bytes | memoryview) -> int | None:
    """Place of the first byte that isn't valid UTF-8, else None. An unfinished last character counts."""
    try:
        str(data, "utf-8")
    except UnicodeDecodeError as error:
        return error.start
    return None


class Utf8Check:
    """Validation block by block; up to three bytes of a character are carried."""

    def __init__(self):
        import codecs

        self.decoder = codecs.getincrementaldecoder("utf-8")("strict")

    def feed(self, block: bytes, final: bool = False) -> bool:
        try:
            self.decoder.decode(block, final)
        except UnicodeDecodeError:
            return False
        return True

"""A character machine with the stitched-field rule: brute force for the parser."""

from __future__ import annotations


def records(text: str, delimiter=",", terminator="\n", quote='"', escape=None) -> list[list[str]]:
    out, record, value, inside, i = [], [], [], False, 0
    if not text:
        return out
    while i < len(text):
        c = text[i]
        if escape and c == escape and i + 1 < len(text):
            value.append(text[i + 1])
            i += 2
            continue
        if quote and c == quote:
            if inside and not escape and text[i + 1 : i + 2] == quote:
                value.append(quote)
                i += 1
            else:
                inside = not inside
        elif not inside and c == delimiter:
            record.append("".join(value))
            value = []
        elif not inside and text.startswith(terminator, i):
            out.append([*record, "".join(value)])
            record, value = [], []
            i += len(terminator) - 1
        else:
            value.append(c)
        i += 1
    if record or value or not text.endswith(terminator):
        out.append([*record, "".join(value)])
    return out

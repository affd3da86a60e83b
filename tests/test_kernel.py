from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark import cloudpickle

from brute import records
from spectext.functions import words
from spectext.functions.fields import unescape_field
from spectext.functions.kernel import compile_kernel, field_masks
from spectext.operators.attempt import Rules, run_chunk
from spectext.operators.fold import Fold, _row, count_records, judge_of
from spectext.operators.grouped import Judge, Mender, run_group, together
from spectext.operators.stitch import walk
from spectext.sources.dialect import Dialect, RejectRecord
from spectext.sources.ranges import RangeReader, RingBuffer

GOLDEN = '7,"a,b\nc",x\n8,"say ""hi""",y\n9,pl"ai"n,z\n10,"long, long\ntext\nover many chunks",w\n'


def masks(data: bytes, dialect: Dialect) -> dict[str, list[int]]:
    block = np.frombuffer(data, np.uint8)
    scan = compile_kernel(dialect)(block, False, False)
    opens, closes, _, drop = field_masks(scan, dialect, 0, len(scan.marks), len(block))
    return {"structural": scan.marks.tolist(), "open": opens.tolist(), "close": closes.tolist(), "drop": drop.tolist(), "quotes": sorted([*scan.opening.tolist(), *scan.closing.tolist()])}


def test_golden_masks():
    found = masks(GOLDEN[:41].encode(), Dialect())
    assert found["quotes"] == [2, 8, 14, 19, 20, 23, 24, 25, 33, 36]
    assert found["structural"] == [1, 9, 11, 13, 26, 28, 30, 38, 40]
    assert found["open"] == [0, 3, 10, 12, 15, 27, 29, 31, 39]
    assert found["close"] == [1, 8, 11, 13, 25, 28, 30, 38, 40]
    assert found["drop"] == [20, 24, 33, 36]
    assert words.all_masks(GOLDEN[:41].encode(), Dialect())["inside"] == [*range(2, 8), *range(14, 19), *range(20, 23), 24, *range(33, 36)]


@pytest.mark.parametrize("dialect", [Dialect(), Dialect(escape="\\"), Dialect(terminator="\r\n"), Dialect(quoting=False)], ids=["double", "escape", "crlf", "plain"])
def test_words_equal_kernel(dialect):
    draw = random.Random(1)
    alphabet = {True: 'a,"\r\n', False: 'a,"\n\\é'}[dialect.crlf]
    for _ in range(400):
        text = "".join(draw.choice(alphabet) for _ in range(draw.randrange(1, 200)))
        if dialect.crlf:
            text = text.replace("\r", "").replace("\n", "\r\n")
        text += dialect.terminator
        a, b = masks(text.encode(), dialect), words.all_masks(text.encode(), dialect)
        for name in ("quotes", "structural"):
            assert a[name] == b[name], (text, name)
        n = len(a["structural"])
        if n:
            assert a["open"] == b["open"][: len(a["open"])], text
            last = a["structural"][-1]
            assert a["close"] == [p for p in b["close"] if p <= last], text
            assert [d for d in a["drop"] if d < last - 1] == [d for d in b["drop"] if d < last - 1], text


def test_bit_helpers():
    draw = random.Random(2)
    for _ in range(200):
        w, m = draw.getrandbits(64), draw.getrandbits(64)
        assert words.bit_gather(words.bit_scatter(w, m), m) == w & ((1 << m.bit_count()) - 1)
        parity, out = 0, 0
        for i in range(64):
            parity ^= w >> i & 1
            out |= parity << i
        assert words.prefix_xor(w) == out
        assert words.positions_loop(w) == words.positions_unrolled(w)
    assert words.count_ok_narrow(0b10010, 0b11111, 1, 3) is True
    assert words.count_ok_narrow(0b01010, 0b11111, 1, 3) is False
    assert words.count_ok_wide(0b100, 0b111, 62, 65) and not words.count_ok_wide(0b100, 0b111, 61, 65)


@pytest.mark.parametrize(("raw", "value"), [('"a ""q"" b"', 'a "q" b'), ('say "hello" w', "say hello w"), ('"x"y"z"', "xyz"), ('ab"c,d"e', "abc,de"), ('""', ""), ('""""', '"'), ('a""b', "ab")])
def test_stitched_fields(raw, value):
    assert unescape_field(raw) == value
    assert records(f"{raw},1\n") == [[value, "1"]]
    data = f"{raw},1\n".encode()
    block = np.frombuffer(data, np.uint8)
    scan = compile_kernel(Dialect())(block, False, False)
    opens, closes, _, drop = field_masks(scan, Dialect(), 0, len(scan.marks), len(block))
    assert bytes(b for i, b in enumerate(data[opens[0] : closes[0]], int(opens[0])) if i not in drop).decode() == value


def parse(tmp_path, data: bytes, chunk_bytes: int, dialect: Dialect, n_cols: int, scope="attempt", priority="outside") -> tuple[list, int]:
    path = tmp_path / "f.csv"
    path.write_bytes(data)
    rules, reader = Rules(dialect, n_cols, scope, priority), RangeReader(str(path))
    rows, parsed, repairs = [], {}, 0
    for number, lo in enumerate(range(0, len(data), chunk_bytes)):
        chunk = {"lo": lo, "hi": min(lo + chunk_bytes, len(data)), "file_len": len(data), "cursor": None}
        for t, a in enumerate(run_chunk(reader, chunk, rules, lambda a: None), 1):
            rows.append(vars(a) | {"chunk_no": number, "attempt_no": t, "hi": chunk["hi"], "lo": lo})
            parsed[number, t] = [c.to_pylist() for c in a.parsed.columns()] if a.parsed else None

    def repair(chunk, skip):
        nonlocal repairs
        repairs += 1
        a = run_chunk(reader, chunk, rules, lambda a: None)[-1]
        parsed[chunk["chunk_no"], 100] = [c.to_pylist() for c in a.parsed.columns()] if a.parsed else None
        return [vars(a) | {"chunk_no": chunk["chunk_no"], "attempt_no": 100, "hi": chunk["hi"], "lo": chunk["lo"]}]

    for row in rows:
        row["file_len"] = len(data)
    choices = list(walk(rows, repair))
    out = []
    for c in choices:
        assert c["outcome"] == "ok", c
        out += [list(r) for r in zip(*parsed[c["chunk_no"], c["attempt_no"]], strict=True)]
    assert not choices or choices[-1]["end_pos"] == len(data)
    return out, repairs


def test_golden_file(tmp_path):
    data = GOLDEN.encode()
    assert len(data) == 81
    out, repairs = parse(tmp_path, data, 12, Dialect(), 3)
    assert out == records(GOLDEN) and repairs == 0
    rules, reader = Rules(Dialect(), 3), RangeReader(str(tmp_path / "f.csv"))
    tried = run_chunk(reader, {"lo": 36, "hi": 48, "file_len": 81, "cursor": None}, rules, lambda a: None)
    assert [a.outcome for a in tried] == ["rejected", "rejected", "no_record", "ok"]
    assert (tried[1].first_pos, tried[3].first_pos, tried[3].end_pos) == (41, 41, 81)


def field(draw, dialect):
    kind = draw.randrange(4)
    special = [dialect.delimiter, dialect.quote, dialect.terminator, "é", "a", " "]
    if kind == 0 or not dialect.quoting:
        return "".join(draw.choice("ab€") for _ in range(draw.randrange(4)))
    text = "".join(draw.choice(special + ([dialect.escape] if dialect.escape else [])) for _ in range(draw.randrange(12)))
    if dialect.escape:
        text = text.replace(dialect.escape, dialect.escape * 2).replace(dialect.quote, dialect.escape + dialect.quote)
        return f"{dialect.quote}{text}{dialect.quote}"
    return f"{dialect.quote}{text.replace(dialect.quote, dialect.quote * 2)}{dialect.quote}"


@pytest.mark.parametrize("dialect", [Dialect(), Dialect(escape="\\"), Dialect(terminator="\r\n"), Dialect(terminator="\r"), Dialect(quoting=False, delimiter="|")], ids=["double", "escape", "crlf", "cr", "plain"])
def test_any_chunk_size(tmp_path, dialect):
    draw = random.Random(3)
    for _ in range(25):
        n = draw.randrange(1, 4)
        rows = [[field(draw, dialect) for _ in range(n)] for _ in range(draw.randrange(1, 12))]
        text = "".join(dialect.delimiter.join(r) + dialect.terminator for r in rows)
        if draw.random() < 0.3 and rows[-1] != [""]:
            text = text[: -len(dialect.terminator)]
        want = records(text, dialect.delimiter, dialect.terminator, dialect.quote if dialect.quoting else None, dialect.escape)
        want = [[v or None if not dialect.quoting else v for v in r] for r in want]
        for size in (1, 2, 3, 7, 12, 64, 4096):
            scope = draw.choice(["attempt", "prologue", "none"])
            out, _ = parse(tmp_path, text.encode(), size, dialect, n, scope, draw.choice(["outside", "inside"]))
            assert [[v or "" for v in r] for r in out] == [[v or "" for v in r] for r in want], (text, size)


def test_ring_buffer_counters():
    draw, ring, mirror = random.Random(4), RingBuffer(16), b""
    for _ in range(500):
        data = bytes(draw.randrange(256) for _ in range(draw.randrange(20)))
        n = ring.write(data)
        mirror += data[:n]
        assert n == min(len(data), 16 - (len(mirror) - n))
        k = draw.randrange(len(mirror) + 1)
        assert ring.peek(k) == mirror[:k]
        ring.consume(k)
        mirror = mirror[k:]
    ring.grow()
    assert ring.peek() == mirror and ring.size == 32


def test_small_chunks_read_little_behind_them(tmp_path):
    """A chunk of 64 bytes reads its last record, not 16 KiB; one whose record is longer still reads it whole."""
    from spectext.operators.attempt import Rules, run_chunk
    from spectext.sources.dialect import Dialect
    from spectext.sources.ranges import RangeReader

    rows = [f"{i},{'x' * (9000 if i == 150 else 20)},z\n" for i in range(3000)]
    path = tmp_path / "rows.csv"
    path.write_text("".join(rows), newline="")
    reader, size, rules, found = RangeReader(str(path)), path.stat().st_size, Rules(Dialect(), 3), []
    for lo in range(0, size, 64):
        tried = run_chunk(reader, {"lo": lo, "hi": min(size, lo + 64), "file_len": size, "cursor": None}, rules, lambda a: None)
        found += [a for a in tried if a.outcome == "ok"]
    assert sum(a.n_records for a in found) == len(rows)
    assert sorted(a.bytes_read for a in found)[len(found) // 2] <= 64 + 1024
    assert max(a.end_pos - a.first_pos for a in found) > 9000


@pytest.mark.parametrize("dialect", [Dialect(), Dialect(terminator="\r\n"), Dialect(escape="\\"), Dialect(quoting=False), Dialect(max_record_bytes=60)])
def test_neighbours_together_have_the_attempts_of_each_alone(tmp_path, dialect):
    """Small chunks of a run, scanned once for each state, against chunk by chunk: guesses, faults, places and states."""
    draw, path, alone, taken = random.Random(5), tmp_path / "f.csv", 0, 0

    def refuse(state, record):
        if record[0] == "1":
            raise RejectRecord("predicate", "one")
        return [*state, record]

    for case in range(40):
        if case % 2:
            text = "".join(draw.choice(["a1,\"\n", "ab12,\n", 'a\\",\n'][case % 3]) for _ in range(draw.randrange(60, 900)))
        else:
            text = "".join(f'{i},"x\n{i},7,{"y" * draw.randrange(40)}\n3,7,w",z\n' if draw.random() < 0.5 else f"{i},plain,z{',q' * (draw.random() < 0.02)}\n" for i in range(60))
        data = text.replace("\n", dialect.terminator).encode().replace(b"yyyyyyy", b"\xffyyyyyy", case % 7 == 6)
        path.write_bytes(data)
        chunk_bytes, scope, priority = draw.choice([1, 7, 64, 200]), draw.choice(["attempt", "prologue", "none"]), draw.choice(["outside", "inside"])
        fold = draw.choice([Fold(list, step=refuse), Fold(list, step_batch=lambda s, c, n: [*s, n, *(x.to_pylist() for x in c)])])
        rules, reader = Rules(dialect, 3, scope, priority), RangeReader(str(path), 1 << 14)
        chunks = [{"path": str(path), "lo": lo, "hi": min(lo + chunk_bytes, len(data)), "file_len": len(data), "cursor": None} for lo in range(0, len(data), chunk_bytes)]
        judge, sliced = judge_of(fold, None), Judge(fold, None, cloudpickle.dumps)
        shown = lambda tried: [(a.start_state, a.grammar, a.outcome, a.first_pos, a.end_pos, a.n_records, a.err_code, a.err_pos, a.state) for a in tried]
        found = []
        for group in together(iter(chunks)):
            for chunk, tried in run_group(reader, group, rules, judge, sliced):
                found.append((chunk["lo"], shown(tried)))
                alone += len(group) == 1 or tried[-1].outcome != "ok"
                taken += len(group) > 1 and len(tried) == 1 and tried[0].outcome == "ok"
        assert found == [(c["lo"], shown(run_chunk(reader, c, rules, judge))) for c in chunks]
    assert alone and taken > 100


def test_small_neighbours_share_their_scans(tmp_path):
    """A thousand chunks of 64 bytes need some scans of the kernel in all, and so do their repairs."""
    path = tmp_path / "f.csv"
    path.write_text("".join(f'{i},"x\n1,y\n2,z\n3,w"\n' if i % 2 else f"{i},plain\n" for i in range(5000)))
    rules, reader, size = Rules(Dialect(), 2, "none"), RangeReader(str(path)), path.stat().st_size
    kernel, scans = rules.kernel, []
    rules.kernel = lambda *a: scans.append(1) or kernel(*a)
    judge, sliced = judge_of(count_records(), None), Judge(count_records(), None, cloudpickle.dumps)
    chunks = [{"file_id": 0, "path": str(path), "chunk_no": n, "lo": 64 * n, "hi": min(size, 64 * n + 64), "file_len": size, "cursor": None} for n in range(-(-size // 64))]
    rows = [_row(c, number, a) for group in together(iter(chunks)) for c, tried in run_group(reader, group, rules, judge, sliced) for number, a in enumerate(tried, 1)]
    assert len(chunks) > 1000 and len(scans) < 50
    scans.clear()
    mend = Mender(rules, judge, sliced)
    out = list(walk(rows, lambda chunk, skip: [_row(chunk, 100, a) for a in mend(reader, chunk)]))
    assert sum(r["n_records"] for r in out) == 5000 and sum(r["source"] == "repaired" for r in out) > 200 and len(scans) < 50

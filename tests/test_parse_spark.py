from __future__ import annotations

import pytest
from pyspark.sql.types import LongType, StringType, StructField, StructType

from brute import records
from spectext.operators import fold as folds
from spectext.operators import oracle as oracles
from spectext.operators import stitch
from spectext.operators.attempt import Rules
from spectext.operators.fold import Fold, speculative_fold
from spectext.operators.records import boundaries, load_index, read_ragged, read_spectext, records_iter, save_index
from spectext.plans import chunks as planning
from spectext.plans.chunks import ChunkPlan, adaptive_chunk_bytes, parallelism
from spectext.sources.corpus import FAULTS, faults, rendered, widened
from spectext.sources.dialect import Dialect, ParseError, RejectRecord
from spectext.sources.shared import written


def same(a, b):
    return a.exceptAll(b).count() == 0 and b.exceptAll(a).count() == 0


@pytest.mark.parametrize(("name", "size"), [("documents", 4096), ("pages", 512), ("events", 65536), ("conversations", 1 << 20), ("lineitem", 1 << 16)])
@pytest.mark.parametrize("mode", ["two_pass", "optimistic"])
def test_round_trip(spark, sf_dir, name, size, mode):
    table = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    path = rendered(spark, sf_dir, name)
    assert same(read_spectext(spark, path, Dialect(), table.schema, mode=mode, chunk_bytes=size), table)


def test_wide_round_trip(spark, sf_dir):
    table = widened(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    assert len(table.columns) == 66
    assert same(read_spectext(spark, rendered(spark, sf_dir, "embeddings"), Dialect(), table.schema, chunk_bytes=1 << 16), table)


def test_repair_is_exact(spark, sf_dir):
    path = rendered(spark, sf_dir, "documents")
    result = speculative_fold(spark, path, Dialect(), 5, folds.count_records(), chunk_bytes=512, strict_scope="prologue")
    assert result.value == spark.read.parquet(f"{sf_dir}/documents.parquet").count()
    repaired = result.choices.where("source = 'repaired'").count()
    strict = speculative_fold(spark, path, Dialect(), 5, folds.count_records(), chunk_bytes=512)
    assert strict.value == result.value and repaired >= strict.choices.where("source = 'repaired'").count()


def test_order_and_tree(spark, sf_dir):
    path = rendered(spark, sf_dir, "events")
    ids = [r[0] for r in spark.read.parquet(f"{sf_dir}/events.parquet").orderBy("event_id").collect()]
    fold = Fold(list, step=lambda s, r: [*s, int(r[0])], combine=lambda states: [x for s in states for x in s])
    assert speculative_fold(spark, path, Dialect(), 6, fold, chunk_bytes=4096).value == ids
    tree = Fold(lambda: 0, step_batch=lambda s, c, n: s + n, combine=sum, pairwise=lambda a, b: a + b, columns=[])
    out = speculative_fold(spark, path, Dialect(), 6, tree, chunk_bytes=4096)
    n = out.choices.count()
    assert folds.combine_ordered(out.attempts, out.choices, tree, n, 10**9, fan_in=4) == len(ids)


def test_index_positions_and_pruning(spark, sf_dir, tmp_path):
    table = spark.read.parquet(f"{sf_dir}/events.parquet")
    path = rendered(spark, sf_dir, "events")
    result = speculative_fold(spark, path, Dialect(), 6, folds.count_records(), chunk_bytes=8192)
    save_index(result, f"file://{tmp_path}/index")
    index = load_index(spark, f"file://{tmp_path}/index")
    out = read_spectext(spark, path, Dialect(), table.schema, mode="indexed", boundary=index, columns=["event_id"], with_position=True)
    rows = out.orderBy("_row_no").collect()
    assert [r["_row_no"] for r in rows] == list(range(len(rows))) and [r["event_id"] for r in rows] == sorted(r["event_id"] for r in rows)
    assert boundaries(result.choices).count() == index.count()


def test_first_error_and_skips(spark, sf_dir):
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    n = orders.count()
    for name, path, cause, shift, dialect in faults(spark, sf_dir):
        data = bytes(spark.read.format("binaryFile").load(path).first()["content"])
        want = data.index(b"\n" + FAULTS[name][0] + FAULTS[name][1].encode()) + 1 + shift
        with pytest.raises(ParseError) as error:
            speculative_fold(spark, path, dialect, 3, folds.count_records(), chunk_bytes=256)
        assert (error.value.code, error.value.position) == (cause, want), name
        if cause != "unterminated_quote":
            for mode in ("skip_at_stitch", "skip_shadow"):
                out = speculative_fold(spark, path, dialect, 3, folds.count_records(), chunk_bytes=512, on_error=mode)
                assert out.value == n + (name == "bare_lf"), (name, mode, out.value)
                assert cause in {r["cause"] for r in out.rejects.collect()}


def test_oracles(spark, sf_dir):
    import pyarrow as pa

    path = rendered(spark, sf_dir, "documents")
    typed = oracles.typed({0: pa.int64(), 4: pa.int64()})
    n = spark.read.parquet(f"{sf_dir}/documents.parquet").count()
    weak = speculative_fold(spark, path, Dialect(), 5, folds.count_records(), chunk_bytes=512)
    strong = speculative_fold(spark, path, Dialect(), 5, folds.count_records(), chunk_bytes=512, oracle=oracles.all_of(typed, oracles.predicate(lambda r: r[0].isdigit())))
    assert weak.value == strong.value == n
    ok = "outcome = 'ok' and attempt_no = 1"
    assert strong.attempts.where(ok).count() <= weak.attempts.where(ok).count()

    def refuse(state, record):
        if record[0] == "7":
            raise RejectRecord("predicate", "seven")
        return state

    with pytest.raises(ParseError) as error:
        speculative_fold(spark, path, Dialect(), 5, Fold(lambda: 0, step=refuse), chunk_bytes=4096)
    assert error.value.code == "predicate"


def test_degenerate_files(spark, tmp_path):
    schema = StructType([StructField("a", LongType()), StructField("b", StringType())])
    for name, text, want in (("empty", "", []), ("header", "a,b\n", []), ("one", "a,b\n1,x", [(1, "x")]), ("bom", "﻿a,b\n1,x\n2,\n", [(1, "x"), (2, None)]), ("quoted", 'a,b\n1,""\n', [(1, "")])):
        path = tmp_path / f"{name}.csv"
        path.write_text(text)
        got = read_spectext(spark, str(path), Dialect(header=True), schema, chunk_bytes=3)
        assert sorted(map(tuple, got.collect())) == want, name


def test_single_column_and_ragged(spark, tmp_path):
    path = tmp_path / "one.csv"
    text = 'a\n"b\nc"\n\nd""e\n'
    path.write_text(text)
    got = [r[0] or "" for r in records_iter(spark, str(path), Dialect(), 1)]
    assert [[v] for v in got] == records(text)
    ragged = tmp_path / "ragged.csv"
    ragged.write_text('1,2\n3\n4,"5,6",7\n')
    assert [r["fields"] for r in read_ragged(spark, str(ragged), Dialect(), chunk_bytes=4).orderBy("row_no").collect()] == [["1", "2"], ["3"], ["4", "5,6", "7"]]


def test_plan_numbers():
    assert parallelism(100, 256) == 60 and parallelism(1, 8) == 1 and parallelism(1 << 20, 64) == 64 and parallelism(1 << 20, 64, 5) == 5
    assert adaptive_chunk_bytes(100 << 40) == 32 << 20 and adaptive_chunk_bytes(1000) == 1 << 20 and adaptive_chunk_bytes(3 << 40) == 4 << 20
    plan = ChunkPlan.of([(0, "a", 10), (1, "b", 25)], 10)
    assert [(c["path"], c["lo"], c["hi"]) for c in map(plan.chunk, range(4))] == [("a", 0, 10), ("b", 0, 10), ("b", 10, 20), ("b", 20, 25)]


def test_walk_prefers_success_and_skips():
    row = {"hi": 10, "start_state": "known", "outcome": "ok", "attempt_no": 1, "first_pos": 0, "end_pos": 25, "chunk_no": 0}
    skipped = row | {"chunk_no": 1, "hi": 20, "start_state": "outside", "first_pos": 12, "end_pos": 30}
    failed = row | {"chunk_no": 2, "hi": 30, "start_state": "inside", "outcome": "rejected", "first_pos": 25, "end_pos": None}
    good = failed | {"attempt_no": 4, "outcome": "ok", "end_pos": 30}
    never = lambda chunk, skip: pytest.fail("nothing is to be repaired")
    assert [(c["chunk_no"], c["attempt_no"]) for c in stitch.walk([row, skipped, failed, good], never)] == [(0, 1), (2, 4)]
    asked = []

    def repair(chunk, skip):
        asked.append((chunk["chunk_no"], chunk["cursor"], skip))
        return [dict(chunk, outcome="ok", first_pos=chunk["cursor"], end_pos=30, attempt_no=stitch.REPAIR)]

    out = list(stitch.walk([row, skipped, failed | {"first_pos": 27}], repair))
    assert asked == [(2, 25, False)] and [(c["chunk_no"], c["source"]) for c in out] == [(0, "attempt"), (2, "repaired")]


def nested_lines(n):
    """Records of two fields, some quoted with lines in them that look like records, so that guesses succeed wrongly."""
    return [f'{i},"x\n1,y\n2,z\n3,w"' if i % 2 else f"{i},plain" for i in range(n)]


def test_many_repairs_and_faults(spark, tmp_path):
    """Far over two hundred wrong guesses, or faulty chunks, in one file: all are mended in one pass."""
    rows = nested_lines(6000)
    path = tmp_path / "nested.csv"
    path.write_text("\n".join(rows) + "\n")
    out = speculative_fold(spark, str(path), Dialect(), 2, folds.count_records(), chunk_bytes=64, strict_scope="none")
    assert out.value == 6000
    assert out.choices.where("source = 'repaired'").count() > 500
    bad = tmp_path / "bad.csv"
    bad.write_text("".join(f"{i},a\n" if i % 4 else f"{i},a,b\n" for i in range(4000)))
    for mode in ("skip_at_stitch", "skip_shadow"):
        out = speculative_fold(spark, str(bad), Dialect(), 2, folds.count_records(), chunk_bytes=64, on_error=mode)
        assert out.value == 3000, mode
        assert {r["err_pos"] for r in out.rejects.where("cause = 'field_count'").collect()} >= {0} and out.rejects.select("err_pos").distinct().count() == 1000


def test_walks_of_segments_are_the_walk_of_the_file(spark, tmp_path, monkeypatch):
    """A broken file is walked by many tasks, with the choices of one task's walk from its start."""
    rows, one = nested_lines(3000), folds.walked
    for name, text in (("nested", "\n".join(rows) + "\n"), ("open", "\n".join(rows)), ("long", "\n".join(rows[:999] + ['7,"' + "2,z\n" * 9000 + '"'] + rows[999:]) + "\n"), ("wrong", "\n".join(rows[:2001] + ["1,2,3"] + rows[2001:]) + "\n")):
        path = tmp_path / f"{name}.csv"
        path.write_text(text)
        rules, plan = Rules(Dialect(), 2, "none"), planning.planned(spark, str(path), 64)
        attempts = written(folds.attempts_of(plan, rules, folds.sum_int(0), None), "attempts")
        want = [r.asDict() for r in one(attempts, rules, folds.sum_int(0), None).orderBy("chunk_no").collect()]
        monkeypatch.setattr(folds, "SEGMENT", 64)
        monkeypatch.setattr(folds, "walked", lambda *_: pytest.fail("the file is walked by one task"))
        done = folds.resolve(attempts, rules, folds.sum_int(0), None)
        got = [r.asDict() for r in done.choices.orderBy("chunk_no").collect()]
        monkeypatch.undo()
        assert got == [{k: r[k] for k in stitch.NAMES} for r in want] and sum(r["source"] == "repaired" for r in got) > 200, name
        mended = [tuple(r) for r in done.attempts.where("attempt_no = 100").orderBy("chunk_no").select("chunk_no", "state").collect()]
        assert mended == [(r["chunk_no"], r["state"]) for r in want if r["source"] == "repaired"], name


def test_rejections_of_the_user_are_skipped(spark, tmp_path):
    path = tmp_path / "user.csv"
    path.write_text("".join(f"{i},{i % 7}\n" for i in range(2000)))

    def step(state, record):
        if record[1] == "3":
            raise RejectRecord("predicate", "three")
        return state + 1

    def batch(state, cols, n):
        values = cols[0].to_pylist()
        if "3" in values:
            raise RejectRecord("predicate", "three", values.index("3"))
        return state + n

    want = sum(i % 7 != 3 for i in range(2000))
    for fold in (Fold(lambda: 0, step=step, combine=sum), Fold(lambda: 0, step_batch=batch, combine=sum, columns=[1])):
        out = speculative_fold(spark, str(path), Dialect(), 2, fold, chunk_bytes=512, on_error="skip_at_stitch")
        assert out.value == want and out.rejects.where("cause = 'predicate'").count() == 2000 - want


def test_large_states_are_merged_in_a_tree(spark, sf_dir, monkeypatch):
    monkeypatch.setattr(folds, "STATE_BYTES", 100)
    monkeypatch.setattr(planning, "FILES_HERE", 0)  # and the plan is a table
    path = rendered(spark, sf_dir, "events")
    ids = [r[0] for r in spark.read.parquet(f"{sf_dir}/events.parquet").orderBy("event_id").collect()]
    fold = Fold(list, step=lambda s, r: [*s, int(r[0])], combine=lambda states: [x for s in states for x in s], pairwise=lambda a, b: a + b)
    assert speculative_fold(spark, path, Dialect(), 6, fold, chunk_bytes=1024).value == ids


def test_phantoms_alone_need_no_walk(spark, tmp_path):
    """Successes in chunks that one long record covers are left out by the chain."""
    rows = [f'{i},"' + "\n".join(f"{j},y" for j in range(300)) + '"' for i in range(20)]
    path = tmp_path / "long.csv"
    path.write_text("\n".join(rows) + "\n")
    out = speculative_fold(spark, str(path), Dialect(), 2, folds.count_records(), chunk_bytes=256)
    assert out.value == 20 and out.attempts.where("outcome = 'ok'").count() > 100
    linked = stitch.chain(out.attempts.drop("state"))
    assert stitch.broken_files(linked).count() == 0 or out.choices.count() == 20

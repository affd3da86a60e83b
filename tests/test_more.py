from __future__ import annotations

import json

import pytest
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from spectext.functions import surface
from spectext.functions.utf8 import Utf8Check, first_bad_byte
from spectext.operators import baselines, extend
from spectext.operators import fold as folds
from spectext.operators.fold import speculative_fold
from spectext.plans import chunks as planning
from spectext.plans import measure, queries_more
from spectext.sources import ranges
from spectext.sources.corpus import SYNTHETIC, log_uniform_sample, rendered, synthetic, write_text
from spectext.sources.datasource import register
from spectext.sources.dialect import Dialect, RejectRecord
from spectext.sources.ranges import MmapReader, PrefetchReader, RangeReader
from spectext.sources.sniff import sniff_dialect, sniff_schema
from spectext.streaming.tail import tail, whole_records


def test_baselines_count(spark, sf_dir):
    path, n = rendered(spark, sf_dir, "documents"), spark.read.parquet(f"{sf_dir}/documents.parquet").count()
    one = lambda df: df.first()["n_records"]
    assert one(baselines.sequential(spark, path, Dialect())) == n
    assert one(baselines.all_states(spark, path, Dialect(), 4096)) == n
    assert one(baselines.quote_pattern_two_pass(spark, path, Dialect(), 4096)) == n
    assert one(baselines.dense_mask(spark, path, Dialect(), False, 4096)) == n
    assert baselines.newline_count(spark, path) > n
    with pytest.raises(RejectRecord):
        baselines.dense_mask(spark, path, Dialect(), n_cols=40)


def test_all_states_with_escapes(spark, tmp_path, monkeypatch):
    """Escape bytes and quotes at every chunk edge, several levels of composition, no last line break."""
    monkeypatch.setattr(baselines, "FAN_IN", 3)
    path = tmp_path / "e.csv"
    text = "".join(f'{i},"a\\"\n{chr(92) * (2 * (i % 4))}",z\n' for i in range(40)) + '40,"b",z'
    path.write_text(text)
    for size in (1, 2, 5, 64, 1 << 20):
        assert baselines.all_states(spark, str(path), Dialect(escape="\\"), size).first()["n_records"] == 41
    path.write_text("a,b\n" * 7)
    assert baselines.all_states(spark, str(path), Dialect(quoting=False), 5).first()["n_records"] == 7


@pytest.mark.parametrize("kind", sorted(SYNTHETIC))
def test_synthetic_kinds(spark, tmp_path, kind):
    data, rows = synthetic(kind, 60_000, 1)
    path = tmp_path / "s.csv"
    path.write_bytes(data)
    out = speculative_fold(spark, str(path), Dialect(), SYNTHETIC[kind][0], folds.Fold(list, step=lambda s, r: [*s, [v or "" for v in r]], combine=lambda s: [x for y in s for x in y]), chunk_bytes=8192)
    assert out.value == rows
    assert measure.work_amplification(out.attempts).first()["ratio"] < 12


def test_readers(tmp_path):
    data = bytes(range(256)) * 4000
    path = tmp_path / "r"
    path.write_bytes(data)
    assert bytes(RangeReader(str(path), 16).read(100, 5000)) == data[100:5000]
    assert bytes(MmapReader(str(path), prefault=True).read(7, 99)) == data[7:99]
    assert b"".join(PrefetchReader(str(path), 1000).blocks(3, len(data))) == data[3:]


def test_ways_to_read_a_store(tmp_path, monkeypatch):
    """The mappings map, and every way reads by itself, where a path isn't a local one."""
    data = bytes(range(256)) * 4000
    path = tmp_path / "r"
    path.write_bytes(data)
    mapped, plain = [], ranges.mmap.mmap
    for uri, local in ((f"file://{path}", None), (str(path), str(path))):
        monkeypatch.setattr(ranges, "local_path", lambda _, local=local: local)
        monkeypatch.setattr(ranges.mmap, "mmap", lambda *a, **k: mapped.append(k.get("flags")) or plain(*a, **k))
        readers = queries_more.way_readers(uri)
        for lo, hi in ((0, 65536), (70_001, 200_003), (len(data) - 9, len(data)), (5, 5)):
            found = queries_more.each_way(readers, uri, lo, hi)
            assert sorted(found) == ["mmap", "prefault", "prefetch", "read", "ring"] and set(found.values()) == {data[lo:hi]}
        assert len(set(mapped)) == 2
        mapped.clear()


def test_reading_rates_and_index_costs(spark, sf_dir):
    rates = measure.reading_rates(spark, rendered(spark, sf_dir, "orders"), chunk_bytes=1 << 16)
    assert list(rates) == ["read", "mmap", "prefault", "prefetch"] and all(r > 0 for r in rates.values())
    costs = measure.index_costs((1, 64), 20)
    assert all(set(c) == {"loop", "unrolled", "whole"} and min(c.values()) > 0 for c in costs.values())


def test_utf8():
    assert first_bad_byte("é€".encode()) is None and first_bad_byte(b"a\xffb") == 1 and first_bad_byte("é".encode()[:1]) == 0
    check = Utf8Check()
    assert check.feed("é".encode()[:1]) and check.feed("é".encode()[1:], True)
    assert not Utf8Check().feed(b"\xff")


def test_sniffing():
    for dialect in (Dialect(), Dialect(delimiter=";"), Dialect(delimiter="\t", terminator="\r\n"), Dialect(delimiter="|")):
        text = "".join(dialect.delimiter.join([str(i), '"a, b; c| d"', "2.5", "2024-01-02 03:04:05"]) + dialect.terminator for i in range(50))
        found = sniff_dialect(text.encode())
        assert (found.dialect.delimiter, found.dialect.terminator, found.n_cols, found.guessed) == (dialect.delimiter, dialect.terminator, 4, True)
        assert [f.dataType.simpleString() for f in sniff_schema(text.encode(), found.dialect)] == ["bigint", "string", "double", "timestamp_ntz"]
    assert not sniff_dialect(b"one\ntwo\n").guessed


def test_other_formats(spark, tmp_path):
    rows = [{"i": i, "t": "x" * (i % 50)} for i in range(400)]
    path = tmp_path / "l.jsonl"
    path.write_text("".join(json.dumps(r) + "\n" for r in rows))
    for size in (7, 100, 1 << 20):
        assert [json.loads(r["line"]) for r in extend.fold_jsonl(spark, str(path), size).orderBy("start_pos").collect()] == rows
    log = tmp_path / "l.log"
    entries = [f"2024-01-{i % 28 + 1:02d} entry {i}" + "".join(f"\n  at {j}" for j in range(i % 5)) for i in range(200)]
    log.write_text("\n".join(entries) + "\n")
    for size in (11, 300, 1 << 20):
        assert [r["record"] for r in extend.fold_multiline(spark, str(log), r"\d{4}-\d\d-\d\d ", size).orderBy("start_pos").collect()] == entries
    # Lines before the first match belong to none; one record covers many chunks; no last line break; a pattern of two lines.
    log.write_text("preamble\n" + "2024-01-01 a\n" + "  at\n" * 2000 + "2024-01-02 b\n\n2024-01-03 c")
    whole = ["2024-01-01 a\n" + "  at\n" * 1999 + "  at", "2024-01-02 b\n", "2024-01-03 c"]
    for size in (97, 1 << 20):
        assert [r["record"] for r in extend.fold_multiline(spark, str(log), r"^\d{4}-\d\d-\d\d ", size).orderBy("start_pos").collect()] == whole
    for size in (97, 10_000, 1 << 20):
        assert extend.fold_multiline(spark, str(log), r"2024.*\n(  at|2024)", size).count() == 1
    log.write_text("")
    assert extend.fold_multiline(spark, str(log), "x").isEmpty() and extend.fold_jsonl(spark, str(log)).isEmpty()
    lines = spark.createDataFrame([(i, v) for i, v in enumerate("\n".join(entries).split("\n"))], "n long, value string")
    assert [r["record"] for r in extend.sessionised_lines(spark, lines, r"^\d{4}-").orderBy("record_no").collect()] == entries


def test_stream_tail_and_source(spark, sf_dir, tmp_path):
    register(spark)
    schema = StructType.fromDDL("event_id long, props string")
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select("event_id", "props").orderBy("event_id")
    folder = write_text(events, f"file://{tmp_path}/whole", Dialect(), quote_columns=["props"], order_by=["event_id"], single_file=True)
    data = spark.read.format("binaryFile").load(folder).first()["content"]
    (tmp_path / "grow").mkdir()
    out, n = [], events.count()
    for end in (len(data) // 3, 2 * len(data) // 3, len(data)):  # cut in the middle of records
        (tmp_path / "grow" / "a.csv").write_bytes(data[:end])
        stream = tail(spark, f"file://{tmp_path}/grow", Dialect(), schema)
        stream.writeStream.foreachBatch(lambda df, i: out.extend(r["event_id"] for r in df.collect())).option("checkpointLocation", f"file://{tmp_path}/check").trigger(availableNow=True).start().awaitTermination()
    assert len(out) == n and sorted(out) == [r[0] for r in events.select("event_id").collect()]
    guessed = spark.read.format("spectext").load(folder)
    assert guessed.count() == n and guessed.dtypes[0][1] == "bigint"


def test_sql_functions(spark):
    surface.register(spark)
    row = spark.sql('''SELECT unescape_field('"a ""b"""') AS v, split_record('1,"x,y",z') AS r, unescape_field(NULL) AS n''').first()
    assert (row["v"], row["r"], row["n"]) == ('a "b"', ["1", "x,y", "z"], None)
    assert [tuple(r["fields"]) for r in spark.sql("SELECT * FROM split_text('1,a\n2,b', 2)").collect()] == [("1", "a"), ("2", "b")]


def test_log_uniform_sample(spark):
    files = spark.createDataFrame([(i, f"f{i}", 10 ** (i % 7 + 3)) for i in range(700)], "file_id int, path string, file_len long")
    out = log_uniform_sample(files, 10**4, 10**9, 50, 1)
    assert out.where(F.col("file_len") >= 10**9).count() == 100 and out.count() == 150
    sizes = {r[0]: r[1] for r in out.where(F.col("file_len") < 10**9).groupBy("file_len").count().collect()}
    assert max(sizes.values()) - min(sizes.values()) <= 1


def test_measures(spark, sf_dir):
    out = speculative_fold(spark, rendered(spark, sf_dir, "events"), Dialect(), 6, folds.count_records(), chunk_bytes=4096)
    rates = measure.pass_rates(out.attempts).first()
    assert rates["chunks"] == rates["first_pass"] + rates["second_pass"] == rates["strict"]
    assert measure.repairs(out.choices).first()["repaired"] == 0
    assert measure.throughput(10**9, 2.0) == 0.5 and measure.timed(lambda: None, 1, 3) >= 0
    frame = spark.createDataFrame([(1000, 1.0, 3.0), (5000, 1.0, 5.0), (20000, 2.0, 4.0)], "file_len long, ours double, baseline double")
    assert {r["log10_size"]: r["speedup"] for r in measure.speedup_by_size(frame).collect()} == {3: 3.0, 4: 2.0}
    assert planning.tasks_for(10, 10 << 20, 8) == 3 and planning.tasks_for(1, 1 << 40, 8) == 1


def test_carried_records(spark, tmp_path):
    """Fragments come in two runs; what is unfinished after the first is state, and is finished by the second."""
    text = '1,"a\nb"\n2,c\n3,"d\n\ne"\n'
    key = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(key)
    spark.conf.set(key, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    out: list[str] = []
    try:
        for k, (a, b) in enumerate(((0, 5), (5, len(text)))):
            spark.createDataFrame([("f", k, text[a:b])], "file string, n long, fragment string").coalesce(1).write.mode("append").parquet(f"file://{tmp_path}/in")
            stream = whole_records(spark.readStream.schema("file string, n long, fragment string").parquet(f"file://{tmp_path}/in"))
            stream.writeStream.foreachBatch(lambda df, i: out.extend(r["record"] for r in df.collect())).option("checkpointLocation", f"file://{tmp_path}/c").trigger(availableNow=True).start().awaitTermination()
    finally:
        spark.conf.set(key, before)
    assert out == ['1,"a\nb"', "2,c", '3,"d\n\ne"']


def test_parallelism_over_a_table(spark, sf_dir, tmp_path):
    """The planner's numbers for documents that Spark reads, an empty and a null text among them."""
    from spectext.plans.registry import queries

    df = spark.createDataFrame([(1, ""), (2, None), (3, "x" * 64 * 100), (4, "x" * 65)], "doc_id long, text string")
    df.write.parquet(f"file://{tmp_path}/documents.parquet")
    got = {(r["doc_id"], r["k"], r["h"]): r["t"] for r in queries()["parallelism_cap"](spark, f"file://{tmp_path}").collect()}
    assert len(got) == 36 and got[1, 0, 256] == got[2, 0, 1] == 1 and got[3, 100, 256] == 60 and got[3, 100, 8] == 8 and got[4, 2, 256] == 2


def test_records_beyond_the_default_bound(spark, tmp_path):
    """A source whose texts are over 16 MiB together is one record, and is read whole."""
    from spectext.plans.registry import queries

    rows = spark.range(18).select(F.col("id").alias("doc_id"), F.concat(F.repeat(F.lit('a "b"\n'), 166_667), F.lit("é")).alias("text"), F.when(F.col("id") < 17, "large").otherwise("small").alias("source"))
    rows.write.parquet(f"file://{tmp_path}/documents.parquet")
    got = {r["source"]: (r["n_bytes"], r["docs"]) for r in queries()["huge_records"](spark, f"file://{tmp_path}").collect()}
    assert got == {"large": (17 * (6 * 166_667 + 2), 17), "small": (6 * 166_667 + 2, 1)}

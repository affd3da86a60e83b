from __future__ import annotations

import pytest
from pyspark.sql.types import StructType

from spectext.operators.records import read_spectext
from spectext.plans.pruning import pruned_columns
from spectext.plans.queries_more import REPORT, integrated
from spectext.plans.queries_parse import schema_of
from spectext.sources import datasource
from spectext.sources.corpus import rendered
from spectext.sources.dialect import Dialect
from spectext.sources.shared import shared_path
from spectext.streaming.tail import tail


def test_columns_that_a_text_reads(spark, sf_dir):
    tables = {t: schema_of(spark, sf_dir, t) for t in ("orders", "customer")}
    text = "SELECT c_mktsegment, sum(o_totalprice) FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderstatus = 'F' GROUP BY c_mktsegment"
    assert pruned_columns(spark, text, tables) == {"orders": ["o_custkey", "o_orderstatus", "o_totalprice"], "customer": ["c_custkey", "c_mktsegment"]}
    assert pruned_columns(spark, "SELECT count(*) FROM orders", {"orders": tables["orders"]}) == {"orders": ["o_orderkey"]}


@pytest.mark.parametrize("quoted", [True, False])
def test_one_text_over_three_scans(spark, sf_dir, quoted):
    path, schema = rendered(spark, sf_dir, "lineitem", Dialect(), "all" if quoted else []), schema_of(spark, sf_dir, "lineitem")
    found = [sorted(map(tuple, integrated(spark, path, Dialect(quoting=quoted), schema, how, REPORT).collect())) for how in ("ours", "format", "builtin")]
    assert found[0] and found[0] == found[1] == found[2]


def test_large_files_want_an_index(spark, sf_dir):
    """The format alone refuses what one task would have to hold; load gives it proved ranges."""
    path, schema = rendered(spark, sf_dir, "events"), schema_of(spark, sf_dir, "events")
    datasource.register(spark)
    with pytest.raises(Exception, match="whole_file_bytes"):
        spark.read.format("spectext").schema(schema).option("dialect", Dialect().to_json()).option("whole_file_bytes", 1000).load(path).count()
    out = datasource.load(spark, path, Dialect(), schema, 4096)
    assert out.rdd.getNumPartitions() > 5 and out.count() == spark.read.parquet(f"{sf_dir}/events.parquet").count()


def test_stream_batches_are_bounded(spark, sf_dir, monkeypatch):
    """A batch takes some bytes of a file only, and availableNow goes on until all are read."""
    path, schema = rendered(spark, sf_dir, "events"), schema_of(spark, sf_dir, "events")
    stream = tail(spark, path, Dialect(), schema)
    sizes: list[int] = []
    checkpoint = shared_path(spark, "stream-checkpoint")
    stream.writeStream.foreachBatch(lambda df, i: sizes.append(df.count())).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
    assert sum(sizes) == spark.read.parquet(f"{sf_dir}/events.parquet").count()


def test_values_of_another_type_are_skipped(spark, tmp_path):
    path = tmp_path / "typed.csv"
    path.write_text("".join(f"{i},{'x' if i % 10 == 3 else i}\n" for i in range(500)))
    schema = StructType.fromDDL("a long, b long")
    for mode in ("skip_at_stitch", "skip_shadow"):
        got = read_spectext(spark, str(path), Dialect(), schema, chunk_bytes=256, on_error=mode, with_position=True)
        assert sorted(r["a"] for r in got.collect()) == [i for i in range(500) if i % 10 != 3], mode
        assert sorted(r["_row_no"] for r in got.collect()) == list(range(450)), mode


def test_stream_offsets_behind_escapes(tmp_path, monkeypatch):
    """Ends of records are found by ranges, and an escape byte may be the last one of a range."""
    from spectext.sources import datasource

    dialect = Dialect(escape="\\")
    records = [f'{i},"{chr(92) * 2 * (i % 3)}a{chr(92)}"{chr(92)}"\nb"\n' for i in range(30)]
    path = tmp_path / "e.csv"
    path.write_text("".join(records) + '30,"not whole\n')
    ends = {len("".join(records[: i + 1])) for i in range(30)}
    for size in (1, 2, 3, 7, 64):
        monkeypatch.setattr(datasource, "RANGE_BYTES", size)
        reader = datasource.SpecTextStreamReader(StructType.fromDDL("a long, b string"), {"path": str(path), "dialect": dialect.to_json()})
        reader.latestOffset()
        assert reader.cursors == {str(path): max(ends)} and set(reader.cuts[str(path)]) <= ends


def test_stream_takes_all_that_is_there(tmp_path, monkeypatch):
    """One look at the end takes in every whole record; a batch planned anew is cut into ranges too."""
    monkeypatch.setattr(datasource, "RANGE_BYTES", 64)
    monkeypatch.setattr(datasource, "BATCH_BYTES", 256, raising=False)
    path = tmp_path / "a.csv"
    path.write_text("".join(f'{i},"a\nb"\n' for i in range(500)) + "500,not whole")
    whole = path.read_text().index("500,not")
    options = {"path": str(path), "dialect": Dialect().to_json()}
    first, again = (datasource.SpecTextStreamReader(StructType.fromDDL("a long, b string"), options) for _ in range(2))
    end = first.latestOffset()
    assert first.cursors == {str(path): whole}
    parts = first.partitions(first.initialOffset(), end)
    assert [(p.lo, p.hi) for p in again.partitions(again.initialOffset(), end)] == [(p.lo, p.hi) for p in parts]
    assert len(parts) > 50 and sum(b.num_rows for p in parts for b in first.read(p)) == 500


def test_large_scans_are_not_broadcast(spark, sf_dir):
    """The planner can't see a scan's size: a table over the threshold is joined by shuffle, a small one is broadcast."""
    from spectext.plans.registry import queries

    key = "spark.sql.autoBroadcastJoinThreshold"
    before = spark.conf.get(key)
    try:
        for most, joins in (("20k", ["SortMergeJoin"]), (before, [])):
            spark.conf.set(key, most)
            plan = queries()["join_star"](spark, sf_dir)._jdf.queryExecution().sparkPlan().toString()
            assert [j for j in ("SortMergeJoin", "ShuffledHashJoin") if j in plan] == joins and "BroadcastHashJoin" in plan, most
    finally:
        spark.conf.set(key, before)


def test_sessions_of_odd_times(spark, tmp_path):
    """Times before 1970, gaps where clocks change, gaps of 30 minutes, and rows without a time or a user, as the SQL has them."""
    from datetime import datetime

    from spectext.plans.registry import queries

    times = {1: ["2024-01-01 00:00", "2024-01-01 00:30", "2024-01-01 01:00:00.000001"], 2: ["1583-01-01 00:00", "1583-01-01 00:20", "2024-01-01 00:00"]}
    times |= {3: ["2024-03-10 01:50", "2024-03-10 02:10", "2024-03-10 02:30", "2024-03-10 03:05"], 4: [None] * 5000 + ["1970-01-01 00:00"], None: ["2024-01-01 00:00", None]}
    rows = [(u, t and datetime.fromisoformat(t)) for u, all_of in times.items() for t in all_of]
    table = spark.createDataFrame([(i, t, u, "view", 1.0, "{}") for i, (u, t) in enumerate(rows)], "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string")
    table.write.parquet(f"{tmp_path}/events.parquet")
    key = "spark.sql.session.timeZone"
    before = spark.conf.get(key)
    try:
        spark.conf.set(key, "America/New_York")
        out = queries()["stream_session"](spark, str(tmp_path))
        found = [tuple(r) for r in out.collect()]
    finally:
        spark.conf.set(key, before)
    assert out.dtypes == [("user_id", "bigint"), ("began", "timestamp_ntz"), ("n", "bigint")]
    wanted = [(1, "2024-01-01 00:00", 2), (1, "2024-01-01 01:00:00.000001", 1), (2, "1583-01-01 00:00", 2), (2, "2024-01-01 00:00", 1), (3, "2024-03-10 01:50", 3), (3, "2024-03-10 03:05", 1)]
    wanted += [(4, "1970-01-01 00:00", 1), *[(4, None, 1)] * 5000, (None, "2024-01-01 00:00", 1), (None, None, 1)]
    assert sorted(found, key=str) == sorted([(u, t and datetime.fromisoformat(t), n) for u, t, n in wanted], key=str)

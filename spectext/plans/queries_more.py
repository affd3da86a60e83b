"""Registered queries: measures with exact truth, integration, repairs, faults by key, widths, files, ways to read."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from spectext.operators import baselines
from spectext.operators import fold as folds
from spectext.operators.fold import Fold, speculative_fold
from spectext.operators.records import read_spectext
from spectext.plans import chunks as planning
from spectext.plans import measure
from spectext.plans.pruning import pruned_columns
from spectext.plans.queries_parse import edges_sql, folded, one_row, query, schema_of, spans_sql, width_of
from spectext.sources.corpus import SYNTHETIC, rendered, synthetic
from spectext.sources.datasource import load
from spectext.sources.dialect import Dialect
from spectext.sources.ranges import MmapReader, PrefetchReader, RangeReader, RingBuffer, through_ring
from spectext.sources.shared import shared_path

# Measures over the attempts that the stitch chose. Their truth is the state at each chunk's first byte: the parity of the
# quotes in front of it. Rendered events are ASCII, so that SQL can count them by place.

EVENT = "CAST(event_id AS VARCHAR) || ',' || CAST(ts AS VARCHAR) || ',' || CAST(user_id AS VARCHAR) || ',' || event_type || ',' || CAST(value AS VARCHAR) || ',\"' || replace(props, '\"', '\"\"') || '\"' || chr(10)"


def states_sql(table: str, size: int) -> str:
    """owned: chunk_no and inside (NULL where a record begins at the edge) of the chunks in which a record begins."""
    if table == "conversations":  # no quotes of its own: an edge is in quotes between its field's two
        return edges_sql(size) + f", owned AS (SELECT DISTINCT start // {size} AS chunk_no, inside FROM p LEFT JOIN b ON start // {size} = chunk_no)"
    before = f"left(t, CAST(c.chunk_no * {size} - start AS BIGINT))"
    return (
        f"WITH r AS (SELECT event_id, {EVENT} AS t FROM events), s AS (SELECT t, CAST(sum(strlen(t)) OVER (ORDER BY event_id) AS BIGINT) AS stop FROM r), p AS (SELECT t, stop - strlen(t) AS start, stop FROM s), "
        f"c AS (SELECT DISTINCT start // {size} AS chunk_no FROM p), owned AS (SELECT c.chunk_no, (length({before}) - length(replace({before}, '\"', ''))) % 2 = 1 AS inside FROM c LEFT JOIN p ON start < c.chunk_no * {size} AND stop > c.chunk_no * {size})"
    )


def _rates(table: str, size: int) -> None:
    sql = states_sql(table, size) + " SELECT count(*) AS chunks, count(*) FILTER (WHERE chunk_no = 0 OR NOT coalesce(inside, false)) AS first_pass, count(*) FILTER (WHERE chunk_no > 0 AND inside) AS second_pass, 0 AS later, 0 AS repaired, coalesce(bool_and(chunk_no = 0 OR NOT coalesce(inside, false)), true) AS all_first FROM owned"

    @query(f"measure_choices_{table}_{size}", sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Of the chunks that own records: at which attempt the right one came, and repairs."""
        out = folded(spark, sf_dir, table, folds.count_records(), size)
        return measure.choice_rates(out.choices)


for _table, _size in (("conversations", 4096), ("conversations", 65536), ("events", 4096), ("events", 65536), ("events", 1 << 20)):
    _rates(_table, _size)


# Repairs and faults.


@query("repair_many", "SELECT count(*) AS n, CAST(sum(o_custkey) AS BIGINT) AS total, true AS over_two_hundred FROM orders")
def _repaired(spark, sf_dir):
    """Fields whose lines look like records, tiny chunks and no strict grammar: hundreds of successes are wrong, and mended in one pass."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    text = F.when(F.col("o_orderkey") % 2 == 0, F.lit("plain")).otherwise(F.lit('"x\n1,7,z\n2,7,z\n3,7,w"'))
    path = shared_path(spark, "nested-lines")
    orders.orderBy("o_orderkey").select(F.concat_ws(",", F.col("o_orderkey").cast("string"), F.col("o_custkey").cast("string"), text).alias("value")).coalesce(1).write.text(path)
    out = speculative_fold(spark, path, Dialect(), 3, folds.sum_int(1), chunk_bytes=64, strict_scope="none")
    kept = out.choices.agg(F.sum("n_records").alias("n"), (F.count_if(F.col("source") == "repaired") > 200).alias("over_two_hundred"))
    return kept.select("n", F.lit(out.value).cast("long").alias("total"), "over_two_hundred")


@query("field_count_faults", "SELECT o_orderkey, o_custkey FROM orders WHERE o_orderkey % 89 <> 0")
def _width_faults(spark, sf_dir):
    """A field is missing, or one too many, in some records of every chunk; the others are read."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey")
    key, other = F.col("o_orderkey").cast("string"), F.col("o_custkey").cast("string")
    value = F.when(F.col("o_orderkey") % 89 != 0, F.concat_ws(",", key, other)).when(F.col("o_orderkey") % 178 == 0, key).otherwise(F.concat_ws(",", key, other, F.lit("x")))
    path = shared_path(spark, "width-faults")
    orders.orderBy("o_orderkey").select(value.alias("value")).coalesce(1).write.text(path)
    return read_spectext(spark, path, Dialect(), orders.schema, chunk_bytes=4096, on_error="skip_at_stitch")


@query("utf8_faults", "SELECT doc_id, strlen(text) AS n_bytes FROM documents WHERE doc_id % 97 <> 0")
def _utf8_faults(spark, sf_dir):
    """Bytes that aren't UTF-8 in some documents; the others are read."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    spoilt = F.when(F.col("doc_id") % 97 == 0, F.unhex(F.lit("C328")).cast("string")).otherwise("")
    line = F.concat(F.col("doc_id").cast("string"), F.lit(',"'), F.replace("text", F.lit('"'), F.lit('""')), spoilt, F.lit('"'))
    path = shared_path(spark, "utf8-faults")
    docs.orderBy("doc_id").select(line.alias("value")).coalesce(1).write.text(path)
    out = read_spectext(spark, path, Dialect(), docs.schema, chunk_bytes=65536, on_error="skip_at_stitch")
    return out.select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"))


# Integration: one SQL text over a view of the parsed file, over the format's scan, and over the built-in scan.

REPORT = (
    "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents, min(l_quantity) AS least, max(l_discount) AS most "
    "FROM lineitem WHERE l_quantity < 40 GROUP BY l_returnflag, l_linestatus"
)


def integrated(spark: SparkSession, path: str, dialect: Dialect, schema: StructType, how: str, text: str = REPORT) -> DataFrame:
    """The report with the scan of the given kind behind its view: ours, format or builtin."""
    if how == "ours":
        columns = pruned_columns(spark, text, {"lineitem": schema})["lineitem"]
        view = read_spectext(spark, path, dialect, schema, columns=columns)
    elif how == "format":
        view = load(spark, path, dialect, schema)
    else:
        view = baselines.spark_multiline(spark, path, dialect, schema) if dialect.quoting else baselines.spark_lines(spark, path, dialect, schema)
    view.createOrReplaceTempView("lineitem")
    return spark.sql(text)


def _integration(mode: str, how: str) -> None:
    @query(f"integration_{mode}" + ("" if how == "ours" else f"_{how}"), REPORT)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        quoted = mode == "quoted"
        path = rendered(spark, sf_dir, "lineitem", Dialect(), "all" if quoted else [])
        return integrated(spark, path, Dialect(quoting=quoted), schema_of(spark, sf_dir, "lineitem"), how)


for _mode in ("quoted", "unquoted"):
    for _how in ("ours", "format", "builtin"):
        _integration(_mode, _how)


# Files: many in a folder, very wide ones, compressed ones, and ways to read.


@query("count_many_files", "SELECT count(*) AS n, true AS many FROM orders")
def _many(spark, sf_dir):
    path = rendered(spark, sf_dir, "orders", single_file=False)
    out = speculative_fold(spark, path, Dialect(), 6, folds.count_records(), chunk_bytes=4096)
    return one_row(spark, "n long, many boolean", out.value, planning.list_files(spark, path).count() > 1)


@query("limit_by_index", "SELECT event_id, user_id FROM events ORDER BY event_id LIMIT 1500")
def _limited(spark, sf_dir):
    """The first records of a file by its boundary index: ranges behind them aren't read."""
    from spectext.operators.records import boundaries

    out = folded(spark, sf_dir, "events", folds.count_records(), 8192)
    index = boundaries(out.choices).where("first_row < 1500")
    rows = read_spectext(spark, rendered(spark, sf_dir, "events"), Dialect(), schema_of(spark, sf_dir, "events"), mode="indexed", boundary=index, columns=["event_id", "user_id"], with_position=True)
    return rows.where("_row_no < 1500").select("event_id", "user_id")


WIDTH = 64_000


@query("wide_columns", f"SELECT r_regionkey AS first, r_regionkey + {WIDTH - 1} AS last, CAST({WIDTH} * r_regionkey + {WIDTH * (WIDTH - 1) // 2} AS BIGINT) AS total FROM region")
def _wide(spark, sf_dir):
    """Records of 64,000 fields, each far longer than its chunk."""
    path = shared_path(spark, "wide")
    region = spark.read.parquet(f"{sf_dir}/region.parquet")
    region.orderBy("r_regionkey").select(F.array_join(F.transform(F.sequence(F.lit(0), F.lit(WIDTH - 1)), lambda i: (i + F.col("r_regionkey")).cast("string")), ",").alias("value")).coalesce(1).write.text(path)

    def step(state, record):
        values = [int(v) for v in record]
        return [*state, (values[0], values[-1], sum(values))]

    rows = speculative_fold(spark, path, Dialect(), WIDTH, Fold(list, step=step, combine=lambda s: [x for y in s for x in y]), chunk_bytes=1 << 16).value
    return spark.createDataFrame(rows, "first int, last int, total long")


def way_readers(path: str) -> dict[str, RangeReader | MmapReader]:
    """A task's readers of one file; those of "ring" and "prefetch" are only their sources."""
    return {"read": RangeReader(path, 1 << 16), "ring": RangeReader(path, 1 << 12), "mmap": MmapReader(path), "prefault": MmapReader(path, True)}


def each_way(readers: dict[str, RangeReader | MmapReader], path: str, lo: int, hi: int) -> dict[str, bytes]:
    """A chunk's bytes by way; each reads the file by itself."""
    found = {way: bytes(readers[way].read(lo, hi)) for way in ("read", "mmap", "prefault")}
    found["ring"] = b"".join(through_ring(readers["ring"], lo, hi, RingBuffer(1 << 12), 3000, 1000))
    found["prefetch"] = b"".join(PrefetchReader(path, 1 << 13).blocks(lo, hi))
    return found


@query("io_paths", spans_sql("documents") + ", t AS (SELECT max(stop) AS n_bytes FROM p), q AS (SELECT CAST(sum(strlen(text) - strlen(replace(text, '\"', ''))) * 2 + 2 * count(*) AS BIGINT) AS n_quotes FROM documents) SELECT way, n_bytes, n_quotes FROM t, q, (VALUES ('mmap'), ('prefault'), ('prefetch'), ('read'), ('ring')) w(way)")
def _ways(spark, sf_dir):
    """Every chunk's bytes by reads into one buffer, by a mapping, touched ahead or not, by a thread ahead, and through a ring.

    Each way reads the file by itself; of a store that can't be mapped, the mappings' ranges are copied to local disk first.
    """
    plan = planning.planned(spark, rendered(spark, sf_dir, "documents"), 1 << 16)

    def run(batches: Iterator[pa.RecordBatch], known=plan.known) -> Iterator[pa.RecordBatch]:
        path, readers = None, {}
        for batch in batches:
            for row in batch.to_pylist():
                c = known.chunk(row["id"]) if known else row
                if path != c["path"]:
                    for reader in readers.values():
                        reader.close()
                    path, readers = c["path"], way_readers(c["path"])
                found = each_way(readers, path, c["lo"], c["hi"])
                yield pa.RecordBatch.from_pydict({"way": list(found), "n_bytes": [len(d) for d in found.values()], "n_quotes": [d.count(b'"') for d in found.values()]})

    return plan.rows.mapInArrow(run, "way string, n_bytes long, n_quotes long").groupBy("way").agg(F.sum("n_bytes").alias("n_bytes"), F.sum("n_quotes").alias("n_quotes"))


@query("synthetic_phases")
def _synthetic(spark, sf_dir):
    """The eight synthetic kinds: every field is read, and the time a byte goes to boundaries, fields and the step."""
    out = None
    for kind in SYNTHETIC:
        data, rows = synthetic(kind, 1 << 20)
        path = shared_path(spark, f"synthetic-{kind}")
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(f"{path}/{kind}.csv")
        stream = target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).create(target)
        stream.write(bytearray(data))
        stream.close()
        fold = Fold(lambda: 0, step_batch=lambda s, cols, n: s + n, combine=sum, pairwise=lambda a, b: a + b)
        found = speculative_fold(spark, path, Dialect(), SYNTHETIC[kind][0], fold, chunk_bytes=1 << 18)
        row = measure.phases(found.attempts).select(F.lit(kind).alias("kind"), F.lit(found.value).cast("long").alias("n_records"), F.lit(len(rows)).cast("long").alias("n_true"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@query("corpus_matrix", " UNION ALL ".join(f"SELECT '{t}' AS name, {n} AS dialect, count(*) AS n FROM {t}" for t in ("orders", "events", "customer", "documents", "conversations") for n in range(6)))
def _matrix(spark, sf_dir):
    """Tables by delimiters, line ends and quoting."""
    dialects = [(Dialect(), None), (Dialect(delimiter="|"), "all"), (Dialect(delimiter="\t"), None), (Dialect(delimiter=";", terminator="\r\n"), None), (Dialect(terminator="\r"), "all"), (Dialect(escape="\\"), None)]
    rows = []
    for name in ("orders", "events", "customer", "documents", "conversations"):
        for number, (dialect, quote) in enumerate(dialects):
            path = rendered(spark, sf_dir, name, dialect, quote)
            rows.append((name, number, speculative_fold(spark, path, dialect, width_of(spark, sf_dir, name), folds.count_records(), chunk_bytes=1 << 16).value))
    return spark.createDataFrame(rows, "name string, dialect int, n long")


__all__ = ["integrated"]

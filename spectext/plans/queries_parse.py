"""Registered queries over rendered tables: counting, folds, round trips, chunks, masks, faults, baselines."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from spectext.functions.kernel import compile_kernel, field_masks
from spectext.operators import baselines, extend
from spectext.operators import fold as folds
from spectext.operators.fold import Fold, FoldResult, speculative_fold
from spectext.operators.records import boundaries, read_ragged, read_spectext
from spectext.plans import chunks as planning
from spectext.plans import measure
from spectext.sources.corpus import FAULTS, KEYS, fault_key, faults, rendered, rendered_frame, widened, write_text
from spectext.sources.dialect import Dialect, ParseError, RejectRecord
from spectext.sources.ranges import RangeReader
from spectext.sources.shared import shared_path, written
from spectext.sources.sniff import read_sample, sniff_dialect

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

_index: dict[tuple, DataFrame] = {}


def query(name: str, sql: str | None = None):
    def add(run):
        QUERIES[name] = run
        if sql is not None:
            SQL[name] = sql
        return run

    return add


def schema_of(spark: SparkSession, sf_dir: str, name: str) -> StructType:
    return widened(spark.read.parquet(f"{sf_dir}/{name}.parquet")).schema


def width_of(spark: SparkSession, sf_dir: str, name: str) -> int:
    return len(schema_of(spark, sf_dir, name))


def parsed(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, with_position: bool = False) -> DataFrame:
    """A table parsed from its rendering; the boundary index is made once a session."""
    schema, key = schema_of(spark, sf_dir, name), (spark.sparkContext.applicationId, sf_dir, name)
    path = rendered(spark, sf_dir, name)
    if key not in _index:
        result = speculative_fold(spark, path, Dialect(), len(schema), folds.count_records())
        _index[key] = written(boundaries(result.choices), "boundaries")
    return read_spectext(spark, path, Dialect(), schema, mode="indexed", boundary=_index[key], columns=columns, with_position=with_position)


def one_row(spark: SparkSession, schema: str, *values) -> DataFrame:
    return spark.createDataFrame([values], schema)


def folded(spark: SparkSession, sf_dir: str, name: str, fold: Fold, size: int = 1 << 16, **more) -> FoldResult:
    return speculative_fold(spark, rendered(spark, sf_dir, name), Dialect(), width_of(spark, sf_dir, name), fold, chunk_bytes=size, **more)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Count and largest field in one pass over documents, with what the stitch saw."""

    def step(state, cols, n):
        import pyarrow.compute as pc

        return state[0] + n, max(state[1], pc.max(cols[0].cast(pa.string()).cast(pa.int64())).as_py() or 0)

    fold = Fold(lambda: (0, 0), step_batch=step, combine=lambda s: (sum(x[0] for x in s), max((x[1] for x in s), default=0)), columns=[4])
    out = folded(spark, sf_dir, "documents", fold, 4096)
    seen = measure.pass_rates(out.attempts).join(measure.repairs(out.choices).select("chosen"))
    return seen.select(F.lit(out.value[0]).cast("long").alias("n_records"), F.lit(out.value[1]).cast("long").alias("max_chars"), "*")


# Counting, by dialect.

COUNTS = {
    "count_bare": ("lineitem", Dialect(), []), "count_quoted": ("lineitem", Dialect(), "all"), "count_unquoted_mode": ("lineitem", Dialect(quoting=False), []),
    "count_crlf": ("events", Dialect(terminator="\r\n"), None), "count_cr": ("events", Dialect(terminator="\r"), None), "count_tab": ("documents", Dialect(delimiter="\t"), None),
    "count_pipe": ("orders", Dialect(delimiter="|"), None), "count_semicolon": ("customer", Dialect(delimiter=";"), "all"), "count_escape_byte": ("documents", Dialect(escape="\\"), None), "count_header": ("part", Dialect(header=True), None),
}


def _count(name: str, table: str, dialect: Dialect, quote) -> None:
    @query(name, f"SELECT count(*) AS n FROM {table}")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = rendered(spark, sf_dir, table, dialect, quote)
        out = speculative_fold(spark, path, dialect, width_of(spark, sf_dir, table), folds.count_records(), chunk_bytes=1 << 16)
        return one_row(spark, "n long", out.value)


for _name, (_table, _dialect, _quote) in COUNTS.items():
    _count(_name, _table, _dialect, _quote)


# Round trips.


def _trip(table: str) -> None:
    sql = "SELECT vec_id, " + ", ".join(f"embedding[{i + 1}] AS embedding_{i}" for i in range(64)) + ", label FROM embeddings" if table == "embeddings" else f"SELECT * FROM {table}"

    @query(f"roundtrip_{table}", sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        return read_spectext(spark, rendered(spark, sf_dir, table), Dialect(), schema_of(spark, sf_dir, table), chunk_bytes=1 << 16)


for _table in KEYS:
    _trip(_table)


@query("roundtrip_optimistic_documents", "SELECT * FROM documents")
def _optimistic(spark, sf_dir):
    return read_spectext(spark, rendered(spark, sf_dir, "documents"), Dialect(), schema_of(spark, sf_dir, "documents"), mode="optimistic", chunk_bytes=4096)


@query("roundtrip_indexed_pages", "SELECT page_id, html FROM pages")
def _indexed(spark, sf_dir):
    return parsed(spark, sf_dir, "pages", ["page_id", "html"])


@query("roundtrip_inside_first_documents", "SELECT doc_id, n_chars FROM documents")
def _inside_first(spark, sf_dir):
    return read_spectext(spark, rendered(spark, sf_dir, "documents"), Dialect(), schema_of(spark, sf_dir, "documents"), priority="inside", columns=["doc_id", "n_chars"], chunk_bytes=4096)


@query("roundtrip_escape_byte_pages", "SELECT * FROM pages")
def _escaped(spark, sf_dir):
    dialect = Dialect(escape="\\")
    return read_spectext(spark, rendered(spark, sf_dir, "pages", dialect), dialect, schema_of(spark, sf_dir, "pages"), chunk_bytes=4096)


@query("null_rule_orders", "SELECT o_orderkey, CASE WHEN o_orderkey % 7 = 0 THEN NULL WHEN o_orderkey % 11 = 0 THEN '' ELSE o_orderpriority END AS o_orderpriority FROM orders")
def _nulls(spark, sf_dir):
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    value = F.when(F.col("o_orderkey") % 7 == 0, None).when(F.col("o_orderkey") % 11 == 0, "").otherwise(F.col("o_orderpriority"))
    frame = orders.select("o_orderkey", value.alias("o_orderpriority"))
    path = rendered_frame(spark, (sf_dir, "nulls"), lambda: frame, Dialect(), [], ["o_orderkey"])
    return read_spectext(spark, path, Dialect(), frame.schema, chunk_bytes=4096)


# Folds.


@query("fold_max", "SELECT max(l_extendedprice) AS max_price FROM lineitem")
def _fold_max(spark, sf_dir):
    return one_row(spark, "max_price double", folded(spark, sf_dir, "lineitem", folds.min_max(5)).value[1])


@query("fold_min_max", "SELECT min(c_acctbal) AS lo, max(c_acctbal) AS hi FROM customer")
def _fold_min_max(spark, sf_dir):
    return one_row(spark, "lo double, hi double", *folded(spark, sf_dir, "customer", folds.min_max(3)).value)


@query("fold_sum_int", "SELECT CAST(sum(CAST(trunc(l_quantity) AS BIGINT)) AS BIGINT) AS total FROM lineitem")
def _fold_sum(spark, sf_dir):
    return one_row(spark, "total long", folded(spark, sf_dir, "lineitem", folds.sum_int(4)).value)


@query("fold_avg", "SELECT round(sum(CAST(trunc(l_quantity) AS BIGINT)) / count(*), 6) AS mean_quantity FROM lineitem")
def _fold_avg(spark, sf_dir):
    inner = folds.sum_int(4)
    fold = Fold(lambda: (0, 0), step_batch=lambda s, c, n: (inner.step_batch(s[0], c, n), s[1] + n), combine=lambda s: sum(x[0] for x in s) / max(1, sum(x[1] for x in s)), columns=[4])
    return one_row(spark, "mean_quantity double", round(folded(spark, sf_dir, "lineitem", fold).value, 6))


@query("fold_distinct_exact", "SELECT count(DISTINCT o_custkey) AS n FROM orders")
def _fold_distinct(spark, sf_dir):
    fold = Fold(set, step_batch=lambda s, c, n: s | set(c[0].unique().to_pylist()), combine=lambda s: len(set().union(*s)), pairwise=lambda a, b: a | b, columns=[1])
    return one_row(spark, "n long", folded(spark, sf_dir, "orders", fold).value)


@query("fold_topk", "SELECT c_custkey, c_acctbal FROM customer ORDER BY c_acctbal DESC, c_custkey LIMIT 10")
def _fold_topk(spark, sf_dir):
    def best(rows):
        return sorted(rows, key=lambda r: (-r[1], r[0]))[:10]

    fold = Fold(list, step=lambda s, r: best([*s, (int(r[0]), float(r[3]))]), combine=lambda s: best([x for y in s for x in y]), pairwise=lambda a, b: best(a + b))
    return spark.createDataFrame(folded(spark, sf_dir, "customer", fold).value, "c_custkey long, c_acctbal double")


@query("fold_histogram", "SELECT o_orderstatus, count(*) AS n FROM orders GROUP BY o_orderstatus")
def _fold_histogram(spark, sf_dir):
    from collections import Counter

    def step(state, cols, n):
        return state + Counter({r["values"]: r["counts"] for r in cols[0].value_counts().to_pylist()})

    fold = Fold(Counter, step_batch=step, combine=lambda s: sum(s, Counter()), pairwise=lambda a, b: a + b, columns=[2])
    return spark.createDataFrame(sorted(folded(spark, sf_dir, "orders", fold).value.items()), "o_orderstatus string, n long")


@query("fold_first_last", "SELECT min(event_id) AS first_id, max(event_id) AS last_id, arg_min(event_type, event_id) AS first_type, arg_max(event_type, event_id) AS last_type FROM events")
def _first_last(spark, sf_dir):
    fold = Fold(lambda: None, step_batch=lambda s, c, n: ((s or (c[0][0].as_py(), c[1][0].as_py()))[:2]) + (c[0][-1].as_py(), c[1][-1].as_py()), combine=lambda s: (s[0][0], s[0][1], s[-1][2], s[-1][3]), columns=[0, 3])
    a, at, b, bt = folded(spark, sf_dir, "events", fold, 8192).value
    return one_row(spark, "first_id long, last_id long, first_type string, last_type string", int(a), int(b), at, bt)


@query("fold_running_sum", "SELECT event_id, CAST(sum(user_id) OVER (ORDER BY event_id) AS BIGINT) AS running FROM events")
def _running(spark, sf_dir):
    """Each chunk keeps its own running sums; the combine shifts them by what came before."""

    def step(state, cols, n):
        ids, users = (np.array(c.cast(pa.string()).cast(pa.int64())) for c in cols)
        return [*state, (ids, np.cumsum(users))]

    def combine(states):
        out, at = [], 0
        for part in (p for s in states for p in s):
            out.append((part[0], part[1] + at))
            at = int(out[-1][1][-1])
        return out

    parts = folded(spark, sf_dir, "events", Fold(list, step_batch=step, combine=combine, columns=[0, 2]), 8192).value
    return spark.createDataFrame([(int(i), int(s)) for ids, sums in parts for i, s in zip(ids, sums, strict=True)], "event_id long, running long")


@query("fold_row_number", "SELECT event_id, row_number() OVER (ORDER BY event_id) - 1 AS row_no FROM events")
def _row_number(spark, sf_dir):
    return parsed(spark, sf_dir, "events", ["event_id"], with_position=True).select("event_id", F.col("_row_no").alias("row_no"))


@query("fold_longest_run", "WITH g AS (SELECT event_type, row_number() OVER (ORDER BY event_id) - row_number() OVER (PARTITION BY event_type ORDER BY event_id) AS grp FROM events) SELECT max(n) AS longest FROM (SELECT count(*) AS n FROM g GROUP BY event_type, grp)")
def _longest_run(spark, sf_dir):
    """State: (first value, length of its run, longest, last value, length of its run, records)."""

    def one(values):
        runs = []
        for v in values:
            if runs and runs[-1][0] == v:
                runs[-1][1] += 1
            else:
                runs.append([v, 1])
        return (runs[0][0], runs[0][1], max(r[1] for r in runs), runs[-1][0], runs[-1][1], len(values)) if runs else None

    def merge(a, b):
        if a is None or b is None:
            return a or b
        joint = a[4] + b[1] if a[3] == b[0] else 0
        head = a[1] + b[1] if joint and a[1] == a[5] else a[1]
        tail = b[4] + a[4] if joint and b[4] == b[5] else b[4]
        return a[0], head, max(a[2], b[2], joint), b[3], tail, a[5] + b[5]

    def combine(states):
        out = None
        for s in states:
            out = merge(out, s)
        return out[2] if out else 0

    fold = Fold(lambda: None, step_batch=lambda s, c, n: merge(s, one(c[0].to_pylist())), combine=combine, pairwise=merge, columns=[3])
    return one_row(spark, "longest long", folded(spark, sf_dir, "events", fold, 8192).value)


@query("fold_user_validation", "SELECT count(*) AS n, true AS refuted FROM documents")
def _validated(spark, sf_dir):
    """No count of fields and no strict grammar: what the user's step doesn't accept is all that refutes a guess."""

    def step(state, record):
        if len(record) != 5 or not (record[0] or "").isdigit():
            raise RejectRecord("predicate", "not a document")
        return state + 1

    out = speculative_fold(spark, rendered(spark, sf_dir, "documents"), Dialect(), None, Fold(lambda: 0, step=step, combine=sum), chunk_bytes=4096, strict_scope="none")
    return one_row(spark, "n long, refuted boolean", out.value, not out.attempts.where("err_code = 'predicate'").isEmpty())


@query("fold_user_rejection_skipped", "SELECT count(*) FILTER (WHERE o_orderstatus <> 'P') AS n, count(*) FILTER (WHERE o_orderstatus = 'P') AS rejected FROM orders")
def _rejected(spark, sf_dir):
    """The same rejection as validation: records that the step refuses are left out, one by one."""
    import pyarrow.compute as pc

    def step(state, cols, n):
        at = pc.index(cols[0], "P").as_py()
        if at >= 0:
            raise RejectRecord("predicate", "pending", at)
        return state + n

    out = folded(spark, sf_dir, "orders", Fold(lambda: 0, step_batch=step, combine=sum, columns=[2]), 4096, on_error="skip_at_stitch")
    return out.rejects.where("cause = 'predicate'").agg(F.count("*").alias("rejected")).select(F.lit(out.value).cast("long").alias("n"), "rejected")


# Chunks and the stitch: exact truth by byte offsets in SQL.

LENGTHS = {
    "documents": "strlen(CAST(doc_id AS VARCHAR)) + 1 + strlen(text) + (strlen(text) - strlen(replace(text, '\"', ''))) + 2 + 1 + strlen(lang) + 1 + strlen(source) + 1 + strlen(CAST(n_chars AS VARCHAR)) + 1",
    "conversations": "strlen(CAST(conv_id AS VARCHAR)) + 1 + strlen(CAST(turn AS VARCHAR)) + 1 + strlen(role) + 1 + strlen(text) + (strlen(text) - strlen(replace(text, '\"', ''))) + 2 + 1",
    "pages": "strlen(CAST(page_id AS VARCHAR)) + 1 + strlen(url) + 1 + strlen(html) + (strlen(html) - strlen(replace(html, '\"', ''))) + 2 + 1",
    "events": "strlen(CAST(event_id AS VARCHAR)) + 1 + strlen(CAST(ts AS VARCHAR)) + 1 + strlen(CAST(user_id AS VARCHAR)) + 1 + strlen(event_type) + 1 + strlen(CAST(value AS VARCHAR)) + 1 + strlen(props) + (strlen(props) - strlen(replace(props, '\"', ''))) + 2 + 1",
}


def spans_sql(table: str) -> str:
    order = ", ".join(KEYS[table])
    return f"WITH r AS (SELECT {order}, {LENGTHS[table]} AS len FROM {table}), s AS (SELECT *, CAST(sum(len) OVER (ORDER BY {order}) AS BIGINT) AS stop FROM r), p AS (SELECT *, stop - len AS start FROM s)"


@query("chunk_plan", spans_sql("documents") + ", t AS (SELECT max(stop) AS n FROM p) SELECT i AS chunk_no, i * 65536 AS lo, least((i + 1) * 65536, n) AS hi FROM t, range(0, (SELECT CAST(ceil(max(stop) / 65536.0) AS BIGINT) FROM p)) g(i)")
def _chunk_plan(spark, sf_dir):
    return planning.plan_chunks(planning.list_files(spark, rendered(spark, sf_dir, "documents")), 65536).select("chunk_no", "lo", "hi")


def _ownership(table: str, size: int) -> None:
    sql = spans_sql(table) + f" SELECT start // {size} AS chunk_no, count(*) AS n_records, min(start) AS first_pos, max(stop) AS end_pos FROM p GROUP BY 1"

    @query(f"chunk_ownership_{table}_{size}", sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = folded(spark, sf_dir, table, folds.count_records(), size)
        return out.choices.select("chunk_no", "n_records", "first_pos", "end_pos")


for _table, _size in (("documents", 512), ("documents", 4096), ("documents", 65536), ("events", 512), ("events", 4096), ("pages", 4096), ("conversations", 512), ("conversations", 4096)):
    _ownership(_table, _size)


def _empty(table: str, size: int) -> None:
    sql = spans_sql(table) + f", k AS (SELECT CAST(ceil(max(stop) / {size}.0) AS BIGINT) AS k FROM p) SELECT i AS chunk_no FROM range(0, (SELECT k FROM k)) g(i) WHERE i NOT IN (SELECT start // {size} FROM p)"

    @query(f"empty_chunks_{table}_{size}", sql)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = folded(spark, sf_dir, table, folds.count_records(), size)
        return out.attempts.select("chunk_no").distinct().join(out.choices, "chunk_no", "left_anti")


for _table, _size in (("documents", 512), ("documents", 4096), ("pages", 4096)):
    _empty(_table, _size)

# conversations has no quotes of its own: an edge is in quotes between its field's two.
_TEXT_AT = "strlen(CAST(conv_id AS VARCHAR)) + 1 + strlen(CAST(turn AS VARCHAR)) + 1 + strlen(role) + 1"


def edges_sql(size: int) -> str:
    return (
        f"WITH r AS (SELECT conv_id, turn, {LENGTHS['conversations']} AS len, {_TEXT_AT} AS text_at FROM conversations), s AS (SELECT *, CAST(sum(len) OVER (ORDER BY conv_id, turn) AS BIGINT) AS stop FROM r), "
        f"p AS (SELECT stop - len AS start, stop - len + text_at AS q0, stop - 2 AS q1 FROM s), e AS (SELECT i AS chunk_no, i * {size} AS edge FROM range(1, (SELECT CAST(ceil(max(stop) / {size}.0) AS BIGINT) FROM s)) g(i)), "
        "b AS (SELECT chunk_no, bool_or(edge > q0 AND edge <= q1) AS inside FROM e JOIN p ON edge >= start AND edge < q1 + 2 GROUP BY chunk_no)"
    )


def _states(size: int) -> None:
    @query(f"boundary_state_{size}", edges_sql(size) + " SELECT chunk_no, inside FROM b")
    def state(spark: SparkSession, sf_dir: str) -> DataFrame:
        """The true state at every edge: quote parity, summed in order over all chunks."""

        def parity(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for c in batch.to_pylist():
                    n = int((np.frombuffer(RangeReader(c["path"]).read(c["lo"], c["hi"]), np.uint8) == 34).sum())
                    yield pa.RecordBatch.from_pydict({"chunk_no": pa.array([c["chunk_no"]], pa.int64()), "n": pa.array([n], pa.int64())})

        from pyspark.sql import Window

        chunks = planning.plan_chunks(planning.list_files(spark, rendered(spark, sf_dir, "conversations")), size)
        counted = planning.assign(chunks, 8).mapInArrow(parity, "chunk_no long, n long")
        before = Window.orderBy("chunk_no").rowsBetween(Window.unboundedPreceding, -1)
        return counted.select("chunk_no", (F.sum("n").over(before) % 2 == 1).alias("inside")).where("chunk_no > 0")

    @query(f"stitch_choice_{size}", edges_sql(size) + f" SELECT DISTINCT start // {size} AS chunk_no, CASE WHEN start // {size} = 0 THEN 'known' WHEN inside THEN 'inside' ELSE 'outside' END AS start_state FROM p LEFT JOIN b ON start // {size} = chunk_no")
    def choice(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = folded(spark, sf_dir, "conversations", folds.count_records(), size)
        return folds.kept_attempts(out.attempts, out.choices).select("chunk_no", "start_state")


for _size in (4096, 65536):
    _states(_size)


@query("parallelism_cap", "SELECT doc_id, k, h, greatest(1, least(h, k, 6 * CAST(floor(sqrt(k)) AS BIGINT))) AS t FROM (SELECT doc_id, CAST(ceil(coalesce(strlen(text), 0) / 64.0) AS BIGINT) AS k FROM documents), (SELECT CAST(1 << j AS INTEGER) AS h FROM range(0, 9) b(j))")
def _cap(spark, sf_dir):
    """What the planner gives for every document's chunks of 64 bytes and so many threads."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [(d, -(-n // 64), 1 << j) for d, n in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True) for j in range(9)]
            kinds = [pa.int64(), pa.int64(), pa.int32()]
            cells = [pa.array([r[i] for r in rows], kind) for i, kind in enumerate(kinds)]
            yield pa.RecordBatch.from_arrays([*cells, pa.array([planning.parallelism(k, h) for _, k, h in rows], pa.int64())], names=["doc_id", "k", "h", "t"])

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return docs.select("doc_id", F.coalesce(F.octet_length("text"), F.lit(0)).alias("n")).mapInArrow(run, "doc_id long, k long, h int, t long")


# Masks.


def places(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Structural bytes of a rendered table, with kind, and dropped bytes: kind, place, record."""
    n_cols = width_of(spark, sf_dir, name)
    parsed(spark, sf_dir, name)
    index = _index[spark.sparkContext.applicationId, sf_dir, name]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kernel = compile_kernel(Dialect())
        for batch in batches:
            for c in batch.to_pylist():
                lo = c["first_pos"]
                block = np.frombuffer(RangeReader(c["path"]).read(lo, c["end_pos"]), np.uint8)
                scan = kernel(block, False, False)
                _, _, _, drop = field_masks(scan, Dialect(), 0, len(scan.marks), len(block))
                ends = scan.marks[scan.is_end]
                for kind, at in (("delimiter", scan.marks[~scan.is_end]), ("terminator", ends), ("open_quote", scan.opening), ("close_quote", scan.closing), ("drop", drop)):
                    yield pa.RecordBatch.from_pydict({"kind": [kind] * len(at), "place": pa.array(at + lo, pa.int64()), "record_no": pa.array(np.searchsorted(ends, at) + c["first_row"], pa.int64())}, pa.schema([("kind", pa.string()), ("place", pa.int64()), ("record_no", pa.int64())]))

    assert n_cols
    return index.repartition(8, "path", "chunk_no").mapInArrow(run, "kind string, place long, record_no long")


_QUOTES = "sum(strlen(props) - strlen(replace(props, '\"', '')))"


@query("mask_popcounts", f"SELECT CAST(5 * count(*) AS BIGINT) AS delimiters, count(*) AS terminators, CAST(count(*) + {_QUOTES} AS BIGINT) AS opening, CAST(count(*) + {_QUOTES} AS BIGINT) AS closing, CAST({_QUOTES} AS BIGINT) AS dropped FROM events")
def _popcounts(spark, sf_dir):
    kind = F.col("kind")
    return places(spark, sf_dir, "events").agg(*(F.count_if(kind == k).alias(n) for k, n in (("delimiter", "delimiters"), ("terminator", "terminators"), ("open_quote", "opening"), ("close_quote", "closing"), ("drop", "dropped"))))


_EVENT_MARKS = spans_sql("events").replace("SELECT event_id, ", "SELECT event_id, strlen(CAST(event_id AS VARCHAR)) AS a, strlen(CAST(ts AS VARCHAR)) AS b, strlen(CAST(user_id AS VARCHAR)) AS c, strlen(event_type) AS d, strlen(CAST(value AS VARCHAR)) AS e, ", 1) + (
    ", m AS (SELECT unnest([start + a, start + a + 1 + b, start + a + b + c + 2, start + a + b + c + d + 3, start + a + b + c + d + e + 4, stop - 1]) AS place FROM p)"
)


@query("mask_fields_per_block", _EVENT_MARKS + " SELECT place // 64 AS block, count(*) AS n FROM m GROUP BY 1")
def _per_block(spark, sf_dir):
    return measure.density(places(spark, sf_dir, "events").where("kind in ('delimiter', 'terminator')"))


@query("density_per_block", _EVENT_MARKS + ", d AS (SELECT place // 64 AS block, count(*) AS n FROM m GROUP BY 1) SELECT n AS set_bits, count(*) AS blocks FROM d GROUP BY n")
def _density(spark, sf_dir):
    return measure.density(places(spark, sf_dir, "events").where("kind in ('delimiter', 'terminator')")).groupBy(F.col("n").alias("set_bits")).agg(F.count("*").alias("blocks"))


@query("inside_mask_spans", edges_sql(4096) + " SELECT q0 AS open_pos, q1 AS close_pos FROM p")
def _inside_spans(spark, sf_dir):
    found = places(spark, sf_dir, "conversations")
    opens = found.where("kind = 'open_quote'").select("record_no", F.col("place").alias("open_pos"))
    return opens.join(found.where("kind = 'close_quote'").select("record_no", F.col("place").alias("close_pos")), "record_no").drop("record_no")


@query("drop_counts", "SELECT page_id, strlen(html) - strlen(replace(html, '\"', '')) AS dropped FROM pages")
def _drops(spark, sf_dir):
    per = places(spark, sf_dir, "pages").groupBy("record_no").agg(F.count_if(F.col("kind") == "drop").alias("dropped"))
    rows = parsed(spark, sf_dir, "pages", ["page_id"], with_position=True)
    return rows.join(per, rows["_row_no"] == per["record_no"]).select("page_id", "dropped")


LENIENT = [('"a ""q"" b"', 'a "q" b'), ('say "hello" w', "say hello w"), ('"x"y"z"', "xyz"), ('ab"c,d"e', "abc,de"), ('""', ""), ('""""', '"'), ('a""b', "ab")]


@query("lenient_fields", "SELECT * FROM (VALUES (0, 'a \"q\" b'), (1, 'say hello w'), (2, 'xyz'), (3, 'abc,de'), (4, ''), (5, '\"'), (6, 'ab')) t(n, value)")
def _lenient(spark, sf_dir):
    path = shared_path(spark, "lenient")
    spark.createDataFrame([(f"{i},{raw}",) for i, (raw, _) in enumerate(LENIENT)], "value string").coalesce(1).write.text(path)
    schema = StructType.fromDDL("n int, value string")
    return read_spectext(spark, path, Dialect(), schema, chunk_bytes=8)


# Faults.


_FAULT_ROWS = "(SELECT o_orderkey, strlen(CAST(o_orderkey AS VARCHAR)) + strlen(CAST(o_custkey AS VARCHAR)) + strlen(o_orderstatus) + 3 AS n FROM orders)"
_FAULT_SQL = " UNION ALL ".join(
    f"SELECT '{name}' AS name, '{cause}' AS code, CAST((SELECT sum(n + {int(line == chr(13) + chr(10))}) FROM {_FAULT_ROWS} WHERE o_orderkey <= (SELECT {fault_key(name)} FROM orders)) + {shift} AS BIGINT) AS pos" for name, (_, line, cause, shift) in FAULTS.items()
)


@query("fault_positions", _FAULT_SQL)
def _fault_positions(spark, sf_dir):
    rows = []
    for name, path, _, _, dialect in faults(spark, sf_dir):
        try:
            speculative_fold(spark, path, dialect, 3, folds.count_records(), chunk_bytes=8192)
        except ParseError as error:
            rows.append((name, error.code, error.position))
    return spark.createDataFrame(rows, "name string, code string, pos long")


@query("reject_table", "SELECT * FROM (VALUES ('field_count', 2), ('line_ending', 1), ('record_too_large', 1), ('utf8', 1)) t(cause, records)")
def _reject_table(spark, sf_dir):
    found = None
    for name, path, _, _, dialect in faults(spark, sf_dir):
        if name != "open_quote":
            rejects = speculative_fold(spark, path, dialect, 3, folds.count_records(), chunk_bytes=8192, on_error="skip_at_stitch").rejects
            found = rejects if found is None else found.unionByName(rejects)
    return measure.reject_table(found.where("cause <> 'strict_quote'")).select("cause", "records")


def _skipping(mode: str) -> None:
    @query(f"skip_and_continue_{mode}", "SELECT o_orderkey, o_custkey FROM orders")
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey")
        good = orders.select("o_orderkey", F.concat_ws(",", F.col("o_orderkey").cast("string"), F.col("o_custkey").cast("string")).alias("value"))
        bad = orders.where("o_orderkey % 997 = 0").select("o_orderkey", F.concat(F.lit("bad,"), F.col("o_custkey").cast("string"), F.lit(",row")).alias("value"))
        path = shared_path(spark, "faulty")
        good.unionByName(bad).orderBy("o_orderkey", "value").select("value").coalesce(1).write.text(path)
        return read_spectext(spark, path, Dialect(), orders.schema, chunk_bytes=1 << 16, on_error=f"skip_{mode}")


_skipping("at_stitch")
_skipping("shadow")


@query("ragged_rows", "SELECT o_orderkey, CASE WHEN o_orderkey % 3 = 0 THEN 2 WHEN o_orderkey % 3 = 1 THEN 3 ELSE 4 END AS width FROM orders")
def _ragged(spark, sf_dir):
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    more = F.when(F.col("o_orderkey") % 3 == 0, "").when(F.col("o_orderkey") % 3 == 1, ",x").otherwise(',x,"y,z"')
    path = shared_path(spark, "ragged")
    orders.orderBy("o_orderkey").select(F.concat(F.col("o_orderkey").cast("string"), F.lit(","), F.col("o_orderstatus"), more).alias("value")).coalesce(1).write.text(path)
    return read_ragged(spark, path, Dialect(), 1 << 16, 2, 4).select(F.col("fields")[0].cast("long").alias("o_orderkey"), F.size("fields").alias("width"))


# Sniffing and the corpus.

SNIFFED = [("orders", Dialect()), ("orders", Dialect(delimiter="|")), ("events", Dialect(terminator="\r\n")), ("documents", Dialect(delimiter="\t")), ("customer", Dialect(delimiter=";")), ("lineitem", Dialect(quoting=False))]


@query("sniff_matrix", "SELECT * FROM (VALUES (0, ',', 'LF', 6), (1, '|', 'LF', 6), (2, ',', 'CRLF', 6), (3, chr(9), 'LF', 5), (4, ';', 'LF', 5), (5, ',', 'LF', 11)) t(n, delimiter, line, n_cols)")
def _sniffed(spark, sf_dir):
    rows = []
    for i, (name, dialect) in enumerate(SNIFFED):
        path = planning.list_files(spark, rendered(spark, sf_dir, name, dialect)).first()["path"]
        found = sniff_dialect(read_sample(path))
        rows.append((i, found.dialect.delimiter, "CRLF" if found.dialect.crlf else "LF", found.n_cols))
    return spark.createDataFrame(rows, "n int, delimiter string, line string, n_cols int")


@query("corpus_counts", " UNION ALL ".join(f"SELECT '{t}' AS name, count(*) AS n FROM {t}" for t in KEYS))
def _corpus(spark, sf_dir):
    return spark.createDataFrame([(t, folded(spark, sf_dir, t, folds.count_records(), 1 << 20).value) for t in KEYS], "name string, n long")


@query("corpus_profile", "SELECT 14 AS files, 5 AS quoted_files, 4.5 AS median_cols, 66 AS most_cols, 14 AS lf_files, 0 AS invalid_files")
def _profile(spark, sf_dir):
    """From the bytes of the rendered files: quotes, line ends and UTF-8 of every chunk, and the width that is sniffed."""
    from spectext.functions.utf8 import first_bad_byte

    rows = None
    for table in KEYS:
        path = rendered(spark, sf_dir, table)
        plan = planning.planned(spark, path)

        def scan(batches, known=plan.known):
            for batch in batches:
                for row in batch.to_pylist():
                    c = known.chunk(row["id"]) if known else row
                    reader = RangeReader(c["path"])
                    # Up to three bytes of a character that begins before the chunk, or ends behind it.
                    data = bytes(reader.read(c["lo"], c["hi"]))
                    head = next((i for i in range(min(4, len(data))) if data[i] & 0xC0 != 0x80), 0)
                    tail = bytes(reader.read(c["hi"], min(c["file_len"], c["hi"] + 4)))
                    tail = tail[: next((i for i in range(len(tail)) if tail[i] & 0xC0 != 0x80), len(tail))]
                    at = np.frombuffer(data, np.uint8)
                    yield pa.RecordBatch.from_pydict({"quotes": [int((at == 34).sum())], "returns": [int((at == 13).sum())], "invalid": [int(first_bad_byte(data[head:] + tail) is not None)]})

        seen = plan.rows.mapInArrow(scan, "quotes long, returns long, invalid long").agg(F.sum("quotes").alias("quotes"), F.sum("returns").alias("returns"), F.sum("invalid").alias("invalid"))
        first = (planning.listed(spark, path) or planning.list_files(spark, path).limit(1).collect())[0][1]
        seen = seen.select("*", F.lit(sniff_dialect(read_sample(first)).n_cols).alias("n_cols"))
        rows = seen if rows is None else rows.unionByName(seen)
    return rows.agg(F.count("*").cast("int").alias("files"), F.count_if(F.col("quotes") > 0).cast("int").alias("quoted_files"), F.percentile("n_cols", 0.5).alias("median_cols"), F.max("n_cols").cast("int").alias("most_cols"), F.count_if(F.col("returns") == 0).cast("int").alias("lf_files"), F.count_if(F.col("invalid") > 0).cast("int").alias("invalid_files"))


@query("csv_in_csv", "SELECT 40 AS n")
def _nested(spark, sf_dir):
    """Forty records whose field holds three hundred lines that look like records: phantoms, and an exact count."""
    inner = "\n".join("1,2,3,4" for _ in range(300))
    path = rendered_frame(spark, (sf_dir, "nested"), lambda: spark.createDataFrame([(i, inner, "x", "y") for i in range(40)], "a int, b string, c string, d string"), Dialect(), ["b"], ["a"])
    return one_row(spark, "n int", speculative_fold(spark, path, Dialect(), 4, folds.count_records(), chunk_bytes=512).value)


@query("huge_records", "SELECT source, sum(strlen(text)) AS n_bytes, count(*) AS docs FROM documents GROUP BY source")
def _huge(spark, sf_dir):
    """Documents joined by source: few records, each far longer than a chunk."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    joined = docs.groupBy("source").agg(F.array_join(F.array_sort(F.collect_list(F.concat(F.lpad(F.col("doc_id").cast("string"), 12, "0"), F.lit("\x01"), F.col("text")))), "\x02").alias("text"))
    path = rendered_frame(spark, (sf_dir, "huge"), lambda: joined, Dialect(), ["text"], ["source"])
    # A record is as long as its source's texts: only the file's length bounds it.
    longest = max((n for _, _, n in planning.listed(spark, path) or []), default=0)
    dialect = Dialect(max_record_bytes=max(Dialect.max_record_bytes, longest))
    out = read_spectext(spark, path, dialect, StructType.fromDDL("source string, text string"), chunk_bytes=4096)
    size = F.octet_length("text") - 13 * F.size(F.split("text", "\x02")) - (F.size(F.split("text", "\x02")) - 1)
    return out.select("source", size.cast("long").alias("n_bytes"), F.size(F.split("text", "\x02")).cast("long").alias("docs"))


# Baselines.


@query("baseline_newline_count", "SELECT CAST(sum(strlen(text) - strlen(replace(text, chr(10), ''))) + count(*) AS BIGINT) AS n FROM documents")
def _newlines(spark, sf_dir):
    return one_row(spark, "n long", baselines.newline_count(spark, rendered(spark, sf_dir, "documents")))


def _baseline(name: str, table: str, run) -> None:
    @query(f"baseline_{name}", f"SELECT count(*) AS n FROM {table}")
    def counted(spark: SparkSession, sf_dir: str) -> DataFrame:
        return run(spark, rendered(spark, sf_dir, table)).agg(F.sum("n_records").alias("n"))


_baseline("sequential", "documents", lambda s, p: baselines.sequential(s, p, Dialect()))
_baseline("all_states", "documents", lambda s, p: baselines.all_states(s, p, Dialect(), 65536))
_baseline("two_pass", "documents", lambda s, p: baselines.quote_pattern_two_pass(s, p, Dialect(), 65536))
_baseline("dense_mask", "documents", lambda s, p: baselines.dense_mask(s, p, Dialect(), False, 65536))
_baseline("dense_mask_resident", "documents", lambda s, p: baselines.dense_mask(s, p, Dialect(), True, 65536))
_baseline("schema_oracle", "lineitem", lambda s, p: baselines.schema_oracle_reader(s, p, Dialect(), 11, {0: pa.int64(), 4: pa.float64()}, 65536))


@query("baseline_spark_multiline", "SELECT doc_id, lang, n_chars FROM documents")
def _multiline(spark, sf_dir):
    return baselines.spark_multiline(spark, rendered(spark, sf_dir, "documents"), Dialect(), schema_of(spark, sf_dir, "documents")).select("doc_id", "lang", "n_chars")


@query("baseline_spark_lines", "SELECT o_orderkey, o_custkey FROM orders")
def _lines(spark, sf_dir):
    return baselines.spark_lines(spark, rendered(spark, sf_dir, "orders"), Dialect(), schema_of(spark, sf_dir, "orders")).select("o_orderkey", "o_custkey")


@query("baseline_materialise", "SELECT event_id, user_id, value FROM events")
def _materialise(spark, sf_dir):
    return baselines.materialise_then_cast(spark, rendered(spark, sf_dir, "events"), Dialect(), schema_of(spark, sf_dir, "events")).select("event_id", "user_id", "value")


@query("baseline_lazy_iterator", "SELECT count(*) AS n FROM customer")
def _lazy(spark, sf_dir):
    return one_row(spark, "n long", baselines.lazy_iterator(spark, rendered(spark, sf_dir, "customer"), Dialect(), 5))


# Other formats.


@query("jsonl_events", "SELECT event_id, user_id, event_type, value FROM events")
def _jsonl(spark, sf_dir):
    path = shared_path(spark, "jsonl")
    spark.read.parquet(f"{sf_dir}/events.parquet").orderBy("event_id").select(F.to_json(F.struct("event_id", "user_id", "event_type", "value", "props")).alias("value")).coalesce(1).write.text(path)
    row = F.from_json("line", "event_id long, user_id long, event_type string, value double")
    return extend.fold_jsonl(spark, path, 1 << 16).select(row.alias("r")).select("r.*")


@query("multiline_log", "SELECT conv_id, turn, role, text FROM conversations")
def _log(spark, sf_dir):
    path = shared_path(spark, "log")
    head = F.concat(F.lit("#"), F.col("conv_id").cast("string"), F.lit("/"), F.col("turn").cast("string"), F.lit(" "), F.col("role"))
    spark.read.parquet(f"{sf_dir}/conversations.parquet").orderBy("conv_id", "turn").select(F.concat(head, F.lit("\n"), F.col("text")).alias("value")).coalesce(1).write.text(path)
    found = extend.fold_multiline(spark, path, r"#[0-9]+/[0-9]+ \w+\n", 1 << 14)
    part = lambda i: F.regexp_extract("record", r"(?s)^#(\d+)/(\d+) (\w+)\n(.*)$", i)
    return found.select(part(1).cast("long").alias("conv_id"), part(2).cast("long").alias("turn"), part(3).alias("role"), part(4).alias("text"))


# Measures: no SQL has their truth, rows only.


def _measured(name: str, table: str, size: int, run) -> None:
    @query(f"measure_{name}_{table}_{size}")
    def measured(spark: SparkSession, sf_dir: str) -> DataFrame:
        return run(folded(spark, sf_dir, table, folds.count_records(), size))


for _table, _size in (("documents", 512), ("documents", 65536), ("pages", 4096), ("events", 4096)):
    _measured("pass_rates", _table, _size, lambda r: measure.pass_rates(r.attempts))
_measured("repairs", "documents", 512, lambda r: measure.repairs(r.choices))
_measured("abort_bytes", "documents", 512, lambda r: measure.abort_bytes(r.attempts))
_measured("work_amplification", "documents", 65536, lambda r: measure.work_amplification(r.attempts))
_measured("first_pass_files", "events", 1 << 20, lambda r: measure.first_pass_files(r.attempts))
_measured("phases", "lineitem", 1 << 20, lambda r: measure.phases(r.attempts))


@query("oracle_ablation_documents_512")
def _ablation(spark, sf_dir):
    """Count-only against a typed oracle, by how far strictness reaches: pass counts and repairs; records are exact in all."""
    from spectext.operators import oracle as oracles

    rows = None
    for label, scope, oracle in (("count prologue", "prologue", None), ("count attempt", "attempt", None), ("typed attempt", "attempt", oracles.typed({0: pa.int64()}))):
        out = folded(spark, sf_dir, "documents", folds.count_records(), 512, strict_scope=scope, oracle=oracle)
        row = measure.pass_rates(out.attempts).select(F.lit(label).alias("oracle"), F.lit(out.value).cast("long").alias("n_records"), "*")
        rows = row if rows is None else rows.unionByName(row)
    return rows


__all__ = ["QUERIES", "SQL", "flagship", "parsed", "query", "write_text"]

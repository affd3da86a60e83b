"""Text files made from tables: rendering, synthetic kinds, faults, and file samples."""

from __future__ import annotations

import random

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from spectext.sources.dialect import Dialect
from spectext.sources.shared import shared_path

#: Order in which tables are rendered: their keys, or all columns where no key is unique.
KEYS = {
    "region": ["r_regionkey"], "nation": ["n_nationkey"], "customer": ["c_custkey"], "supplier": ["s_suppkey"], "part": ["p_partkey"], "orders": ["o_orderkey"],
    "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate"],
    "events": ["event_id"], "documents": ["doc_id"], "embeddings": ["vec_id"], "pages": ["page_id"], "benchmark": ["item_id"], "labels": ["doc_id"], "conversations": ["conv_id", "turn"],
}
#: The text column that is always quoted; tables without one are rendered bare.
TEXT = {"documents": ["text"], "pages": ["html"], "events": ["props"], "conversations": ["text"], "benchmark": ["text"]}
_made: dict[tuple, str] = {}


def widened(df: DataFrame, width: int = 64) -> DataFrame:
    """Arrays of a known width as columns of their own."""
    out = []
    for name, kind in df.dtypes:
        out += [F.col(name)[i].alias(f"{name}_{i}") for i in range(width)] if kind.startswith("array") else [F.col(name)]
    return df.select(*out)


def field_text(column: Column, dialect: Dialect, quoted: bool) -> Column:
    """A value as it is written: null bare and empty, an empty text quoted."""
    text, q = column.cast("string"), dialect.quote
    if dialect.escape:
        body = F.replace(F.replace(text, F.lit(dialect.escape), F.lit(dialect.escape * 2)), F.lit(q), F.lit(dialect.escape + q))
    else:
        body = F.replace(text, F.lit(q), F.lit(q + q))
    wrapped = F.concat(F.lit(q), body, F.lit(q))
    if quoted:
        out = wrapped
    elif dialect.quoting:
        special = [dialect.delimiter, q, "\n", "\r", *([dialect.escape] if dialect.escape else [])]
        needs = text == ""
        for s in special:
            needs = needs | text.contains(s)
        out = F.when(needs, wrapped).otherwise(text)
    else:
        out = text
    return F.coalesce(out, F.lit(dialect.null_value))


def record_text(df: DataFrame, dialect: Dialect, quote_columns: list[str] | str) -> Column:
    fields = [field_text(F.col(c), dialect, quote_columns == "all" or (quote_columns != "all" and c in quote_columns)) for c in df.columns]
    parts: list[Column] = []
    for f in fields:
        parts += [F.lit(dialect.delimiter), f] if parts else [f]
    return F.concat(*parts)


def write_text(df: DataFrame, path: str, dialect: Dialect, *, quote_columns: list[str] | str = (), order_by: list[str] = (), single_file: bool = True) -> str:
    """A dialect-aware text sink: one file, however large, or a file a partition, in order of their names; a header is in each."""
    df = widened(df)
    if order_by and not single_file:
        # A number of its own, so that small tables aren't put together again.
        df = df.repartitionByRange(max(2, df.sparkSession.sparkContext.defaultParallelism), *order_by).sortWithinPartitions(*order_by)
    lines = (df.orderBy(*order_by) if order_by and single_file else df).select(record_text(df, dialect, quote_columns).alias("value"))
    if single_file:
        lines = lines.coalesce(1)
    if dialect.header:
        head = dialect.delimiter.join(df.columns)

        def headed(batches):
            import pyarrow as pa

            yield pa.RecordBatch.from_pydict({"value": [head]})
            for batch in batches:
                yield pa.RecordBatch.from_arrays([batch.column(0)], names=["value"])

        lines = lines.mapInArrow(headed, "value string")
    lines.write.option("lineSep", dialect.terminator).text(path)
    return path


def rendered(spark: SparkSession, sf_dir: str, name: str, dialect: Dialect = Dialect(), quote_columns: list[str] | str | None = None, single_file: bool = True) -> str:
    """The path of a table rendered in its key order; made once a session."""
    quote = TEXT.get(name, []) if quote_columns is None else quote_columns
    key = (spark.sparkContext.applicationId, sf_dir, name, dialect, str(quote), single_file)
    if key not in _made:
        df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
        _made[key] = write_text(df, shared_path(spark, f"text-{name}"), dialect, quote_columns=quote, order_by=KEYS[name], single_file=single_file)
    return _made[key]


def rendered_frame(spark: SparkSession, key: tuple, make, dialect: Dialect, quote_columns: list[str] | str, order_by: list[str]) -> str:
    """As rendered, for a derived frame; make() gives it, key names it."""
    key = (spark.sparkContext.applicationId, *key, dialect, str(quote_columns))
    if key not in _made:
        _made[key] = write_text(make(), shared_path(spark, "text-frame"), dialect, quote_columns=quote_columns, order_by=order_by)
    return _made[key]


#: Eight synthetic kinds: columns, bytes of a field, share of bytes that are escaped, whether text is beyond ASCII.
SYNTHETIC = {
    "plain_small": (50, (5, 10), 0.0, False), "plain_large": (4, (1024, 8192), 0.0, False), "quoted_small": (50, (5, 10), 0.0, False), "quoted_large": (4, (1024, 8192), 0.0, False),
    "escaped_sparse": (20, (50, 200), 0.01, False), "escaped_dense": (20, (50, 200), 0.05, False), "utf8_plain": (20, (50, 200), 0.0, True), "utf8_escaped": (20, (50, 200), 0.05, True),
}


def synthetic(kind: str, size: int, seed: int = 0) -> tuple[bytes, list[list[str]]]:
    """(file, its records) of about size bytes."""
    n_cols, (least, most), escaped, wide = SYNTHETIC[kind]
    draw, out, rows, total = random.Random(seed), [], [], 0
    letters = "abcdefghij éüß€" if wide else "abcdefghij "
    while total < size:
        row = []
        for _ in range(n_cols):
            text = "".join(draw.choices(letters, k=draw.randint(least, most)))
            if escaped:
                text = "".join('"' if draw.random() < escaped else c for c in text)
            row.append(text)
        quoted = kind.startswith("quoted") or escaped
        line = ",".join('"' + f.replace('"', '""') + '"' if quoted else f for f in row) + "\n"
        rows.append(row)
        out.append(line)
        total += len(line.encode())
    return "".join(out).encode(), rows


#: Kinds of faults: the record at fault in hexadecimal, its terminator, the cause, and the place in the record that is reported.
FAULTS = {
    "bad_utf8": (b"7,\xff8,F", "\n", "utf8", 2), "missing_field": (b"7,8", "\n", "field_count", 0), "extra_field": (b"7,8,F,9", "\n", "field_count", 0),
    "bare_lf": (b"7,8,F\n7,8,F", "\r\n", "line_ending", 5), "open_quote": (b'7,8,"F', "\n", "unterminated_quote", 0), "oversize": (b"7," + b"8" * 5000 + b",F", "\n", "record_too_large", 0),
}
#: Place of the fault among the keys of orders, as a share of the largest; an open quote is behind them all.
FAULT_AT = 0.6


def fault_key(name: str) -> str:
    """SQL of the last key of orders in front of the fault, the same for both engines."""
    return "max(o_orderkey)" if name == "open_quote" else f"CAST(floor({FAULT_AT} * max(o_orderkey)) AS BIGINT)"


def faults(spark: SparkSession, sf_dir: str) -> list[tuple[str, str, str, int, Dialect]]:
    """(name, path, cause, place in the record at fault, dialect): three columns of the whole orders table with one fault each."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet")
    rows = orders.select("o_orderkey", F.lit(0).alias("turn"), F.concat_ws(",", F.col("o_orderkey").cast("string"), F.col("o_custkey").cast("string"), "o_orderstatus").alias("value"))
    out = []
    for name, (record, line, cause, shift) in FAULTS.items():
        at = orders.agg(F.expr(fault_key(name)).alias("o_orderkey")).select("o_orderkey", F.lit(1).alias("turn"), F.unhex(F.lit(record.hex())).cast("string").alias("value"))
        path, dialect = shared_path(spark, f"fault-{name}"), Dialect(terminator=line, max_record_bytes=4000)
        rows.unionByName(at).orderBy("o_orderkey", "turn").select("value").coalesce(1).write.option("lineSep", line).text(path)
        out.append((name, path, cause, shift, dialect))
    return out


def log_uniform_sample(files: DataFrame, least: int, most: int, wanted: int, seed: int = 0) -> DataFrame:
    """All files of at least most bytes, and of the rest a sample that is even over the logarithm of size."""
    from pyspark.sql import Window

    large = files.where(F.col("file_len") >= most)
    bucket = F.floor(8 * F.log2("file_len"))
    rest = files.where((F.col("file_len") >= least) & (F.col("file_len") < most)).withColumn("bucket", bucket)
    order = Window.partitionBy("bucket").orderBy(F.xxhash64("path", F.lit(seed)))
    turn = rest.withColumn("turn", F.row_number().over(order)).orderBy("turn", F.xxhash64("path", F.lit(seed))).limit(wanted)
    return large.unionByName(turn.select(*files.columns))

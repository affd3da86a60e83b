"""Registered queries over parsed tables: what a user does with the rows, and streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from spectext.functions import surface
from spectext.plans.pruning import pruned_columns
from spectext.plans.queries_parse import parsed, query, schema_of
from spectext.sources.corpus import rendered
from spectext.sources.datasource import load, register
from spectext.sources.dialect import Dialect
from spectext.streaming import tail as streams


def cents(name: str):
    return F.round(F.col(name) * 100).cast("long")


def _sql(name: str, text: str, tables: list[str]) -> None:
    """The same text for both engines, over views of parsed tables, each with the columns that the plan reads."""

    @query(name, text)
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        wanted = pruned_columns(spark, text, {t: schema_of(spark, sf_dir, t) for t in tables})
        for t in tables:
            parsed(spark, sf_dir, t, wanted[t]).createOrReplaceTempView(t)
        return spark.sql(text)


@query("scan_project_filter", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_quantity > 45 AND l_returnflag = 'R'")
def _scan(spark, sf_dir):
    return parsed(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey", "l_quantity", "l_returnflag"]).where("l_quantity > 45 and l_returnflag = 'R'").drop("l_returnflag")


@query("scan_early_filter", "SELECT o_orderkey FROM orders WHERE o_orderstatus = 'F'")
def _early(spark, sf_dir):
    """The filter runs in the workers, before rows leave them."""
    import pyarrow.compute as pc

    from spectext.operators.records import read_spectext

    schema = schema_of(spark, sf_dir, "orders")
    return read_spectext(spark, rendered(spark, sf_dir, "orders"), Dialect(), schema, columns=["o_orderkey", "o_orderstatus"], row_filter=lambda b: pc.equal(b.column("o_orderstatus"), "F")).select("o_orderkey")


_sql("join_inner", "SELECT n_name, r_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY n_name, r_name", ["customer", "nation", "region"])
_sql("join_star", "SELECT n_name, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name", ["lineitem", "orders", "customer", "nation"])
_sql("join_left_outer", "SELECT c_custkey, count(o_orderkey) AS n FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey", ["customer", "orders"])
_sql("join_full_outer", "SELECT count(*) AS n, count(s_suppkey) AS s, count(c_custkey) AS c FROM supplier FULL OUTER JOIN customer ON s_suppkey = c_custkey", ["supplier", "customer"])


@query("join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
def _semi(spark, sf_dir):
    late = parsed(spark, sf_dir, "orders", ["o_custkey", "o_orderstatus"]).where("o_orderstatus = 'P'")
    return parsed(spark, sf_dir, "customer", ["c_custkey"]).join(late, F.col("c_custkey") == F.col("o_custkey"), "left_semi")


@query("join_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def _anti(spark, sf_dir):
    return parsed(spark, sf_dir, "customer", ["c_custkey"]).join(parsed(spark, sf_dir, "orders", ["o_custkey"]), F.col("c_custkey") == F.col("o_custkey"), "left_anti")


_sql("join_range", "SELECT p_partkey, count(*) AS n FROM part JOIN nation ON p_size BETWEEN n_nationkey AND n_nationkey + 2 GROUP BY p_partkey", ["part", "nation"])


@query("join_asof", "SELECT o_orderkey, e.ts AS last_ts FROM orders ASOF LEFT JOIN events e ON o_orderdate + INTERVAL 1 DAY >= e.ts")
def _asof(spark, sf_dir):
    """The latest event up to a day after each order: both sides in one window, by day first, so that no task holds all."""
    orders = parsed(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.expr("o_orderdate + interval 1 day").alias("at"))
    events = parsed(spark, sf_dir, "events", ["ts"])
    day = lambda c: F.date_trunc("day", c)
    both = orders.select("o_orderkey", "at", F.lit(None).cast("timestamp_ntz").alias("ts")).unionByName(events.select(F.lit(None).cast("long").alias("o_orderkey"), F.col("ts").alias("at"), "ts"))
    near = both.withColumn("near", F.max("ts").over(Window.partitionBy(day(F.col("at"))).orderBy("at").rangeBetween(Window.unboundedPreceding, Window.currentRow)))
    days = both.groupBy(day(F.col("at")).alias("day")).agg(F.max("ts").alias("last"))
    earlier = days.select("day", F.max("last").over(Window.orderBy("day").rowsBetween(Window.unboundedPreceding, -1)).alias("earlier"))
    found = near.where("o_orderkey is not null").join(earlier, day(F.col("at")) == F.col("day"))
    return found.select("o_orderkey", F.coalesce("near", "earlier").alias("last_ts"))


_sql("agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, min(l_quantity) AS lo, max(l_quantity) AS hi, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag, l_linestatus", ["lineitem"])
_sql("agg_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority), ())", ["orders"])
_sql("agg_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)", ["orders"])
_sql("agg_cube", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)", ["lineitem"])
_sql("agg_having", "SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey HAVING count(*) > 15", ["orders"])


@query("agg_pivot", "SELECT o_orderpriority, count(*) FILTER (WHERE o_orderstatus = 'F') AS f, count(*) FILTER (WHERE o_orderstatus = 'O') AS o, count(*) FILTER (WHERE o_orderstatus = 'P') AS p FROM orders GROUP BY o_orderpriority")
def _pivot(spark, sf_dir):
    out = parsed(spark, sf_dir, "orders", ["o_orderpriority", "o_orderstatus"]).groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).count().na.fill(0)
    return out.select("o_orderpriority", *(F.col(c).alias(c.lower()) for c in "FOP"))


@query("agg_collect", "SELECT n_regionkey, list_sort(list(n_name)) AS names FROM nation GROUP BY n_regionkey")
def _collect(spark, sf_dir):
    return parsed(spark, sf_dir, "nation").groupBy("n_regionkey").agg(F.array_sort(F.collect_list("n_name")).alias("names"))


_sql("window_rank", "SELECT o_orderkey, rank() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC) AS r, dense_rank() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC) AS d FROM orders", ["orders"])
_sql("window_lag_lead", "SELECT event_id, lag(event_type) OVER (PARTITION BY user_id ORDER BY event_id) AS before, lead(event_type) OVER (PARTITION BY user_id ORDER BY event_id) AS after FROM events", ["events"])
_sql("window_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n FROM events", ["events"])
_sql("window_top_per_group", "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS rn FROM orders) t WHERE rn <= 2", ["orders"])
_sql("setop_union", "SELECT c_nationkey AS k FROM customer UNION SELECT s_nationkey FROM supplier", ["customer", "supplier"])
_sql("setop_intersect", "SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier", ["customer", "supplier"])
_sql("setop_except_all", "SELECT l_suppkey AS k FROM lineitem EXCEPT ALL SELECT s_suppkey FROM supplier", ["lineitem", "supplier"])
_sql("sort_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25", ["orders"])
_sql("string_fn", "SELECT c_custkey, upper(c_mktsegment) AS u, length(c_name) AS n, replace(c_name, '#', '-') AS r, substr(c_name, 1, 8) AS s, concat(c_mktsegment, '/', c_name) AS j FROM customer", ["customer"])
_sql("math_fn", "SELECT s_suppkey, CAST(floor(s_acctbal) AS BIGINT) AS f, CAST(ceil(s_acctbal) AS BIGINT) AS c, abs(s_acctbal) AS a, s_suppkey % 7 AS m FROM supplier", ["supplier"])


@query("date_fn", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_trunc('month', o_orderdate)::DATE AS first_day FROM orders")
def _dates(spark, sf_dir):
    at = F.col("o_orderdate")
    return parsed(spark, sf_dir, "orders", ["o_orderkey", "o_orderdate"]).select("o_orderkey", F.year(at).cast("long").alias("y"), F.month(at).cast("long").alias("m"), F.trunc(at, "month").alias("first_day"))


@query("json_fn", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def _json(spark, sf_dir):
    return parsed(spark, sf_dir, "events", ["event_id", "props"]).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("array_map_fn", "SELECT doc_id, len(string_split(text, ' ')) AS n_words, list_max(list_transform(string_split(text, ' '), lambda w: length(w))) AS longest FROM documents")
def _arrays(spark, sf_dir):
    words = F.split("text", " ", -1)
    return parsed(spark, sf_dir, "documents", ["doc_id", "text"]).select("doc_id", F.size(words).cast("long").alias("n_words"), F.array_max(F.transform(words, F.length)).cast("long").alias("longest"))


@query("utf8_fn", "SELECT doc_id, strlen(text) AS n_bytes FROM documents WHERE strlen(text) <> length(text)")
def _utf8(spark, sf_dir):
    docs = parsed(spark, sf_dir, "documents", ["doc_id", "text"]).where(F.is_valid_utf8("text"))
    return docs.where(F.octet_length("text") != F.length("text")).select("doc_id", F.octet_length("text").cast("long").alias("n_bytes"))


@query("udf_split_record", "SELECT r_regionkey, r_name FROM region")
def _split(spark, sf_dir):
    lines = spark.read.text(rendered(spark, sf_dir, "region"))
    fields = surface.split_record("value")
    return lines.select(fields.alias("f")).select(F.col("f")[0].cast("int").alias("r_regionkey"), F.col("f")[1].alias("r_name"))


@query("udtf_split_text", "SELECT n_nationkey, n_name FROM nation")
def _udtf(spark, sf_dir):
    surface.register(spark)
    spark.read.option("wholetext", True).text(rendered(spark, sf_dir, "nation")).createOrReplaceTempView("nation_text")
    return spark.sql("SELECT CAST(t.fields[0] AS INT) AS n_nationkey, t.fields[1] AS n_name FROM nation_text, LATERAL split_text(value, 3) t")


@query("datasource_batch", "SELECT event_id, user_id, event_type FROM events")
def _source(spark, sf_dir):
    """Byte chunks are stitched by a job, and the ranges it proves are the partitions of the scan."""
    schema = schema_of(spark, sf_dir, "events")
    return load(spark, rendered(spark, sf_dir, "events"), Dialect(), schema, 1 << 16).select("event_id", "user_id", "event_type")


def _stream(spark: SparkSession, sf_dir: str) -> DataFrame:
    return streams.tail(spark, rendered(spark, sf_dir, "events"), Dialect(), schema_of(spark, sf_dir, "events"))


@query("stream_tail_events", "SELECT event_id, ts, user_id, value FROM events")
def _tail(spark, sf_dir):
    return streams.drain(_stream(spark, sf_dir).select("event_id", "ts", "user_id", "value"))


@query("stream_tumbling", "SELECT date_trunc('hour', ts) AS hour, event_type, count(*) AS n FROM events GROUP BY 1, 2")
def _tumbling(spark, sf_dir):
    timed = _stream(spark, sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))
    out = streams.drain(streams.tumbling(timed, by=F.col("event_type")), "update")
    return out.select(F.col("window.start").cast("timestamp_ntz").alias("hour"), "event_type", "n")


@query("stream_sliding", "SELECT start, count(*) AS n FROM (SELECT unnest([time_bucket(INTERVAL 30 MINUTE, ts), time_bucket(INTERVAL 30 MINUTE, ts) - INTERVAL 30 MINUTE]) AS start FROM events) GROUP BY start")
def _sliding(spark, sf_dir):
    timed = _stream(spark, sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))
    return streams.drain(streams.sliding(timed), "update").select(F.col("window.start").cast("timestamp_ntz").alias("start"), "n")


@query("stream_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events), s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM g) SELECT user_id, min(ts) AS began, count(*) AS n FROM s GROUP BY user_id, no")
def _session(spark, sf_dir):
    """Times stay without a zone: a session's zone would move its gaps where clocks change."""
    return streams.all_sessions(_stream(spark, sf_dir).select("user_id", "ts"))


@query("stream_dedup", "SELECT DISTINCT user_id, event_type FROM events")
def _dedup(spark, sf_dir):
    """Keys seen within the watermark once; over one batch of all rows, as distinct."""
    timed = _stream(spark, sf_dir).withColumn("ts", F.col("ts").cast("timestamp"))
    return streams.drain(streams.distinct_within(timed, ["user_id", "event_type"], "3650 days").select("user_id", "event_type"))


__all__ = ["cents"]

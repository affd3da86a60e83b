"""Which columns of its tables a SQL text reads: scans that run in workers are opaque to the planner."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.types import StructType

from spectext.sources.shared import shared_path

_empty: dict[tuple, str] = {}


def pruned_columns(spark: SparkSession, text: str, tables: dict[str, StructType]) -> dict[str, list[str]]:
    """Columns by table, in schema order, at least one each.

    The text is planned over empty Parquet tables of the same schemas, and the planner's own scans say what
    they would read. Views of these names are replaced.
    """
    for name, schema in tables.items():
        key = (spark.sparkContext.applicationId, name, schema.json())
        if key not in _empty:
            _empty[key] = shared_path(spark, f"empty-{name}")
            spark.createDataFrame([], schema).write.parquet(_empty[key])
        spark.read.schema(schema).parquet(_empty[key]).createOrReplaceTempView(name)
    places = {_empty[spark.sparkContext.applicationId, n, s.json()].rpartition("/")[2]: n for n, s in tables.items()}
    read: dict[str, set[str]] = {name: set() for name in tables}
    leaves = spark.sql(text)._jdf.queryExecution().sparkPlan().collectLeaves()
    for i in range(leaves.size()):
        leaf = leaves.apply(i)
        if leaf.nodeName().startswith("Scan"):
            root = leaf.relation().location().rootPaths().apply(0).getName()
            read[places[root]].update(leaf.requiredSchema().fieldNames())
    return {name: [c for c in schema.names if c in read[name]] or schema.names[:1] for name, schema in tables.items()}

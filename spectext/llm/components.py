"""Connected components of undirected edges by alternating star contractions.

Each step is two joins and two aggregations over the edges, all keyed by node, and
is written to the shared folder. No node's neighbours are gathered in one row, and
the only thing that reaches the driver is a count and a checksum of the edges.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spectext.llm.common import forget, staged


def _star(edges: DataFrame, large: bool) -> DataFrame:
    """Every neighbour that is larger (or not larger) than a node moves to the node's least neighbour."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else edges
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    joined = both.join(least, "a")
    if large:
        out = joined.where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    else:
        out = joined.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b")))
    return out.where("a > b").distinct()


def _mark(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def components(edges: DataFrame, max_steps: int = 60) -> DataFrame:
    """(node, component) for every node with an edge; component: the least node that it reaches.

    edges: two long columns a and b, in either order. Loops and repeats do no harm.
    """
    tidy = edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    now = staged(tidy, "edges")
    mark = _mark(now)
    for _ in range(max_steps):
        if not mark[0]:
            break
        before, now = now, staged(_star(_star(now, large=True), large=False), "edges")
        forget(now.sparkSession, before.staged_at)
        last, mark = mark, _mark(now)
        if mark == last:
            break
    else:
        raise RuntimeError("the contraction hasn't ended")
    return now.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("component"))).distinct()

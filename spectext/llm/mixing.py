"""Operator 6: mixing sources to target weights by iterative proportional fitting.

DataFrame functions only. Documents are summed into cells of source, language and
topic; the cells' token weights are raked until each marginal has its target share;
cells' inclusion probabilities are scaled, at most 1, so that the expected tokens are
the budget; a document is in the sample where a hash of its identifier is below its
cell's probability. Only cells are raked, however large the table or a source is.

Nulls: null sources, languages and topics are values of their own; a null text has 0
tokens; a null doc_id is hashed as such. Repeated rows share one draw. An empty table
gives no row. Where targets can't all be met (a wanted value without tokens), they are
met as far as the data go, and the result says how far off the worst marginal is.
Other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from spectext.llm.common import forget, fresh_names, staged, text_or_empty

DIMENSIONS = ("source", "lang", "topic")
#: Targets where none are given: observed shares to this power, so that small ones gain.
FLATTEN = 0.7
#: Expected tokens of the sample, as a share of all.
BUDGET = 0.8
SEED = 20
#: Raking ends when no marginal is off by this share, or after so many rounds.
TOLERANCE, ROUNDS = 1e-6, 40
#: Cells are broadcast to the documents up to so many, joined by shuffle beyond.
BROADCAST_CELLS = 20_000


def n_tokens(text: Column) -> Column:
    return F.regexp_count(text, F.lit("[^\\x20\\x09-\\x0D]+")).cast("long")


def surface_topic(text: Column, tokens: Column) -> Column:
    """A topic for tables that have none: the text's surface form."""
    lines = F.length(text) - F.length(F.replace(text, F.lit("\n"), F.lit(""))) + 1
    return F.when(tokens < 50, "brief").when(tokens < 12 * lines, "lines").when(tokens >= 2000, "long").otherwise("prose")


def document_rows(documents: DataFrame, topic: Column | None = None) -> DataFrame:
    """doc_id, source, lang, topic, tokens."""
    text = text_or_empty()
    counted = documents.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), n_tokens(text).alias("tokens"), text.alias("_text"), (topic if topic is not None else F.lit(None).cast("string")).alias("_topic"))
    named = F.col("_topic") if topic is not None else surface_topic(F.col("_text"), F.col("tokens"))
    return counted.select("doc_id", "source", "lang", named.alias("topic"), "tokens")


def with_targets(cells: DataFrame, targets: dict[str, dict[str, float]] | None) -> DataFrame:
    """cells with target_<dimension>: the share of tokens wanted for the row's value."""
    for dimension in DIMENSIONS:
        wanted = (targets or {}).get(dimension)
        whole = Window.partitionBy(dimension)
        if wanted is None:
            sums = cells.groupBy(dimension).agg(F.pow(F.sum("tokens").cast("double"), FLATTEN).alias("_t"))
            total = sums.agg(F.sum("_t")).first()[0] or 1.0
            sums = sums.select(F.col(dimension).alias("_v"), (F.col("_t") / total).alias(f"target_{dimension}"))
            cells = cells.join(sums, F.col(dimension).eqNullSafe(F.col("_v"))).drop("_v")
        else:
            share = F.lit(0.0)
            for value, part in wanted.items():
                share = F.when(F.col(dimension).eqNullSafe(F.lit(value)), F.lit(float(part))).otherwise(share)
            cells = cells.withColumn(f"target_{dimension}", F.when(F.sum("tokens").over(whole) > 0, share).otherwise(0.0))
    return cells


def marginal_error(cells: DataFrame) -> float:
    """The largest difference of a marginal's share from its target, over all dimensions."""
    off = 0.0
    for dimension in DIMENSIONS:
        sums = cells.groupBy(dimension).agg(F.sum("w").alias("w"), F.first(f"target_{dimension}").alias("t"))
        off = max(off, sums.agg(F.max(F.abs(F.col("w") - F.col("t")))).first()[0] or 0.0)
    return off


def rake(cells: DataFrame) -> DataFrame:
    """cells with w: token mass that meets the targets' marginals, and marginal_error, what is left to the worst. cells: tokens and target_*."""
    now, off = staged(cells.withColumn("w", F.col("tokens").cast("double")), "cells"), 0.0
    for _ in range(0, ROUNDS, 4):
        before = now
        for _ in range(4):
            for dimension in DIMENSIONS:
                held = F.sum("w").over(Window.partitionBy(dimension))
                now = now.withColumn("w", F.when(held > 0, F.col("w") * F.col(f"target_{dimension}") / held).otherwise(0.0))
        now = staged(now, "cells")
        forget(now.sparkSession, before.staged_at)
        off = marginal_error(now)
        if off < TOLERANCE:
            break
    return now.withColumn("marginal_error", F.lit(off))


def calibrate(raked: DataFrame, budget: float) -> DataFrame:
    """raked with probability: at most 1, in proportion to w / tokens, expecting budget x all tokens."""
    rate = F.when(F.col("tokens") > 0, F.col("w") / F.col("tokens")).otherwise(0.0)
    rated = raked.withColumn("rate", rate)
    wanted = budget * float(raked.agg(F.sum("tokens")).first()[0] or 0)
    scale = wanted
    for _ in range(60):  # each round caps at least one more cell, or ends
        capped = F.col("rate") * scale >= 1
        full, open_ = rated.agg(F.sum(F.when(capped, F.col("tokens"))), F.sum(F.when(~capped, F.col("tokens") * F.col("rate")))).first()
        if not open_ or (full or 0) >= wanted:
            break
        last, scale = scale, (wanted - (full or 0)) / open_
        if abs(scale - last) <= 1e-12 * scale:
            break
    # Cells without tokens cost nothing, and stay whole.
    return rated.withColumn("probability", F.when(F.col("tokens") > 0, F.least(F.lit(1.0), F.col("rate") * scale)).otherwise(1.0)).drop("rate")


def rated_cells(rows: DataFrame, targets: dict[str, dict[str, float]] | None, budget: float) -> DataFrame:
    """Each cell of rows with its weight, inclusion probability and the raking's marginal_error; names end in an underscore."""
    cells = staged(rows.groupBy(*DIMENSIONS).agg(F.sum("tokens").alias("tokens")), "cells")
    rated = staged(calibrate(rake(with_targets(cells, targets)), budget), "cells")
    rated = rated.select(*(F.col(d).alias(f"{d}_") for d in DIMENSIONS), F.col("w").alias("weight_"), F.col("probability").alias("probability_"), F.col("marginal_error").alias("marginal_error_"))
    return F.broadcast(rated) if rated.count() <= BROADCAST_CELLS else rated


def draw(doc_id: Column) -> Column:
    """A document's place in [0, 1), by its identifier alone."""
    return F.shiftrightunsigned(F.xxhash64(doc_id.cast("long"), F.lit(SEED)), 11) / F.lit(float(1 << 53))


def mix(documents: DataFrame, targets: dict[str, dict[str, float]] | None = None, budget: float = BUDGET, topic: Column | None = None) -> DataFrame:
    """One row per document: its cell, tokens, the cell's share of the mix, probability, kept, and the raking's marginal_error."""
    rows = staged(document_rows(documents, topic), "mix-rows")
    rated = rated_cells(rows, targets, budget)
    same = F.lit(True)
    for d in DIMENSIONS:
        same = same & F.col(d).eqNullSafe(F.col(f"{d}_"))
    joined = rows.join(rated, same)
    return joined.select("doc_id", *DIMENSIONS, "tokens", F.col("weight_").alias("weight"), F.col("probability_").alias("probability"), (draw(F.col("doc_id")) < F.col("probability_")).alias("kept"), F.col("marginal_error_").alias("marginal_error"))


def mixed_documents(documents: DataFrame, targets: dict[str, dict[str, float]] | None = None, budget: float = BUDGET) -> DataFrame:
    """The rows of documents in the sample; same columns, which may have any names.

    Every row is judged by its own cell, so rows of one doc_id in different cells may fare differently;
    rows that are equal share their lot. A null doc_id is hashed as such; a null text has no tokens, and
    a cell without tokens stays whole. An empty table gives none.
    """
    rated = rated_cells(document_rows(documents), targets, budget)
    names = fresh_names(documents, "cell", *rated.columns)
    rated = rated.toDF(*names[1:])
    text = text_or_empty()
    tokens = n_tokens(text)
    cell = F.struct(F.col("source").cast("string").alias("source"), F.col("lang").cast("string").alias("lang"), surface_topic(text, tokens).alias("topic"))
    same = F.lit(True)
    for d, name in zip(DIMENSIONS, names[1:], strict=False):
        same = same & F.col(names[0])[d].eqNullSafe(F.col(name))
    joined = documents.withColumn(names[0], cell).join(rated, same)
    return joined.where(draw(F.col("doc_id")) < F.col(names[5])).select(*documents.columns)

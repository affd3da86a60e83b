"""The merge: which attempt of each chunk is right, proved by where records begin and end."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from itertools import groupby

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spectext.sources.dialect import CHOICE_SCHEMA, ParseError

#: An attempt that was made again from a known start has this number.
REPAIR = 100
NAMES = [c.split()[0] for c in CHOICE_SCHEMA.split(", ")]

#: Parses a chunk again from a cursor: (chunk with cursor, whether to drop bad records) -> attempts, the last one the best.
Repair = Callable[[dict, bool], list[dict]]


def walk(rows: Iterable[dict], repair: Repair, skipping: bool = False, cursor: int | None = None) -> Iterator[dict]:
    """The attempts of one file that are right, with source; rows come in order of chunk and attempt.

    cursor: where the first record begins, if the rows aren't a file's from its start.
    The cursor is the end of the last record taken. A chunk that ends before it owns nothing.
    Otherwise the attempt that begins at it is right: one that succeeded before one that failed,
    then the least. Where none does, the chunk is parsed again from the cursor, and so on through
    the chunks behind it until a stored attempt fits again. A failure ends the file, or, when
    skipping, is parsed again without the records at fault.
    """
    for tried in _by_chunk(rows):
        if cursor is None:
            cursor = next((r["first_pos"] for r in tried if r["start_state"] == "known"), 0)
        if cursor >= tried[0]["hi"]:
            continue
        fits = [r for r in tried if r["outcome"] != "no_record" and r["first_pos"] == cursor]
        if fits:
            best = dict(min(fits, key=lambda r: (r["outcome"] != "ok", r["attempt_no"])), source="attempt")
        elif any(r["start_state"] == "known" and r["outcome"] == "no_record" and r["first_pos"] == cursor for r in tried):
            continue
        else:
            best = dict(repair(dict(tried[0], cursor=cursor), False)[-1], source="repaired")
        if best["outcome"] == "rejected" and skipping:
            best = dict(repair(dict(tried[0], cursor=cursor), True)[-1], source="repaired")
        if best["outcome"] == "no_record":
            continue
        yield best
        if best["outcome"] != "ok":
            return
        cursor = best["end_pos"]


def linked_walks(rows: Iterable[dict]) -> Iterator[tuple[int, int | None]]:
    """(segment, guess) of the walks that make up one file; a guess of None where no walk begins at the cursor.

    rows: segment, guess, hi, first_pos (the walk's cursor before, None where no record begins in the segment), end_pos
    (behind) and outcome of every walk, in order of segments. A failure ends the file.
    """
    cursor = 0
    for segment, walks in groupby(rows, key=lambda r: r["segment"]):
        walks = list(walks)
        if segment and cursor >= walks[0]["hi"]:
            continue
        right = walks[0] if not segment else next((w for w in walks if w["first_pos"] == cursor), None)
        yield segment, right and right["guess"]
        if right is None or right["outcome"] != "ok":
            return
        cursor = right["end_pos"]


def _by_chunk(rows: Iterable[dict]) -> Iterator[list[dict]]:
    held: list[dict] = []
    for row in rows:
        if held and row["chunk_no"] != held[0]["chunk_no"]:
            yield held
            held = []
        held.append(row)
    if held:
        yield held


def chain(attempts: DataFrame) -> DataFrame:
    """Successes, and where files' records begin, with linked: whether one begins where the one before it ended.

    A success in a chunk that an earlier record reaches beyond owns nothing: it is left out, so that its
    end can't hide what follows. That the running end may be such a phantom's own does no harm: what is
    left out wrongly breaks the next link. Where all links hold and the last end is the file's, the
    successes that are left are the whole file, by induction from its start.
    """
    ok, known = F.col("outcome") == "ok", F.col("start_state") == "known"
    some = attempts.where(ok | known).withColumn("reach", F.when(ok, F.col("end_pos")).when(F.col("outcome") == "no_record", F.col("first_pos")))
    file = Window.partitionBy("file_id").orderBy("chunk_no", "attempt_no")
    before = F.max("reach").over(file.rowsBetween(Window.unboundedPreceding, -1))
    left = some.withColumn("before", before).where(F.col("before").isNull() | (F.col("before") < F.col("hi")) | known).drop("before")
    last = F.lag("reach").over(file)
    starts = F.when(last.isNull(), known).otherwise(F.col("first_pos") == last)
    return left.withColumn("linked", F.coalesce(starts & F.col("reach").isNotNull(), F.lit(False)))


def broken_files(linked: DataFrame) -> DataFrame:
    """file_id of the files whose chain doesn't hold."""
    per_file = linked.groupBy("file_id").agg(F.min("linked").alias("whole"), (F.max("reach") >= F.max("file_len")).alias("ended"))
    return per_file.where(~(F.col("whole") & F.coalesce("ended", F.lit(False)))).select("file_id")


def chosen(linked: DataFrame) -> DataFrame:
    """CHOICE rows of files whose chain holds."""
    return linked.where("outcome = 'ok'").withColumn("source", F.lit("attempt")).select(*NAMES)


def first_error(choices: DataFrame) -> ParseError | None:
    """The failed choice of the least file and chunk."""
    row = choices.where("err_code is not null").select(F.min(F.struct("file_id", "chunk_no", "path", "err_pos", "err_code", "err_msg")).alias("e")).first()
    e = row["e"] if row else None
    return ParseError(e["path"], e["chunk_no"], e["err_pos"], e["err_code"], e["err_msg"] or "") if e else None

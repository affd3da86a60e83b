"""Operator 4: main text of pages, with the templates of each site removed.

Every element's subtree is hashed: its tag, names and whole content. Spark counts, per
host, on how many pages with different main parts each hash occurs, and subtrees that
recur on many of them are site template and deleted from the whole page. In what is left
the main part is the article or main element, or what stands for one; where too few pages
of a host are known for its templates to show, menus, forms, notices, comments and the
like still go by element, role and name. Copies of one article count once, so a text that
was published many times isn't taken for a template.

Counts are sums over (host, hash), partly made before the shuffle. A host's templates
are few, whatever its pages: each is on a fixed share of its main parts or more. The time
of a page is linear in its length, whatever its markup.

Nulls: a null html gives an empty text; a null url has an empty host; a null page_id stays.
Repeated rows each give a row; an empty table none. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spectext.llm.common import staged
from spectext.llm.html_tree import Page
from spectext.llm.url_filter import host_of

#: Different main parts of a host on which a subtree must be, as a number and as a share,
#: by whether the page marks its main part or all of it has to serve as one.
LEAST_PARTS, MARKED_SHARE, BODY_SHARE = 8, 0.5, 0.25
#: Templates are broadcast up to so many (8 bytes and a host each), joined by shuffle beyond.
BROADCAST_TEMPLATES = 100_000

RESULT_SCHEMA = "page_id long, url string, text string, n_chars long"


def _pages(pages: DataFrame) -> DataFrame:
    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), host_of(F.col("url").cast("string")).alias("host"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))


def subtrees(pages: DataFrame) -> DataFrame:
    """host, part (hash of the main part's text), marked, hashes (of the page's distinct subtrees, but for those around the main part)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts, marks, hashes = [], [], []
            for source in batch.column(1):
                page = Page(source.as_py())
                dropped, root, marked = page.analysed()
                found = page.subtree_hashes()
                around, up = {0}, root
                while up > 0:
                    around.add(up)
                    up = page.parent[up]
                parts.append(xxhash.xxh64_intdigest(page.text(root, dropped).encode("utf-8", "surrogatepass")) - (1 << 63))
                marks.append(marked)
                hashes.append(sorted({h for i, h in enumerate(found) if h and i not in around and page.tag[i] not in ("html", "body")}))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(parts, pa.int64()), pa.array(marks, pa.bool_()), pa.array(hashes, pa.list_(pa.int64()))], names=["host", "part", "marked", "hashes"])

    return _pages(pages).select("host", "html").mapInArrow(run, "host string, part long, marked boolean, hashes array<long>")


def site_templates(found: DataFrame) -> DataFrame:
    """host, hash of the subtrees that recur on many different main parts of the host."""
    parts = staged(found.groupBy("host", "part", "marked").agg(F.first("hashes").alias("hashes")), "main-parts")
    hosts = parts.groupBy("host", "marked").agg(F.count("*").alias("n_parts"))
    counts = parts.select("host", "marked", F.explode("hashes").alias("hash")).groupBy("host", "marked", "hash").agg(F.count("*").alias("n")).where(F.col("n") >= LEAST_PARTS)
    share = F.when(F.col("marked"), MARKED_SHARE).otherwise(BODY_SHARE)
    return counts.join(hosts, ["host", "marked"]).where(F.col("n") >= share * F.col("n_parts")).select("host", "hash").distinct()


def main_text(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page."""
    templates = staged(site_templates(subtrees(pages)), "templates")
    by_host = templates.groupBy("host").agg(F.collect_set("hash").alias("templates"))
    few = templates.count() <= BROADCAST_TEMPLATES

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = []
            for source, gone in zip(batch.column(2), batch.column(3).to_pylist(), strict=True):
                page = Page(source.as_py())
                dropped, root, _ = page.analysed(page.recurring(page.subtree_hashes(), set(gone)) if gone else None)
                texts.append(page.text(root, dropped))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    joined = _pages(pages).join(F.broadcast(by_host) if few else by_host, "host", "left")
    return joined.select("page_id", "url", "html", "templates").mapInArrow(run, RESULT_SCHEMA)

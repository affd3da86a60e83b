"""Operator 9: SimHash near duplicates by meet-in-the-middle ball hashing.

Two fingerprints within an even radius r share a point within r / 2 of both. So each
distinct fingerprint emits all points of its ball of half the radius; those that meet
at a point are within r of each other. A point holds at most as many distinct
fingerprints as such a ball has points (65 for radius 2), however many documents
there are, so no group grows with the data. Every member is tied to the least of its
point, which keeps all that is connected, and the ties are verified and contracted.

Nulls: a null text is empty: fingerprint zero, linked like any other. Documents with
a null doc_id get the component of their fingerprint's other documents, or null.
Repeated rows each give a row. An empty table gives none. Other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spectext.llm.common import fresh_names, staged, text_or_empty
from spectext.llm.components import components
from spectext.llm.tokens import let_go

SEED = 42
#: Shingles that are hashed at once: bounds memory for very long texts.
SLICE = 1 << 18


def shingle_hashes(text: str, words: int, seed: int = SEED) -> Iterator[np.ndarray]:
    """XXH64 of every run of ``words`` words, repeats included, in slices."""
    from xxhash import xxh64_intdigest

    # bytes.lower() folds A-Z alone; bytes.split() cuts at \x20 and \x09-\x0D alone.
    parts = text.encode("utf-8", "surrogatepass").lower().split()
    if not parts:
        return
    n = max(1, len(parts) - words + 1)
    for at in range(0, n, SLICE):
        some = parts[at : min(at + SLICE, n) + words - 1]
        runs = zip(*(some[k:] for k in range(words)), strict=False) if len(parts) >= words else [some]
        yield np.array([xxh64_intdigest(s, seed) for s in map(b" ".join, runs)], dtype="<u8")


def fingerprint(text: str, words: int) -> int:
    """64 bits: 1 where over half of the shingles' hashes have a 1."""
    total, ones = 0, np.zeros(64, dtype=np.int64)
    for hashes in shingle_hashes(text, words):
        total += len(hashes)
        ones += np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > total, bitorder="little").view("<u8")[0]) if total else 0


def fingerprints(documents: DataFrame, words: int = 3) -> DataFrame:
    """doc_id, fp (the fingerprint's 64 bits as a signed long)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([fingerprint(t.as_py(), words) for t in batch.column(1)], dtype=np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    return documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text")).mapInArrow(run, "doc_id long, fp long")


def masks(half: int) -> Column:
    """All longs of at most half bits."""
    found = [sum(1 << b for b in bits) for k in range(half + 1) for bits in combinations(range(64), k)]
    return F.array(*(F.lit(m - (1 << 64) if m >= 1 << 63 else m).cast("long") for m in found))


def ball(fp: str, half: int) -> Column:
    """All values within half bits of fp."""
    return F.transform(masks(half), lambda m: F.col(fp).bitwiseXOR(m))


def links(nodes: DataFrame, radius: int = 2) -> DataFrame:
    """Ties (a, b) that connect all nodes (rep, fp; distinct fp) within the radius, each verified."""
    if radius % 2 or not 0 < radius <= 4:
        raise ValueError("an even radius of 2 or 4 is wanted: within odd ones, not all that meet are linked")
    from pyspark.sql import Window

    emitted = nodes.select("rep", F.explode(ball("fp", radius // 2)).alias("point"))
    met = emitted.select(F.col("rep").alias("a"), F.min("rep").over(Window.partitionBy("point")).alias("b"))
    pairs = met.where("a <> b").distinct()
    left = nodes.select(F.col("rep").alias("a"), F.col("fp").alias("fp_a"))
    right = nodes.select(F.col("rep").alias("b"), F.col("fp").alias("fp_b"))
    both = pairs.join(left, "a").join(right, "b")
    return both.where(F.bit_count(F.col("fp_a").bitwiseXOR(F.col("fp_b"))) <= radius).select("a", "b")


def simhash_components(documents: DataFrame, words: int = 3, radius: int = 2) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id (the least doc_id reachable)."""
    docs = staged(fingerprints(documents, words), "fingerprints")
    nodes = staged(docs.groupBy("fp").agg(F.min("doc_id").alias("rep")), "nodes")
    found = components(links(nodes.where("rep is not null"), radius))
    classes = nodes.join(found.withColumnRenamed("node", "rep"), "rep", "left")
    classes = classes.select("fp", F.coalesce("component", "rep").alias("component_id"))
    return docs.join(classes, "fp").select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


#: Blocks that a text is put in, each with a least shingle hash and a fingerprint of its own.
BLOCKS = 6
#: Bits of a block's fingerprint: its ball of radius 1 has 33 points.
BLOCK_BITS = 32
#: Least hashes of a text's shingles, each under another mixing: the blocks' keys and the sketch.
SKETCH = 16
#: Pairs whose sketches agree in fewer places are given up: at a similarity of 0.8 that is a chance of some 2 in a million.
AGREE = 5
#: Longs of a text's parity bits.
PARITY_LONGS = 8
#: Documents of one fingerprint that stand at its points themselves; beyond, its least one does, and they meet in parts of so many.
NODE_DOCS = 4096
#: Pairs that are compared with one copy of a document's text.
PAIRS_A_COPY = 64


def mixed(hashes: np.ndarray, number: int) -> np.ndarray:
    """Another 64-bit hash of 64-bit hashes, for each number. Multipliers and shifts are fixed values of a public finaliser."""
    h = hashes + np.uint64((number + 1) * 0x9E3779B97F4A7C15 & 0xFFFFFFFFFFFFFFFF)
    h ^= h >> np.uint64(30)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(31))


def word_fingerprints(text: str, blocks: int = BLOCKS) -> list[int]:
    """A signed 32-bit fingerprint per block over the words that have a letter or digit, repeats included."""
    from collections import Counter

    from xxhash import xxh64_intdigest

    tally = Counter(w for w in text.encode("utf-8", "surrogatepass").lower().split() if any(map(str.isalnum, w.decode("utf-8", "surrogatepass"))))
    if not tally:
        return [0] * blocks
    hashes = np.array([xxh64_intdigest(w, SEED) for w in tally], dtype=np.uint64)
    weights = np.fromiter(tally.values(), dtype=np.float32)
    out: list[int] = []
    for number in range(-(-blocks // 2)):
        ones = np.zeros(64)
        for at in range(0, len(hashes), SLICE):
            ones += weights[at : at + SLICE] @ np.unpackbits(mixed(hashes[at : at + SLICE], number).view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
        out += np.packbits(2 * ones > weights.sum(dtype=np.float64), bitorder="little").view("<i4").tolist()
    return out[:blocks]


def distinct_hashes(text: str, words: int) -> np.ndarray:
    """Hashes of the text's different shingles, in order."""
    held = [np.unique(h) for h in shingle_hashes(text, words)]
    return held[0] if len(held) == 1 else np.unique(np.concatenate(held)) if held else np.zeros(0, dtype=np.uint64)


def shingle_sketch(text: str, words: int) -> tuple[int, list[int], list[int]]:
    """(number of different shingles, the least of their hashes under each of SKETCH mixings, their parity bits)."""
    hashes = distinct_hashes(text, words)
    if not len(hashes):
        return 0, [], []
    least = np.array([mixed(hashes, 100 + k).min() for k in range(SKETCH)], dtype=np.uint64)
    return len(hashes), least.view(np.int64).tolist(), parities(hashes)


def parities(hashes: np.ndarray) -> list[int]:
    """PARITY_LONGS longs; each bit is the parity of the hashes that fall on it. Two sets differ in at least as many members as bits."""
    odd = np.bincount((mixed(hashes, 200) % np.uint64(64 * PARITY_LONGS)).astype(np.int64), minlength=64 * PARITY_LONGS) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<i8").tolist()


def shingle_set(text: str, words: int) -> set[bytes]:
    parts = text.encode("utf-8", "surrogatepass").lower().split()
    return {b" ".join(parts[i : i + words]) for i in range(max(1, len(parts) - words + 1))} if parts else set()


def jaccard(x: set, y: set) -> float:
    both = len(x & y)
    return both / (len(x) + len(y) - both) if x or y else 1.0


def similarity(a: str, b: str, words: int = 5) -> float:
    """Jaccard similarity of the sets of word shingles."""
    return jaccard(shingle_set(a, words), shingle_set(b, words))


def _keyed(documents: DataFrame) -> DataFrame:
    """key, text: the key is the doc_id where it is one document's alone.

    A null or repeated doc_id gives way to a hash of it and the text, of at least 2^62, so that
    different texts stay apart, and rows that are equal in both count as one document.
    """
    given = documents.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    unclear = staged(given.groupBy("doc_id").agg(F.count("*").alias("n")).where("n > 1 or doc_id is null").select(F.col("doc_id").alias("unclear"), F.lit(True).alias("stand_in")), "unclear-ids")
    if unclear.isEmpty():
        return given.select(F.col("doc_id").alias("key"), "text")
    joined = given.join(unclear, F.col("doc_id").eqNullSafe(F.col("unclear")), "left")
    return joined.select(F.when(F.col("stand_in"), stand_in(F.col("doc_id"), F.col("text"))).otherwise(F.col("doc_id")).alias("key"), "text")


def stand_in(doc_id: Column, text: Column) -> Column:
    return F.xxhash64(doc_id, text).bitwiseAND(F.lit((1 << 63) - 1)).bitwiseOR(F.lit(1 << 62))


#: Identifiers of candidates are broadcast up to so many (8 bytes each), joined by shuffle beyond.
BROADCAST_IDS = 1_000_000


def near_duplicates(documents: DataFrame, least: float = 0.8, words: int = 5, exact: bool = False) -> DataFrame:
    """(doc_id, component) of documents with a partner of at least that similarity; component: the least doc_id that they reach.

    First most links are found cheaply: a text is put in several blocks, each named by the least of its
    shingles' hashes under another mixing. Within a block every distinct fingerprint of words emits its ball
    of radius 1; what meets at a point, or has one fingerprint, is ordered by other least hashes, and each
    document is tied to the least and, where that leaves them in different classes, to the one before it. Ties
    whose counts or sketches speak against them go; each other one counts only if the whole texts' shingles are
    as similar as is wanted. Then _missed gives all pairs of different classes that can be as similar, so that
    no link between classes is lost.

    exact: candidates are all pairs that share one of the shingle hashes that two such texts must share;
    the work grows with the square of the documents that share a shingle. The tests measure against it.

    Documents without words are near no others. A null or repeated doc_id is replaced, as _keyed says.
    """
    given = _keyed(documents)
    if exact:
        pairs = staged(_prefix_pairs(given, least, words), "candidates")
        return components(_alike(pairs, given, least, words)).withColumnRenamed("node", "doc_id")
    marks = staged(_marks(given, words), "marks")
    ties = staged(_ties(marks), "candidates")
    pairs = staged(_promising(ties.where("first").select("a", "b"), marks, least), "candidates")
    classes = staged(components(staged(_alike(pairs, given, least, words), "links")), "classes")
    pairs = staged(_promising(_between(ties.where("not first").select("a", "b"), classes), marks, least), "candidates")
    classes = _joined(classes, pairs, given, least, words)
    missed = staged(_missed(given, marks, classes, least, words), "missed")
    return _joined(classes, missed, given, least, words).withColumnRenamed("node", "doc_id")


def _joined(classes: DataFrame, pairs: DataFrame, given: DataFrame, least: float, words: int) -> DataFrame:
    """The classes, contracted by those of the pairs that are as similar as is wanted."""
    if pairs.isEmpty():
        return classes
    more = staged(_alike(pairs, given, least, words), "links")
    if more.isEmpty():
        return classes
    ties = classes.select(F.col("node").alias("a"), F.col("component").alias("b"))
    return staged(components(ties.unionByName(more)), "classes")


def _between(pairs: DataFrame, classes: DataFrame) -> DataFrame:
    """The pairs that aren't of one class."""
    for side in "ab":
        pairs = pairs.join(classes.select(F.col("node").alias(side), F.col("component").alias(f"of_{side}")), side, "left")
    return pairs.where(F.coalesce("of_a", "a") != F.coalesce("of_b", "b")).select("a", "b")


def _marks(given: DataFrame, words: int) -> DataFrame:
    """key, n (different shingles), mins (the sketch), bits (parities), fps (a fingerprint a block) of texts with words."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        let_go()
        for batch in batches:
            keys, counts, mins, bits, fps = [], [], [], [], []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                whole = text.as_py()
                n, sketch, odd = shingle_sketch(whole, words)
                if n:
                    keys.append(key)
                    counts.append(n)
                    mins.append(sketch)
                    bits.append(odd)
                    fps.append(word_fingerprints(whole))
            kinds = [pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.list_(pa.int32())]
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip([keys, counts, mins, bits, fps], kinds, strict=True)], names=["key", "n", "mins", "bits", "fps"])

    return given.mapInArrow(run, "key long, n long, mins array<long>, bits array<long>, fps array<int>")


def _tidy(pairs: DataFrame) -> DataFrame:
    return pairs.where("a <> b").groupBy(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).agg(F.max("first").alias("first"))


def _ties(marks: DataFrame) -> DataFrame:
    """Candidate pairs (a > b) of documents that meet in the balls of a block, some for each document of a meeting; first: b is a meeting's least."""
    from pyspark.sql import Window

    # A block's name, its fingerprint, and the least hashes by which those that meet are ordered.
    parts = [F.struct(F.get("mins", F.lit(k)).alias("x"), F.get("fps", F.lit(k)).alias("fp"), *(F.get("mins", F.lit(k + i)).alias(f"o{i}") for i in (1, 2, 3))) for k in range(BLOCKS)]
    prints = marks.select("key", F.explode(F.array(*parts)).alias("p")).select("key", "p.*")
    nodes = prints.groupBy("x", "fp").agg(F.min("key").alias("rep"), F.count("*").alias("docs"))
    # Only texts that share a block's name can meet: the others emit nothing.
    shared = prints.groupBy("x").agg(F.count("*").alias("n")).where("n > 1").select("x")
    nodes = staged(nodes.join(shared, "x", "left_semi"), "nodes")
    members = staged(prints.join(nodes, ["x", "fp"]), "members")

    flips = F.array(F.lit(0), *(F.lit((1 << b) - (1 << 32 if b == 31 else 0)) for b in range(BLOCK_BITS)))
    emitted = nodes.select("x", "fp", F.explode(F.transform(flips, lambda m: F.col("fp").bitwiseXOR(m.cast("int")))).alias("variant"))
    emitted = emitted.select(F.xxhash64("x", "variant").alias("meeting"), "x", "fp")
    # A point of a block is in the balls of at most 33 fingerprints, whatever the data.
    met = emitted.withColumn("n", F.count("*").over(Window.partitionBy("meeting"))).where("n > 1").drop("n")

    named = ["meeting", "key", "o1", "o2", "o3"]
    standing = members.where((F.col("docs") <= NODE_DOCS) | (F.col("key") == F.col("rep")))
    at_points = met.join(standing, ["x", "fp"]).select(*named)
    part = F.pmod(F.xxhash64("key"), F.ceil(F.col("docs") / NODE_DOCS))
    at_nodes = members.where("docs > 1").select(F.xxhash64("x", "fp", part).alias("meeting"), *named[1:])
    groups = at_points.unionByName(at_nodes)
    order = Window.partitionBy("meeting").orderBy("o1", "o2", "o3", "key")
    whole = Window.partitionBy("meeting")
    tied = groups.select("key", F.lag("key").over(order).alias("last"), F.min("key").over(whole).alias("first"))
    both = F.array(F.struct(F.col("first").alias("b"), F.lit(True).alias("first")), F.struct(F.col("last").alias("b"), F.lit(False).alias("first")))
    ties = tied.select(F.col("key").alias("a"), F.explode(both).alias("t")).select("a", "t.*").where("b is not null")
    to_rep = members.where(F.col("docs") > NODE_DOCS).select(F.col("key").alias("a"), F.col("rep").alias("b"), F.lit(True).alias("first"))
    return _tidy(ties.unionByName(to_rep))


def _prefix_pairs(given: DataFrame, least: float, words: int) -> DataFrame:
    """All pairs that share one of their n - ceil(least n) + 1 least shingle hashes, as any two of that similarity do."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keys, found = [], []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                held = [np.unique(h) for h in shingle_hashes(text.as_py(), words)]
                if held:
                    hashes = np.unique(np.concatenate(held))
                    some = hashes[: len(hashes) - int(np.ceil(least * len(hashes) - 1e-9)) + 1].view(np.int64)
                    keys += [key] * len(some)
                    found.append(some)
            yield pa.RecordBatch.from_arrays([pa.array(keys, pa.int64()), pa.array(np.concatenate(found) if found else [], pa.int64())], names=["key", "shingle"])

    marked = staged(given.mapInArrow(run, "key long, shingle long"), "prefixes")
    both = marked.withColumnRenamed("key", "a").join(marked.withColumnRenamed("key", "b"), "shingle")
    return both.where("a > b").select("a", "b").distinct()


#: Parts that a count of shingles is made in, and bits of a shingle's hash that it looks at.
COUNT_PARTS, CODE_BITS = 1024, 42
#: Of a text's shingles, those that are counted: the least hashes, some more than must be compared.
COUNTED = 0.3
#: Frequent shingles at most, the most frequent ones.
MOST_FREQUENT = 1_000_000


def _codes(hashes: np.ndarray) -> np.ndarray:
    return hashes >> np.uint64(64 - CODE_BITS)


def _frequent(given: DataFrame, classes: DataFrame, words: int) -> np.ndarray:
    """Codes of shingles that several classes have, by the least document of each. Whatever they are, no pair is lost: they only come last in an order.

    Codes are dealt in parts, as bytes of 4 a shingle, so that counting moves little.
    """
    low = CODE_BITS - 10
    rest = np.uint64((1 << low) - 1)

    def dealt(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = []
            for text in batch.column(0):
                hashes = distinct_hashes(text.as_py(), words)
                found.append(_codes(hashes[: int(COUNTED * len(hashes)) + 1]))
            codes = np.sort(np.concatenate(found)) if found else np.zeros(0, dtype=np.uint64)
            parts, starts = np.unique(codes >> np.uint64(low), return_index=True)
            blobs = [p.astype("<u4").tobytes() for p in np.split(codes & rest, starts[1:])] if len(parts) else []
            yield pa.RecordBatch.from_arrays([pa.array(parts.astype(np.int32)), pa.array(blobs, pa.binary())], names=["part", "codes"])

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from itertools import groupby

        rows = ((p, c.as_buffer()) for batch in batches for p, c in zip(batch.column(0).to_pylist(), batch.column(1), strict=True))
        for part, group in groupby(rows, key=lambda r: r[0]):
            codes, n = np.unique(np.concatenate([np.frombuffer(c, "<u4") for _, c in group]), return_counts=True)
            codes, n = codes[n > 1].astype(np.int64) | part << low, n[n > 1]
            yield pa.RecordBatch.from_arrays([pa.array(codes), pa.array(n.astype(np.int64))], names=["code", "n"])

    def packed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([batch.column(0).to_numpy().astype("<u8").tobytes()], pa.binary())], names=["codes"])

    others = classes.where("node <> component").select(F.col("node").alias("key"))
    firsts = given.join(F.broadcast(others) if others.count() <= BROADCAST_IDS else others, "key", "left_anti")
    parts = firsts.select("text").mapInArrow(dealt, "part int, codes binary").repartition(min(COUNT_PARTS, max(1, given.sparkSession.sparkContext.defaultParallelism * 4)), "part")
    counts = staged(parts.sortWithinPartitions("part").mapInArrow(counted, "code long, n long"), "counts")
    held = bound = 0
    for n, codes in sorted(((min(r["n"], 1000), r["codes"]) for r in counts.groupBy(F.least("n", F.lit(1000)).alias("n")).agg(F.count("*").alias("codes")).collect()), reverse=True):
        held += codes
        if held > MOST_FREQUENT:
            break
        bound = n
    rows = counts.where(F.col("n") >= bound).select("code").mapInArrow(packed, "codes binary").collect() if bound else []
    return np.sort(np.concatenate([np.frombuffer(r["codes"], "<u8") for r in rows])) if rows else np.zeros(0, dtype=np.uint64)


def _missed(given: DataFrame, marks: DataFrame, classes: DataFrame, least: float, words: int) -> DataFrame:
    """All pairs (a > b) of different classes that can be as similar as is wanted.

    Two such texts share one of the first n - ceil(least n) + 1 of their shingles in any order that is the same
    for all; here frequent shingles come last. Shingles whose documents are one class are left out first, so a
    large group costs no pairs of its own. The pair's sizes, what its texts have behind the shared shingle, and
    their parity bits, which differ in no more places than the sets in members, must leave room for the similarity.
    """
    frequent = given.sparkSession.sparkContext.broadcast(_frequent(given, classes, words))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        late = frequent.value
        for batch in batches:
            found: list[tuple[int, int, np.ndarray]] = []
            for key, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                hashes = distinct_hashes(text.as_py(), words)
                n = len(hashes)
                if n:
                    if len(late):
                        codes = _codes(hashes)
                        at = np.minimum(np.searchsorted(late, codes), len(late) - 1)
                        hashes = hashes[np.argsort(late[at] == codes, kind="stable")]
                    found.append((key, n, hashes[: n - int(np.ceil(least * n - 1e-9)) + 1].view(np.int64)))
            sizes = np.array([len(f[2]) for f in found], dtype=np.int64)
            keys, counts = (np.repeat(np.array([f[k] for f in found], dtype=np.int64), sizes) for k in (0, 1))
            places = np.concatenate([np.arange(k) for k in sizes]) if found else sizes
            shingles = np.concatenate([f[2] for f in found]) if found else sizes
            yield pa.RecordBatch.from_arrays([pa.array(v, pa.int64()) for v in (keys, counts, places, shingles)], names=["key", "n", "place", "shingle"])

    marked = staged(given.mapInArrow(run, "key long, n long, place long, shingle long"), "prefixes")
    few = classes.count() <= BROADCAST_IDS
    of = classes.select(F.col("node").alias("key"), "component")
    marked = marked.join(F.broadcast(of) if few else of, "key", "left").withColumn("component", F.coalesce("component", "key"))
    spread = marked.groupBy("shingle").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("shingle")
    spread = staged(spread, "spread")
    shared = staged(marked.join(F.broadcast(spread) if spread.count() <= BROADCAST_IDS else spread, "shingle", "left_semi"), "shared")
    shared = shared.join(marks.select("key", "bits").dropDuplicates(["key"]), "key")
    left, right = (shared.select("shingle", *(F.col(c).alias(f"{c}_{side}") for c in ("key", "n", "place", "component", "bits"))) for side in "ab")
    both_n = F.col("n_a") + F.col("n_b")
    fits = (F.least("n_a", "n_b") >= least * F.greatest("n_a", "n_b") - 1e-9) & (F.least(F.col("n_a") - F.col("place_a"), F.col("n_b") - F.col("place_b")) >= least / (1 + least) * both_n - 1e-6)
    fits &= _near_enough(least)
    both = left.join(right, (left["shingle"] == right["shingle"]) & (F.col("key_a") > F.col("key_b")) & (F.col("component_a") != F.col("component_b")) & fits)
    return both.select(F.col("key_a").alias("a"), F.col("key_b").alias("b")).distinct()


def _near_enough(least: float) -> Column:
    """Whether the parity bits of two texts (n_a, bits_a, n_b, bits_b) differ in no more places than their sets may in members."""
    differ = sum((F.bit_count(F.get("bits_a", F.lit(k)).bitwiseXOR(F.get("bits_b", F.lit(k)))) for k in range(PARITY_LONGS)), F.lit(0))
    return differ <= (1 - least) / (1 + least) * (F.col("n_a") + F.col("n_b")) + 1e-6


def _promising(pairs: DataFrame, marks: DataFrame, least: float) -> DataFrame:
    """Pairs that can be as similar as is wanted: their shingle counts and parities allow it, and their sketches agree in AGREE places."""
    for side in "ab":
        pairs = pairs.join(marks.select(F.col("key").alias(side), *(F.col(c).alias(f"{c}_{side}") for c in ("n", "mins", "bits"))), side)
    alike = F.size(F.filter(F.zip_with("mins_a", "mins_b", lambda x, y: x == y), lambda same: same))
    return pairs.where((F.least("n_a", "n_b") >= least * F.greatest("n_a", "n_b")) & (alike >= AGREE) & _near_enough(least)).select("a", "b")


def _alike(pairs: DataFrame, given: DataFrame, least: float, words: int) -> DataFrame:
    """The pairs (a, b) whose whole texts are as similar as is wanted.

    a has a bounded number of ties, so its text goes with each. b may be the least of very many: its
    text is copied once for every PAIRS_A_COPY of them, and those are dealt over the copies.
    """
    copies = F.ceil(F.count("*") / PAIRS_A_COPY).cast("int")
    wanted = staged(pairs.groupBy("b").agg(copies.alias("copies")), "partners")
    ids = staged(pairs.select("a").union(wanted.select("b")).distinct().withColumnRenamed("a", "key"), "candidate-ids")
    few = ids.count() <= BROADCAST_IDS
    texts = given.join(F.broadcast(ids) if few else ids, "key", "left_semi").dropDuplicates(["key"])
    texts = staged(texts, "candidate-texts")
    dealt = pairs.join(wanted, "b").select("a", "b", F.pmod(F.xxhash64("a"), F.col("copies")).cast("int").alias("copy"))
    left = dealt.join(texts.withColumnRenamed("key", "a"), "a").select("b", "copy", "a", "text")
    right = wanted.join(texts.withColumnRenamed("key", "b"), "b")
    right = right.select("b", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("copy"), F.lit(None).cast("long").alias("a"), "text")

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """A copy of b's text comes first, then its partners."""
        last: set[bytes] = set()
        for batch in batches:
            out: list[tuple[int, int]] = []
            for b, a, text in zip(batch.column(0).to_pylist(), batch.column(2).to_pylist(), batch.column(3), strict=True):
                found = shingle_set(text.as_py(), words)
                if a is None:
                    last = found
                elif jaccard(found, last) >= least:
                    out.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in out], pa.int64()) for k in (0, 1)], names=["a", "b"])

    together = left.unionByName(right).repartition("b", "copy").sortWithinPartitions("b", "copy", F.col("a").asc_nulls_first())
    return together.mapInArrow(verify, "a long, b long")


def without_near_duplicates(documents: DataFrame) -> DataFrame:
    """documents with one row of each group of near duplicates, the least doc_id's; same columns.

    Nulls and ties: a null text is empty and near no other; rows with a null or repeated doc_id are told
    apart by their texts and rank behind all others; rows equal in doc_id and text stay or go together.
    An empty table gives none. Other columns may have any names.
    """
    (name,) = fresh_names(documents, "gone")
    gone = staged(near_duplicates(documents).where("doc_id <> component").select(F.col("doc_id").alias(name)), "gone")
    doc_id = F.col("doc_id").cast("long")
    left = documents.join(gone, doc_id == F.col(name), "left_anti")
    replaced = gone.where(F.col(name) >= 1 << 62)
    return left if replaced.isEmpty() else left.join(replaced, stand_in(doc_id, text_or_empty()) == F.col(name), "left_anti")

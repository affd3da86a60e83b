from __future__ import annotations

import hashlib
import random
import re

import xxhash
from pyspark.sql import functions as F

from spectext.llm import simhash
from spectext.llm.components import components
from spectext.llm.exact_dedup import StreamingExactDedup, distinct_documents, exact_dedup
from spectext.llm.simhash import fingerprint, near_duplicates, similarity, simhash_components, without_near_duplicates, word_fingerprints


def test_exact_dedup_by_brute_force(spark, docs, odd, none):
    for df in (docs, odd):
        groups: dict[str, list] = {}
        for r in df.collect():
            groups.setdefault(re.sub(r"[\x20\x09-\x0D]", "", r["text"] or ""), []).append((-len(r["text"] or ""), r["doc_id"] is None, r["doc_id"]))
        want = []
        for text, rows in groups.items():
            best = min(rows)
            want += [(d, best[2], len(rows), hashlib.sha256(text.encode()).hexdigest()) for _, _, d in rows]
        out = exact_dedup(df)
        got = [(r["doc_id"], r["keep_id"], r["group_size"], r["text_sha256"]) for r in out.collect()]
        order = lambda rows: sorted(rows, key=str)
        assert order(got) == order(want)
        assert out.where("kept").count() == len(groups)
    assert exact_dedup(none).collect() == []


def test_state_lasts(spark, docs):
    """A second run on the same state meets what the first one saw."""
    dedup = StreamingExactDedup(spark)
    rows = docs.limit(50).select("doc_id", F.lit(3).cast("long").alias("n_chars"), F.sha2("text", 256).alias("digest"), F.lit("f").alias("file"), F.col("doc_id").alias("row"))
    first = {r["digest"]: r["group_size"] for r in dedup.add(rows).collect()}
    again = dedup.add(rows.withColumn("doc_id", F.col("doc_id") + 1000))
    assert {r["digest"]: r["group_size"] for r in again.collect()} == {d: 2 * n for d, n in first.items()}
    assert all(r["best"]["doc_id"] < 1000 for r in again.collect())


def test_bytes_of_earlier_runs_are_compared(spark, tmp_path):
    """Under a digest that different texts share, hits on rows of an earlier run are told apart by their bytes."""
    def table(name, rows):
        path = f"file://{tmp_path}/{name}.parquet"
        spark.createDataFrame(rows, "doc_id long, text string").coalesce(1).write.parquet(path)
        return spark.read.parquet(path)

    weak = lambda text: F.length(text).cast("string")
    dedup = StreamingExactDedup(spark)
    first = exact_dedup(table("first", [(1, "abc"), (2, "a b c"), (3, "abd")]), dedup, weak)
    assert {r["doc_id"]: (r["keep_id"], r["group_size"]) for r in first.collect()} == {1: (2, 2), 2: (2, 2), 3: (3, 1)}
    second = exact_dedup(table("second", [(4, "a b d"), (5, "xyz")]), dedup, weak)
    assert {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"]) for r in second.collect()} == {1: (2, 2, False), 2: (2, 2, True), 3: (4, 2, False), 4: (4, 2, True), 5: (5, 1, True)}


def test_distinct_documents_with_clashing_names(spark, tmp_path):
    path = f"file://{tmp_path}/clash.parquet"
    names = "_metadata string, file string, row long, _file string, _row long, _stay_file string, stay_file string, stay_row long, best string"
    spark.createDataFrame([(1, "x y", *["m"] * 2, 1, "f", 1, "s", "s", 1, "b"), (2, "xy", *["m"] * 2, 1, "f", 1, "s", "s", 1, "b")], f"doc_id long, text string, {names}").write.parquet(path)
    docs = spark.read.parquet(path)
    for df in (docs, docs.withColumn("more", F.lit(1)), spark.createDataFrame(docs.collect(), docs.schema)):
        out = distinct_documents(df)
        assert out.columns == df.columns and [r["doc_id"] for r in out.collect()] == [1]


def test_components_by_brute_force(spark):
    draw = random.Random(3)
    for n, m in ((40, 25), (60, 59), (30, 0)):
        edges = [(draw.randrange(n), draw.randrange(n)) for _ in range(m)] if m != 59 else [(i, i + 1) for i in range(59)]
        parent = list(range(n))

        def find(i):
            while parent[i] != i:
                i = parent[i]
            return i

        for a, b in edges:
            x, y = find(a), find(b)
            parent[max(x, y)] = min(x, y)
        want = {i: find(i) for a, b in edges if a != b for i in (a, b)}
        got = components(spark.createDataFrame(edges, "a long, b long"))
        assert {r["node"]: r["component"] for r in got.collect()} == want


def brute_fingerprint(text):
    words = text.encode().lower().split()
    if not words:
        return 0
    shingles = [b" ".join(words[i : i + 3]) for i in range(len(words) - 2)] or [b" ".join(words)]
    hashes = [xxhash.xxh64_intdigest(s, 42) for s in shingles]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash_by_brute_force(docs, odd, none):
    for df in (docs, odd):
        rows = [(r["doc_id"], brute_fingerprint(r["text"] or "")) for r in df.collect()]
        fps = sorted({f for _, f in rows})
        group = {f: f for f in fps}

        def find(f):
            while group[f] != f:
                f = group[f]
            return f

        for i, a in enumerate(fps):
            for b in fps[:i]:
                if (a ^ b).bit_count() <= 2:
                    group[find(a)] = find(b)
        least: dict[int, int] = {}
        for d, f in rows:
            if d is not None:
                least[find(f)] = min(least.get(find(f), d), d)
        want = sorted(((str(d), f"{f:016x}", least.get(find(f))) for d, f in rows), key=str)
        got = sorted(((str(r["doc_id"]), r["fingerprint"], r["component_id"]) for r in simhash_components(df).collect()), key=str)
        assert got == want
    assert simhash_components(none).collect() == []


def test_planted_links(spark):
    base = [f"w{i}" for i in range(400)]
    near = [*base[:399], "other"]
    texts = [(10, " ".join(base)), (11, " ".join(near)), (12, " ".join(f"v{i}" for i in range(400))), (13, " ".join(base[:200]))]
    assert (fingerprint(texts[0][1], 3) ^ fingerprint(texts[1][1], 3)).bit_count() <= 2
    df = spark.createDataFrame(texts, "doc_id long, text string")
    assert {r["doc_id"]: r["component_id"] for r in simhash_components(df).collect()} == {10: 10, 11: 10, 12: 12, 13: 13}
    assert similarity(texts[0][1], texts[1][1]) >= 0.8 > similarity(texts[0][1], texts[3][1])
    assert {(r["doc_id"], r["component"]) for r in near_duplicates(df).collect()} == {(10, 10), (11, 10)}


def test_near_duplicates_that_fail_their_representative(spark):
    """The least document of a fingerprint has the words of the others in another order, so only the others are alike."""
    draw = random.Random(9)
    words = [f"w{i}" for i in range(300)]
    shuffled = draw.sample(words, len(words))
    copy = [*words[:150], words[151], words[150], *words[152:]]
    rows = [(1, " ".join(shuffled)), (2, " ".join(words)), (3, " ".join(copy)), (4, " ".join(draw.sample(words, len(words))))]
    assert len({tuple(word_fingerprints(t)) for _, t in rows}) == 1 and rows[1][1] != rows[2][1]
    assert similarity(rows[1][1], rows[2][1]) >= 0.8 > max(similarity(rows[0][1], rows[k][1]) for k in (1, 2, 3))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {(r["doc_id"], r["component"]) for r in near_duplicates(df).collect()} == {(2, 2), (3, 2)}


def test_near_duplicate_recall_just_above_the_bound(spark):
    """Word swaps that leave a similarity of 0.8 to 0.85, in texts of 80 to 150 words."""
    draw = random.Random(11)
    vocabulary = [f"{a}{b}{c}" for a in "bdfgklmn" for b in "aeiou" for c in "rstvxz"]
    rows, pairs = [], 0
    while pairs < 150:
        words = draw.choices(vocabulary, k=draw.randint(80, 150))
        edited = list(words)
        for at in draw.sample(range(len(words)), draw.randint(1, 4)):
            edited[at] = draw.choice(vocabulary)
        if 0.8 <= similarity(" ".join(words), " ".join(edited)) < 0.85:
            rows += [(2 * pairs, " ".join(words)), (2 * pairs + 1, " ".join(edited))]
            pairs += 1
    got = {(r["doc_id"], r["component"]) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert sum((2 * k + 1, 2 * k) in got for k in range(pairs)) >= 0.97 * pairs


def test_near_duplicate_recall_on_tables(spark):
    """Against the exact way, which shares no candidate step: nearly all classes, and no false one."""
    for sf, least in (("0.01", 1.0), ("0.1", 0.97)):
        docs = distinct_documents(spark.read.parquet(f"/root/testdata/sf{sf}/documents.parquet"))
        want = {(r["doc_id"], r["component"]) for r in near_duplicates(docs, exact=True).collect()}
        got = {(r["doc_id"], r["component"]) for r in near_duplicates(docs).collect()}
        assert want and got <= want and len(got & want) >= least * len(want), sf


def test_exact_way_by_brute_force(spark):
    draw = random.Random(6)
    words = [f"w{i}" for i in range(12)]
    rows = [(i, " ".join(draw.choice(words) if draw.random() < 0.03 else words[k % 12] for k in range(draw.randint(0, 40)))) for i in range(60)]
    parent = list(range(60))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    linked = set()
    for i, a in rows:
        for j, b in rows[:i]:
            if a.split() and b.split() and similarity(a, b) >= 0.8:
                linked |= {i, j}
                x, y = find(i), find(j)
                parent[max(x, y)] = min(x, y)
    got = {r["doc_id"]: r["component"] for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), exact=True).collect()}
    assert linked and got == {i: find(i) for i in linked}


def test_large_groups_in_parts(spark, monkeypatch):
    """A fingerprint of more documents than stand at its points: they meet in parts, and each with the least one."""
    monkeypatch.setattr(simhash, "NODE_DOCS", 4)
    monkeypatch.setattr(simhash, "PAIRS_A_COPY", 3)
    words = [f"w{i}" for i in range(300)]
    rows = [(i, " ".join([*words[: 2 * i], words[2 * i + 1], words[2 * i], *words[2 * i + 2 :]])) for i in range(60)]
    df = spark.createDataFrame([*rows, (100, "something else altogether here")], "doc_id long, text string")
    assert {(r["doc_id"], r["component"]) for r in near_duplicates(df).collect()} == {(i, 0) for i in range(60)}


def test_repeated_and_null_ids_lose_no_text(spark):
    """Different texts under one doc_id, of which one has a near copy; nulls; clashing columns."""
    words = [f"w{i}" for i in range(80)]
    text, near, other = " ".join(words), " ".join([*words[:40], "new", *words[41:]]), " ".join(f"v{i}" for i in range(80))
    rows = [(1, text, "a"), (5, near, "b"), (5, other, "c"), (None, near + " end", "d"), (None, None, "e"), (7, "", "f"), (8, "", "g")]
    df = spark.createDataFrame(rows, "doc_id long, text string, gone string")
    assert sorted(r["gone"] for r in without_near_duplicates(df).collect()) == ["a", "c", "e", "f", "g"]
    assert without_near_duplicates(df).columns == df.columns


def test_no_link_hangs_on_the_ties(spark, monkeypatch):
    """Links that no tie has found, from a large class, between classes and at the bound, with frequent shingles: as by brute force."""
    draw = random.Random(12)
    words = [f"w{i}" for i in range(60)]
    rows = [(i, " ".join(draw.choice(words) if draw.random() < 0.02 else words[(k + i % 3) % 60] for k in range(draw.randint(40, 60)))) for i in range(90)]
    want = {(r["doc_id"], r["component"]) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), exact=True).collect()}
    df = spark.createDataFrame(rows, "doc_id long, text string")
    whole = simhash._ties
    for ties in (whole, lambda marks: whole(marks).where("a % 2 = 0"), lambda marks: whole(marks).where("false")):
        monkeypatch.setattr(simhash, "_ties", ties)
        got = {(r["doc_id"], r["component"]) for r in near_duplicates(df).collect()}
        assert len(want) > 20 and got == want


def test_shared_passages_make_no_candidates(spark, monkeypatch):
    """Passages in four texts each, which no sample of rows shows to be frequent: no pair of them is compared, and the classes are the exact way's."""
    draw = random.Random(13)
    word = lambda: "".join(draw.choices("abcdefghijklmnopqrstuvwxyz", k=7))
    rows = []
    for group in range(20):
        passage = [word() for _ in range(20)]
        rows += [(10 * group + k, " ".join([*(word() for _ in range(60)), *passage, *(word() for _ in range(60))])) for k in range(4)]
    rows.append((1000, rows[0][1] + " end"))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = {(r["doc_id"], r["component"]) for r in near_duplicates(df, exact=True).collect()}
    compared, whole = [], simhash._alike
    monkeypatch.setattr(simhash, "_alike", lambda pairs, *more: compared.extend((r["a"], r["b"]) for r in pairs.collect()) or whole(pairs, *more))
    assert {(r["doc_id"], r["component"]) for r in near_duplicates(df).collect()} == want == {(0, 0), (1000, 0)}
    assert set(compared) == {(1000, 0)}


def test_parity_bits_bound_the_difference():
    draw = random.Random(14)
    for size in (1, 3, 40, 700, 5000):
        words = [draw.randrange(10**6) for _ in range(size)]
        for changed in (0, 1, size // 10, size):
            x, y = (" ".join(f"w{w}" for w in some) for some in (words, [draw.randrange(10**6) for _ in range(changed)] + words[changed:]))
            p, q = (simhash.shingle_sketch(t, 5)[2] for t in (x, y))
            apart = sum(((a ^ b) & (1 << 64) - 1).bit_count() for a, b in zip(p, q, strict=True))
            assert apart <= len(simhash.shingle_set(x, 5) ^ simhash.shingle_set(y, 5))

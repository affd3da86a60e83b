from __future__ import annotations

import random
import zlib
from functools import lru_cache

import numpy as np
from spectext import _tokenizer_assets
import pytest
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from spectext.llm import rans
from spectext.llm.packing import best_fit_decreasing, pack_documents
from spectext.llm.token_counts import MARK, PieceTrie, token_counts, unigram_pieces
from spectext.llm.token_output import read_segments, token_output, write_segments
from spectext.llm.tokens import encoder


@lru_cache
def library(name):
    """The library itself, as a reader of the contract would call it."""
    return Tokenizer.from_file(_tokenizer_assets.path(name))


def library_ids(name, text):
    return np.array(library(name).encode(text, add_special_tokens=False).ids, "<u4")


@pytest.mark.parametrize("name", ["byte_bpe_50k.json", "word_bpe_49k.json"])
def test_word_cache_is_exact(name, docs):
    e, draw = encoder(name), random.Random(1)
    texts = [r[0] for r in docs.select("text").collect()]
    parts = ["a", "É", " ", "  ", "\n", "\n\n", ".", "$$$", "'s", "9", "İ", "ß", "ª", "́", " ", "\x01", "\x02!", "<|endoftext|>", "<|", "w.\nWord", "word "]
    texts += ["".join(draw.choice(parts) for _ in range(draw.randint(1, 40))) for _ in range(1500)]
    for text in [*texts, "", " ", "a ", " a", "a  b c", "a <|endoftext|> b", "a<|startoftext|>b <|endoftext|>", "<|ENDOFTEXT|> a"]:
        assert np.array_equal(np.frombuffer(e.encode(text), "<u2"), library_ids(name, text)), repr(text)
    assert {50256, 49407} & set(library_ids(name, "a <|endoftext|> b").tolist())


def test_added_tokens_in_documents_and_at_cuts(spark):
    """Added tokens count as one id in both contracts, also where a window ends."""
    texts = ["one <|endoftext|> two", "x " * 4095 + "<|endoftext|> y", "x " * 4096 + "<|endoftext|>", "<|endoftext|>" * 5000]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    written = {r["doc_id"]: (r["n_tokens"], r["ids_crc32"]) for r in token_output(spark, df).collect()}
    packed: dict[int, list] = {}
    for r in pack_documents(df).collect():
        packed.setdefault(r["doc_id"], []).append((r["start"], r["length"], r["ids_crc32"]))
    for doc, text in enumerate(texts):
        ids = np.append(library_ids("byte_bpe_50k.json", text), 0).astype("<u4")
        assert written[doc] == (len(ids), zlib.crc32(ids.tobytes()))
        ids = np.append(library_ids("word_bpe_49k.json", text), 2).astype("<u4")
        assert sorted(packed[doc]) == [(a, len(ids[a : a + 4096]), zlib.crc32(ids[a : a + 4096].tobytes())) for a in range(0, len(ids), 4096)]


@pytest.mark.parametrize("n", [0, 1, 2, 127, 128, 3000, 70_001])
@pytest.mark.parametrize("kind", ["zipf", "flat", "one"])
def test_rans_round_trip(n, kind):
    draw = np.random.default_rng(n)
    ids = {"zipf": np.minimum(draw.zipf(1.3, n), 65535), "flat": draw.integers(0, 65536, n), "one": np.full(n, 7)}[kind].astype(np.uint16)
    data = rans.encode_segment(ids, block_ids=20_000)
    assert np.array_equal(rans.decode_segment(data), ids)
    if n > 20_000:
        assert np.array_equal(rans.decode_segment(data, range(1, 2)), ids[20_000:40_000])
    if n:
        with pytest.raises(rans.CorruptSegment):
            rans.decode_segment(data[:-1] + bytes([data[-1] ^ 1]))


def test_rans_checkpoints_decode_alone():
    ids = np.random.default_rng(0).integers(0, 50, 9000).astype(np.uint16)
    table = rans.FrequencyTable.fit(ids)
    ranks = np.searchsorted(table.symbols, ids)
    block = rans.encode_block(ranks, table, every=8)
    slots = np.repeat(np.arange(len(table.freq), dtype=np.uint32), table.freq.astype(np.int64))
    _, lanes, every, at, _, _ = rans._block(memoryview(block))
    assert len(at) > 3
    parts = [rans.decode_block(memoryview(block), table, slots, range(k, k + 1)) for k in range(len(at))]
    assert np.array_equal(np.concatenate(parts), ranks) and len(parts[0]) == lanes * every
    assert np.array_equal(rans.decode_block(memoryview(block), table, slots), ranks)


def truth(rows, name, end):
    return [(d, np.append(library_ids(name, t or ""), end).astype("<u4")) for d, t in rows]


def test_token_output(spark, docs, odd, none):
    for df in (docs, odd):
        rows = sorted(((r["doc_id"], r["text"]) for r in df.collect()), key=lambda r: (r[0] is not None, r[0], r[1] or ""))
        want, at = [], 0
        for d, ids in truth(rows, "byte_bpe_50k.json", 0):
            want.append((d, at, len(ids), zlib.crc32(ids.tobytes())))
            at += len(ids)
        got = sorted((tuple(r) for r in token_output(spark, df).collect()), key=lambda r: r[1])
        assert got == want
    assert token_output(spark, none).collect() == []


def test_many_segments(spark, docs, tmp_path):
    path = f"file://{tmp_path}/segments"
    write_segments(docs, path, "byte_bpe_50k.json", segment_ids=5000)
    assert spark.read.parquet(path).count() > 10
    assert {r["doc_id"]: tuple(r) for r in read_segments(spark, path).collect()} == {r["doc_id"]: tuple(r) for r in token_output(spark, docs).collect()}


def test_best_fit_by_brute_force():
    draw = random.Random(5)
    for _ in range(30):
        lengths = np.array([draw.randint(1, 64) for _ in range(draw.randint(0, 80))])
        sequence, offset, n = best_fit_decreasing(lengths, 64)
        rooms: list[int] = []
        for k in sorted(lengths.tolist(), reverse=True):
            fits = [r for r in rooms if r >= k]
            if fits:
                rooms[rooms.index(min(fits))] -= k
            else:
                rooms.append(64 - k)
        used = [sum(int(x) for x, s in zip(lengths, sequence, strict=True) if s == i) for i in range(n)]
        assert n == len(rooms) and sorted(64 - u for u in used) == sorted(rooms)


def test_packing(docs, odd, none):
    for df in (docs, odd):
        pieces = pack_documents(df).collect()
        have = sorted((ids.tobytes() for _, ids in truth([(r["doc_id"], r["text"]) for r in df.collect()], "word_bpe_49k.json", 2)))
        assert sorted(len(h) // 4 for h in have) == sorted(p["doc_tokens"] for p in pieces if p["start"] == 0)
        assert sum(p["length"] for p in pieces) == sum(len(h) // 4 for h in have)
        crcs = {zlib.crc32(h[4 * a : 4 * (a + 4096)]) for h in have for a in range(0, len(h) // 4, 4096)}
        assert {p["ids_crc32"] for p in pieces} == crcs
        by: dict[int, list] = {}
        for p in pieces:
            by.setdefault(p["sequence_id"], []).append(p)
        for group in by.values():
            at = 0
            for p in sorted(group, key=lambda p: p["offset"]):
                assert p["offset"] == at
                at += p["length"]
            assert at <= 4096
    assert pack_documents(none).collect() == []


def test_fill_does_not_fall_with_the_number_of_blocks(spark):
    """Blocks of a hundredth of a task's pieces are as full as one block: none holds a band of lengths."""
    draw = random.Random(8)
    df = spark.createDataFrame([(i, "x " * draw.randint(0, 500)) for i in range(20_000)], "doc_id long, text string").coalesce(2)
    for block in (1_000_000, 200):
        pieces = pack_documents(df, window=512, block=block)
        tokens, windows = pieces.agg(F.sum("length"), F.countDistinct("sequence_id")).first()
        assert tokens / (512 * windows) >= 0.98, block


def test_token_counts_by_brute_force(docs, odd, none):
    pieces = unigram_pieces()
    byte = min(pieces.values()) - 2.0

    def viterbi(word):
        text, best = MARK + word, [(0.0, 0)]
        for end in range(1, len(text) + 1):
            size = len(text[end - 1].encode())
            options = [(best[end - 1][0] + byte * size, -(-best[end - 1][1]) + size)]
            options += [(best[s][0] + pieces[text[s:end]], best[s][1] + 1) for s in range(end) if text[s:end] in pieces]
            best.append(min(options, key=lambda o: (-o[0], o[1])))
        return best[-1][1]

    known: dict[str, int] = {}
    for df in (docs.limit(60), odd.where("doc_id <> 8 or doc_id is null")):
        texts = sorted(((r["doc_id"] or -1, r["text"] or "") for r in df.collect()))
        want = []
        for d, t in texts:
            for w in t.split():
                known.setdefault(w, viterbi(w))
            want.append((d, len(t.split()), sum(known[w] for w in t.split()), len(t)))
        got = sorted((r["doc_id"] or -1, r["n_words"], r["n_tokens"], r["n_chars"]) for r in token_counts(df).collect())
        assert got == sorted(want)
    assert token_counts(none).collect() == []
    trie = PieceTrie(pieces)
    words = [w for w in known if len(w) < 200] + ["a" * 700, "theé中" * 150]
    assert all(trie.alone(MARK + w) == known.get(w, viterbi(w)) for w in words[-400:])
    assert trie["b" * 100_000] == trie.alone(MARK + "b" * 100_000) and len(trie.children) < 1000
    small = PieceTrie(pieces, limit=50)
    assert all(small[w] == n for w, n in list(known.items())[:500])

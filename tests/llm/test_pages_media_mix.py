from __future__ import annotations

import hashlib
import random
import re
import time
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from spectext.llm import html_text, media
from spectext.llm.html_tree import Page
from spectext.llm.language_id import UNKNOWN, CompressionClassifier, confident_documents, fit, fit_dictionaries, language_id
from spectext.llm.mixing import DIMENSIONS, calibrate, document_rows, mix, mixed_documents, rake, with_targets
from spectext.llm.url_filter import RULES, url_filter

PAGE = """<!doctype html><html><head><title>T</title><style>p{}</style><script>var a="</p>";</script></head><body>
<header class="site"><h1>Site</h1></header><nav><a href="/">Home</a></nav><div class="cookie-notice">We use cookies</div>
<main><article class="post"><header><h1>Title &amp; more</h1></header><p>First <b>bold</b>word&nbsp;here.<br>Next
line.<p>Second unclosed<div class="ad">Buy!</div><ul><li>one<li>two</ul><form>Sign <input></form><aside>Side</aside>
<section id="comments"><article class="comment">Nice!</article></section></article></main>
<div class="sidebar">Links</div><footer>Foot</footer></body></html>"""


def extracted(source: str) -> str:
    page = Page(source)
    dropped, root, _ = page.analysed()
    return page.text(root, dropped)


def test_main_text():
    assert extracted(PAGE) == "Title & more First boldword here. Next line. Second unclosed one two"
    assert extracted("") == "" and extracted("plain &lt;b&gt; text") == "plain <b> text"
    assert extracted("<div hidden>no</div><p style='display: none'>no</p><p>a<!-- c -->b</p") == "ab </p" or extracted("<p>a<!-- c -->b</p>") == "ab"
    assert extracted("<p>" * 3000 + "deep" + "<div>" * 3000 + "er") == "deep er"


def test_pages_hold_their_documents(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    texts = {r["doc_id"]: " ".join(r["text"].split()) for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()}
    for r in html_text.main_text(pages).collect():
        number = int(r["url"].split("://")[1].split("/")[2].split("?")[0].split("#")[0].split(".")[0])
        assert texts[number] in r["text"] and r["n_chars"] == len(r["text"])


def test_site_templates(spark):
    """What recurs on a host in different articles goes; a text that is published many times stays."""
    def page(i, body):
        return (i, "http://a.example/x", f"<article><p>{body}</p><p>Follow us everywhere today</p></article>")

    rows = [page(i, f"own text number {i}") for i in range(12)] + [page(100 + i, "the copied article") for i in range(9)] + [(200, None, None)]
    got = {r["page_id"]: r["text"] for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[3] == "own text number 3" and got[104] == "the copied article" and got[200] == ""
    assert html_text.main_text(spark.createDataFrame([], "page_id long, url string, html string")).collect() == []


def brute_url(url):
    host = path = ""
    if url and "://" in url:
        rest = url.split("://", 1)[1]
        host = rest
        for c in "/?#":
            host = host.split(c, 1)[0]
        path = rest[len(host) :].split("?", 1)[0].split("#", 1)[0]
        host = "".join(c.lower() if "A" <= c <= "Z" else c for c in host)
    best = None
    for rule, verdict in RULES:
        name, _, tail = rule.partition("/")
        if (host == name or host.endswith("." + name)) and path.startswith("/" + tail) and (best is None or len(rule) > len(best[0])):
            best = (rule, verdict)
    return host, path, best


def test_url_rules_and_templates(spark, sf_dir):
    urls = [r["url"] for r in spark.read.parquet(f"{sf_dir}/pages.parquet").collect()]
    urls += [None, "", "no scheme", "http://", "x://NET/", "http://A.Net", "http://a.example.net/en/x?y#z", "http://example.com/de/", "http://badexample.com/de/", "ftp://É.ORG/fr/1", "a://b://c/d", "http://h/a//b/\n/c"]
    bad_host = [f"http://mixed.example/buy/{i}" for i in range(60)] + [f"http://mixed.example/read/{i}" for i in range(60)]
    rows = [(i, u) for i, u in enumerate([*urls, *bad_host])]
    labels = [(i, 1 if "/buy/" in u else 0) for i, u in rows if u and "mixed" in u and i % 2]
    out = url_filter(spark.createDataFrame(rows, "page_id long, url string"), spark.createDataFrame(labels, "label_id long, bad int"), F.col("page_id")).collect()
    assert len(out) == len(rows)
    for r in out:
        host, path, best = brute_url(rows[r["page_id"]][1])
        assert (r["host"], r["path"], r["rule"]) == (host, path, best and best[0])
        if best:
            assert r["verdict"] == best[1]
        else:
            assert r["verdict"] == ("block" if "/buy/" in path else "allow"), r
    assert {r["template"] for r in out if r["host"] == "mixed.example"} == {"/buy/{n}", "/read/{n}"}
    alike = [(i, f"http://h.example/{('en', 'de')[i % 2]}/{i}") for i in range(80)]
    same = url_filter(spark.createDataFrame(alike, "page_id long, url string"), spark.createDataFrame([(i, 0) for i in range(40)], "label_id long, bad int"), F.col("page_id"))
    assert {r["template"] for r in same.collect()} == {"/*/{n}"}
    assert url_filter(spark.createDataFrame([], "page_id long, url string"), spark.createDataFrame([], "label_id long, bad int"), F.col("page_id")).collect() == []


def brute_templates(rows, bad):
    """url -> (template, labels, bad labels): the tree of each host, walked from the root, its merged branches pooled."""
    def lexical(path):
        out = []
        for s in filter(None, path.split("/")):
            out.append("{id}" if re.fullmatch(r"(?=.*[0-9])[0-9a-fA-F-]{12,}", s) else re.sub("[0-9]+", "{n}", s))
        return tuple(out)

    hosts: dict = {}
    for i, u in rows:
        host, path, _ = brute_url(u)
        hosts.setdefault(host, []).append((i, lexical(path)))
    out = {}

    def walk(members, level, spelled):
        ended = [i for i, lex in members if len(lex) < level]
        for i in ended:
            labelled = [bad[j] for j in ended if j in bad]
            out[i] = ("/" + "/".join(spelled), len(labelled), sum(labelled))
        branches: dict = {}
        for i, lex in members:
            if len(lex) >= level:
                branches.setdefault(lex[level - 1], []).append((i, lex))
        count = lambda ms: (len(ms), *(lambda ls: (len(ls), sum(ls)))([bad[i] for i, _ in ms if i in bad]))
        n_all, k_all, b_all = count([m for ms in branches.values() for m in ms])
        merged: dict = {}
        for segment, ms in branches.items():
            n, k, b = count(ms)
            z = 0.0
            if k and k_all - k:
                p = (b_all + 1) / (k_all + 2)
                z = abs(b / k - (b_all - b) / (k_all - k)) / (p * (1 - p) * (1 / k + 1 / (k_all - k))) ** 0.5
            alone = n == n_all or n >= 20 and n >= 0.02 * n_all and z >= 2.6
            merged.setdefault(segment if alone else "*", []).extend(ms)
        for name, ms in merged.items():
            walk(ms, level + 1, [*spelled, name])

    for members in hosts.values():
        walk(members, 1, [])
    return out


def test_url_tree_by_brute_force(spark):
    """Children of branches that were merged are pooled: under * a subtree of both languages stands alone."""
    draw = random.Random(12)
    rows = []
    for i in range(1500):
        host, lang, part = draw.choice(["h.example", "h.example", "g.example"]), draw.choice(["en", "de", "fr", f"x{i % 7}"]), draw.choice(["buy", "read", "read", "see"])
        rows.append((i, f"http://{host}/{lang}/{part}/{draw.choice(['', 'a/', 'b/'])}{i}.html"))
    bad = {i: int("/buy/" in u if draw.random() < 0.95 else draw.random() < 0.5) for i, u in rows if draw.random() < 0.4}
    out = url_filter(spark.createDataFrame(rows, "page_id long, url string"), spark.createDataFrame(list(bad.items()), "label_id long, bad int"), F.col("page_id")).collect()
    want = brute_templates(rows, bad)
    assert {r["page_id"]: r["template"] for r in out} == {i: t for i, (t, _, _) in want.items()}
    by: dict = {}
    for i, u in rows:
        by.setdefault((brute_url(u)[0], want[i][0]), []).append(i)
    for members in by.values():
        labelled = [bad[i] for i in members if i in bad]
        assert {r["n_labelled"] for r in out if r["page_id"] in set(members)} == {len(labelled)}
    assert any(t.startswith("/*/buy/") for t, _, _ in want.values())


def test_pages_odd_rows(spark, tmp_path):
    """Repeated rows, null ids, urls and pages, clashing columns and a very long page, through both operators of pages."""
    long = "<article>" + "<p>" + "word " * 400_000 + "</p></article>"
    rows = [(1, "http://a/x", "<p>one</p>"), (1, "http://a/x", "<p>one</p>"), (None, "http://a/y", "<p>two</p>"), (2, None, None), (3, "", ""), (4, "http://b/" + "d/" * 60 + "z", long)]
    extra = "host string, path string, rule string, template string, hash long, label_id long, lex string, part long, templates string, text string, _metadata string, bad int, n long"
    path = f"file://{tmp_path}/pages.parquet"
    spark.createDataFrame([(*r, *[None] * 13) for r in rows], f"page_id long, url string, html string, {extra}").write.parquet(path)
    pages = spark.read.parquet(path)
    got = sorted(((r["page_id"] or 0, r["n_chars"]) for r in html_text.main_text(pages).collect()))
    assert got == [(0, 3), (1, 3), (1, 3), (2, 0), (3, 0), (4, 1_999_999)]
    out = url_filter(pages, spark.createDataFrame([(1, 1), (None, 1)], "label_id long, bad int"), F.col("page_id")).collect()
    assert sorted((r["page_id"] or 0, r["host"]) for r in out) == [(0, "a"), (1, "a"), (1, "a"), (2, ""), (3, ""), (4, "b")]


@pytest.mark.parametrize("hostile", ["<a " + 'x="y" ' * 100_000, "<div>" * 50_000, "<li><ul>" + "<div>" * 20_000 + "<li></li>" * 20_000, "<a " * 200_000, '<a x="' + '<b"y="' * 100_000, "<!" * 200_000, "<!--" * 100_000, "<a class" + " " * 200_000 + ">", "<script>" * 50_000])
def test_markup_that_never_ends(hostile):
    began = time.perf_counter()
    for source in (hostile, hostile + "<p>after</p>"):
        page = Page(source)
        dropped, root, _ = page.analysed(page.recurring(page.subtree_hashes(), set()))
        page.text(root, dropped)
    assert time.perf_counter() - began < 4


def test_templates_of_the_whole_page_by_brute_force(spark):
    """Blocks that no list knows, outside any article, go by recurrence alone; what is on few pages of a host stays."""
    draw = random.Random(2)
    bars = ["Follow us everywhere", "Call now", "Best of the week", "Only here"]
    rows, texts = [], {}
    for i in range(60):
        host = f"h{i % 3}.example"
        shown = [b for k, b in enumerate(bars) if (i % 3, k) in {(0, 0), (0, 1), (1, 2), (2, 3)}]
        odd = [draw.choice(bars)] if i % 15 == 0 else []
        blocks = [*(f'<div class="q{k}"><span>{b}</span></div>' for k, b in enumerate(shown)), f"<div><p>own words {i}</p></div>", *(f"<div>{o}</div>" for o in odd)]
        rows.append((i, f"http://{host}/{i}", "<html><body>" + "".join(blocks) + "</body></html>"))
        texts[i] = (host, blocks)
    got = {r["page_id"]: r["text"] for r in html_text.main_text(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    for i, (host, blocks) in texts.items():
        count = lambda b: sum(b in bs for h, bs in texts.values() if h == host)
        kept = [re.sub("<[^>]*>", "", b) for b in blocks if not (count(b) >= 8 and count(b) >= 0.25 * 20)]
        assert got[i] == " ".join(kept), i


def test_media(spark, docs, odd, none):
    for df in (docs.limit(80), odd):
        given = {}
        for r in df.collect():
            given.setdefault(r["doc_id"], []).append(r["text"] or "")
        for r in media.media_columns(df).collect():
            ok = False
            for text in given[r["doc_id"]]:
                data = text.encode()
                payload = data + bytes(-len(data) % 64 or (64 if not data else 0))
                ok |= (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(data), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-64:]))
                ok &= media.from_wav(media.to_wav(payload)) == payload
            assert ok and r["media_bytes"] == r["payload_bytes"] + 44 and len(r["hashes"]) == len(r["times"])
    assert media.media_columns(none).collect() == []


def test_media_blocks_and_tones(monkeypatch):
    draw = np.random.default_rng(1)
    noise = draw.integers(0, 256, 64 * 700).astype(np.uint8).tobytes()
    whole = media.spectral_peaks(noise)
    monkeypatch.setattr(media, "BLOCK", 17)
    assert np.array_equal(media.spectral_peaks(noise), whole)
    t = np.arange(8192)
    tone = (128 + 100 * np.sin(2 * np.pi * 40 / 256 * t) * np.exp(-((t - 4096) / 900) ** 2)).astype(np.uint8).tobytes()
    peaks = media.spectral_peaks(tone)
    assert 40 in set(peaks[:, 2].tolist())


def test_language_id(spark, odd, none):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    out = language_id(docs).join(docs.select("doc_id", "lang"), "doc_id").where("held_out")
    assert out.count() > 250 and out.where("lang_pred = lang").count() / out.count() >= 0.97
    assert {r["doc_id"] for r in language_id(docs).where("held_out").collect()} == {i for i in range(1000) if zlib.crc32(str(i).encode()) % 3 == 1}
    for r in language_id(odd).collect():
        assert 0 <= r["score"] <= 1 and (r["lang_pred"] == UNKNOWN) == (r["doc_id"] in (1, 2, 3, 7))
    assert language_id(none).collect() == [] and fit_dictionaries(none) == {}
    kept = confident_documents(docs)
    assert kept.columns == docs.columns and kept.count() >= 0.98 * docs.count()


def test_letters_alone_have_a_language(spark, odd):
    """Numerals that are word characters, like the half or the Roman eight, are no letters."""
    df = spark.createDataFrame([(1, "½ ² Ⅷ ① 12 _", "en"), (2, "the same words here again", "en"), (3, "½ ah", "en"), *((i, f"other words number {i}", "en") for i in range(4, 24))], "doc_id long, text string, lang string")
    got = {r["doc_id"]: r["lang_pred"] for r in language_id(df).collect()}
    assert got == {1: UNKNOWN} | {i: "en" for i in range(2, 24)}


def test_language_margin(spark):
    """Text of no learned language and long mixed text are rejected, however long; clean short texts stay."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    dictionaries, share = fit(docs)
    classifier = CompressionClassifier(dictionaries, share)
    draw = random.Random(4)
    for n in (300, 2000):
        unknown = [" ".join("".join(draw.choices("abcdefghijklmnopqrstuvwxyz", k=draw.randint(2, 9))) for _ in range(n)) for _ in range(40)]
        assert all(classifier.predict(t)[3] for t in unknown)
    held = [(r["lang"], r["text"]) for r in docs.where("lang is not null and text is not null").orderBy("doc_id").collect() if zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1]
    by_lang: dict = {}
    for lang, text in held:
        by_lang.setdefault(lang, []).append(text)
    mixed = [" ".join(draw.choice(texts)[:200] for _ in range(15) for texts in by_lang.values()) for _ in range(40)]
    assert sum(classifier.predict(t)[3] for t in mixed) >= 0.8 * len(mixed)
    short = [classifier.predict(text[:60]) for _, text in held if len(text) >= 60]
    assert sum(not s[3] for s in short) >= 0.98 * len(short)


def brute_rake(cells, rounds=200):
    w = {k: float(t) for k, t, _ in cells}
    targets = {k: g for k, _, g in cells}
    for _ in range(rounds):
        for d in range(3):
            sums: dict = {}
            for k in w:
                sums[k[d]] = sums.get(k[d], 0.0) + w[k]
            w = {k: v * targets[k][d] / sums[k[d]] if sums[k[d]] > 0 else 0.0 for k, v in w.items()}
    return w


def test_mixing(spark, docs, odd, none):
    cells = document_rows(docs).groupBy(*DIMENSIONS).agg(F.sum("tokens").alias("tokens"))
    raked = rake(with_targets(cells, None))
    rows = raked.collect()
    want = brute_rake([(tuple(r[d] for d in DIMENSIONS), r["tokens"], tuple(r[f"target_{d}"] for d in DIMENSIONS)) for r in rows])
    for r in rows:
        assert r["w"] == pytest.approx(want[tuple(r[d] for d in DIMENSIONS)], abs=1e-5)
    rated = calibrate(raked, 0.5).collect()
    total = sum(r["tokens"] for r in rated)
    assert sum(r["tokens"] * r["probability"] for r in rated) == pytest.approx(0.5 * total, rel=1e-6)
    assert all(0 <= r["probability"] <= 1 for r in rated)
    out = mix(docs, budget=0.5)
    assert out.count() == docs.count()
    kept = out.where("kept").agg(F.sum("tokens")).first()[0]
    assert 0.3 * total < kept < 0.7 * total
    assert mix(docs, budget=0.5).where("kept").exceptAll(out.where("kept")).count() == 0
    given = mix(docs, {"lang": {"en": 0.5, "fr": 0.5}}, 0.2).where("kept")
    assert {r["lang"] for r in given.select("lang").distinct().collect()} <= {"en", "fr"}
    assert mix(odd).count() == odd.count() and mix(none).collect() == []
    assert mixed_documents(odd).columns == odd.columns
    assert all(r["marginal_error"] < 1e-6 for r in out.select("marginal_error").distinct().collect())
    # A language that the table hasn't: its share can't be met, and the result says so.
    missing = mix(docs, {"lang": {"en": 0.5, "xx": 0.5}}, 0.2).select("marginal_error").first()[0]
    assert missing > 0.01
    sample = mixed_documents(docs)
    chosen = {r["doc_id"] for r in mix(docs).where("kept").collect()}
    assert {r["doc_id"] for r in sample.collect()} == chosen and sample.columns == docs.columns
    clash = docs.select("*", F.lit(1).alias("cell"), F.lit("x").alias("source_"), F.lit("x").alias("_kept_id"))
    assert mixed_documents(clash).columns == clash.columns and mixed_documents(clash).count() == sample.count()

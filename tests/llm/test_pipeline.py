from __future__ import annotations

import corpus_pipeline

from spectext.llm.common import fresh_path
from spectext.llm.language_id import UNKNOWN
from spectext.llm.simhash import similarity


def test_stages(spark, sf_dir):
    given = spark.read.parquet(f"{sf_dir}/documents.parquet")
    docs, seen = given, {}
    for name, stage in corpus_pipeline.STAGES:
        path = fresh_path(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        seen[name] = docs
    names = [n for n, _ in corpus_pipeline.STAGES]
    for name in names[:-1]:
        assert seen[name].columns == given.columns
        assert seen[name].exceptAll(given).count() == 0
    strip = lambda t: "".join(t.split(" ")).translate({i: None for i in range(9, 14)})
    before, after = ([r["text"] for r in seen[n].collect()] for n in names[:2])
    assert sorted({strip(t) for t in before}) == sorted(strip(t) for t in after)
    left, gone = seen[names[2]].collect(), seen[names[1]].exceptAll(seen[names[2]]).collect()
    for g in gone:
        assert any(similarity(g["text"], k["text"]) >= 0.8 for k in [*left, *gone] if k["doc_id"] != g["doc_id"])
    ids = {r["doc_id"] for r in seen[names[3]].select("doc_id").collect()}
    assert {r["doc_id"] for r in seen[names[4]].select("doc_id").collect()} == ids
    assert UNKNOWN == "und"


def test_odd_rows(spark, odd, sf_dir):
    docs = odd
    for name, stage in corpus_pipeline.STAGES:
        path = fresh_path(spark, name)
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
        if name != "packing":
            assert docs.columns == odd.columns

from __future__ import annotations

import corpus_pipeline

from blockvar.llm import packing


def test_stages_one_by_one(spark, data, tmp_path):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    columns, before = docs.columns, docs.count()
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "line_dedup", "ngram_jaccard", "suffix_array", "packing"]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, docs, data)
        if k < 4:
            assert out.columns == columns
        out.write.parquet(str(tmp_path / str(k)))
        docs = spark.read.parquet(str(tmp_path / str(k)))
        if k < 4:
            now = docs.count()
            assert 0.5 * before < now <= before
            before = now
            assert docs.where("n_chars <> length(text)").count() == 0 or k == 0
        if k == 3:
            texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    e = packing.Encoder(packing.default_vocabulary())
    want = {i: len(e.encode(t)) + 1 for i, t in texts.items()}
    got = {r["doc_id"]: r["doc_tokens"] for r in docs.collect()}
    assert got == want


def test_run(spark, data):
    assert corpus_pipeline.run(spark, data).count() > 0

"""The corpus pipeline: stages in order, columns kept, decisions in effect."""

import corpus_pipeline as p
from keyweave.llm import jaccard_join
from keyweave.llm._shared import table


def test_stages(spark, sf):
    docs = table(spark, sf, "documents")
    columns, names = docs.columns, [k for k, _ in p.STAGES]
    assert names == ["quality rules", "near duplicates", "benchmark leaks", "secrets", "token ids"]
    bench = [r["text"] for r in table(spark, sf, "benchmark").collect()]
    for k, stage in p.STAGES:
        before = docs.count()
        docs = stage(spark, docs, sf).cache()
        n = docs.count()
        assert 0.5 * before < n <= before
        if k != "token ids":
            assert docs.columns == columns
        if k == "near duplicates":
            assert jaccard_join.near_duplicates(docs, k=5, num=80, den=100).where("doc_id <> component_id").count() == 0
        if k == "benchmark leaks":
            assert not any(b in r["text"] for r in docs.select("text").collect() for b in bench)
        if k == "secrets":
            assert docs.where("text rlike '[0-9a-f]{24}'").count() == 0 and docs.where("length(text) <> n_chars").count() == 0
    assert docs.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]


def test_empty_tables(spark, sf, tmp_path):
    docs = table(spark, sf, "documents").limit(0)
    for name in ("labels", "benchmark"):
        table(spark, sf, name).limit(0).write.parquet(f"{tmp_path}/{name}.parquet")
    for _, stage in p.STAGES:
        docs = stage(spark, docs, str(tmp_path))
        assert docs.count() == 0

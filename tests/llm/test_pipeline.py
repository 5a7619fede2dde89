"""The stages' decisions against brute force over what each of them got."""

import re

import corpus_pipeline
from tests.llm.test_ngram_join import brute


def test_stages(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").withColumnRenamed("n_chars", "n_chars")
    columns = docs.columns
    for i, (_, stage) in enumerate(corpus_pipeline.STAGES):
        before = docs
        docs = corpus_pipeline.written(stage(spark, docs, small), f"test{i}")
        rows, kept = before.collect(), docs.collect()
        if i < 4:
            assert docs.columns == columns
        ids = [r.doc_id for r in kept]
        if i == 0:
            assert len(kept) >= 0.97 * len(rows) and {r.doc_id for r in rows if not re.search(r"[^\W\d_]", r.text or "")}.isdisjoint(ids)
        elif i == 1:
            first = {}
            for r in sorted(rows, key=lambda r: r.doc_id):
                first.setdefault(re.sub("[\x20\x09-\x0d]+", " ", r.text or ""), r.doc_id)
            assert sorted(ids) == sorted(first.values())
        elif i == 2:
            assert sorted(ids) == sorted({c for _, c, _ in brute(rows)})
        elif i == 3:
            assert set(ids) <= {r.doc_id for r in rows} and max(ids.count(x) for x in set(ids)) <= 3
        else:
            assert {r.doc_id for r in kept} == {r.doc_id for r in rows}


def test_run_is_the_stages(spark, small):
    assert corpus_pipeline.run(spark, small).columns[:5] == ["doc_id", "start", "length", "ids_crc32", "doc_tokens"]

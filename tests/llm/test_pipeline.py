"""The pipeline's stages, each on what the one before it kept, against brute force."""

from __future__ import annotations

from collections import Counter

import corpus_pipeline
from test_text_operators import hits, linked

from tallykeep.llm import mixing, toxicity

SF = "/root/testdata/sf0.001"


def test_stages(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    items = [tuple(r) for r in spark.read.parquet(f"{SF}/benchmark.parquet").select("item_id", "text").collect()]
    columns, states = docs.columns, []
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        states.append(docs)
        stage(spark, docs, SF).write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
        assert k == 4 or docs.columns == columns
    pairs = lambda df: [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]
    start, clean, single, free, mix, tokens = *states, docs
    model = toxicity.train(start, spark.read.parquet(f"{SF}/labels.parquet"))
    assert {r.doc_id for r in toxicity.score(start, model).filter("score < 0.5").collect()} == {i for i, _ in pairs(clean)}
    assert {i for i, _, c in linked(pairs(clean)) if i == c} == {i for i, _ in pairs(single)}
    assert {i for i, _, n, _ in hits(pairs(single), items) if not n} == {i for i, _ in pairs(free)}
    assert Counter({r.doc_id: r.copies for r in mixing.copies(free).collect() if r.copies}) == Counter(i for i, _ in pairs(mix))
    assert Counter(r.doc_id for r in tokens.collect()) == Counter(i for i, _ in pairs(mix))
    starts = sorted((r.start, r.n_tokens) for r in tokens.collect())
    assert all(a + n == b for (a, n), (b, _) in zip(starts, starts[1:]))
    assert sorted(map(tuple, corpus_pipeline.run(spark, SF).collect())) == sorted(map(tuple, tokens.collect()))

"""The pipeline's stages one after another on small documents."""

from __future__ import annotations

from collections import defaultdict

import corpus_pipeline
from mvcube.llm import registry
from tests.llm.helpers import empty, frame, sample_texts, words_of


def test_stages_keep_the_columns_of_documents(spark, tmp_path):
    texts = sample_texts(11, 60)
    docs = frame(spark, texts)
    labels = [(i, int(not (t or "").startswith("One")), 0) for i, t in texts if i is not None]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    current, seen = docs, []
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        out = stage(spark, current, str(tmp_path))
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == docs.columns
        out.write.parquet(f"{tmp_path}/out{k}")
        current = spark.read.parquet(f"{tmp_path}/out{k}")
        seen.append(current)
    after_lines = seen[1].collect()
    lines = [frozenset(words_of(x)) for r in after_lines for x in (r["text"] or "").split("\n")]
    assert all(r["n_chars"] == len(r["text"] or "") for r in after_lines)
    full = [s for s in lines if s]
    assert len(full) == len(set(full))
    assert seen[2].count() <= seen[1].count()
    by = defaultdict(int)
    for r in current.collect():
        by[r["sequence_id"]] += r["length"]
    assert max(by.values()) <= 4096
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == current.count()


def test_stages_take_an_empty_table(spark, tmp_path):
    spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty(spark), str(tmp_path)).count() == 0


def test_one_query_for_each_operator():
    assert sorted(int(n[2:].split("_")[0]) for n in registry.QUERIES) == list(range(1, 11))
    assert set(registry.ORACLES) <= set(registry.QUERIES)

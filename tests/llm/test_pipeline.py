from collections import Counter

import corpus_pipeline
from keyless.llm import registry


def test_stages_keep_columns_and_take_effect(spark, sf, edge):
    docs = edge
    sizes = []
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, sf)
        if name != "packing":
            assert out.columns == edge.columns
        path = f"{corpus_pipeline.workspace.shared_folder(spark)}/test-{name.replace(' ', '-')}"
        out.write.mode("overwrite").parquet(path)
        docs = spark.read.parquet(path)
        sizes.append(docs.count())
        if name == "language identification":
            assert all(r["text"] and any(c.isalpha() for c in r["text"]) for r in docs.collect())
        if name == "near duplicates":
            kept = Counter(r["doc_id"] for r in docs.collect())
            assert kept[11] == 0 or kept[3] == 0  # a near copy of the same text
    assert sizes[0] > sizes[1] > sizes[2] > 0


def test_pipeline_runs(spark, sf):
    rows = corpus_pipeline.run(spark, sf).collect()
    assert rows and len(corpus_pipeline.STAGES) == 5


def test_registry():
    assert {int(n[2:].split("_")[0]) for n in registry.QUERIES} == set(range(1, 11))

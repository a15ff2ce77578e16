"""Each pipeline stage does what its operator says, on all that the stage before kept."""

import re

import corpus_pipeline as C


def test_stages_take_effect(spark, data):
    docs = spark.read.parquet(f"{data}/documents.parquet")
    columns, before = docs.columns, docs.count()
    sizes = []
    for name, stage in C.STAGES[:-1]:
        docs = C.materialise(stage(spark, docs, data), "test-stage")
        assert docs.columns == columns, name
        sizes.append(docs.count())
    assert before > sizes[0] > sizes[1] >= sizes[2] == sizes[3]
    texts = {r["doc_id"]: r["text"] for r in docs.collect()}
    assert not any(re.search(r"AKIA[A-Z0-9]{16,}|[0-9a-f]{24,}", t) for t in texts.values())
    packed = C.STAGES[-1][1](spark, docs, data)
    assert {r["doc_id"] for r in packed.select("doc_id").distinct().collect()} == set(texts)


def test_names(spark):
    assert [n for n, _ in C.STAGES] == ["quality rules", "near duplicates", "decontamination", "secrets", "packing"]


def test_short_benchmark_items_are_decontaminated(spark, tmp_path):
    spark.createDataFrame([(1, "Which river flows through the old town?"), (2, "unseen")], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.createDataFrame([(1, "he asked: which river flows through the old town, and left"), (2, "a river flows through the old town")], "doc_id long, text string")
    assert [r["doc_id"] for r in C.keep_unseen(spark, docs, str(tmp_path)).collect()] == [2]

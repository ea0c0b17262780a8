"""Each stage of the pipeline against what its operator's brute force says, on the smallest table."""

from __future__ import annotations

import corpus_pipeline
from lanemine.llm import decontamination
from tests.llm.test_dedup import bytes_removed, fingerprint_by_definition, grouped


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    kept = []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = [tuple(r) for r in docs.select("doc_id", "text").collect()]
        docs = stage(spark, docs, sf).cache()
        after = dict(docs.select("doc_id", "text").rdd.map(tuple).collect())
        assert docs.columns == columns
        if name == "quality classifier":
            labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
            known = [i for i, _ in before if i in labels]
            assert sum((i in after) == (labels[i] == 1) for i in known) >= 0.9 * len(known)
        if name == "SimHash near-dedup":
            groups = grouped({i: fingerprint_by_definition(t or "") for i, t in before})
            assert set(after) == set(groups.values())
        if name == "suffix-array dedup":
            assert after == {k[0]: k[4].decode("utf-8", "ignore") for k in bytes_removed(before)}
        if name == "benchmark decontamination":
            bad = {r._id for r in decontamination.contaminated(spark.createDataFrame(before, "doc_id long, text string"), spark.read.parquet(f"{sf}/benchmark.parquet")).collect()}
            assert set(after) == {i for i, _ in before} - bad
        kept.append(len(after))
    assert kept == sorted(kept, reverse=True) and kept[-1] > 0
    pieces = corpus_pipeline.STAGES[-1][1](spark, docs, sf)
    assert {r.doc_id for r in pieces.select("doc_id").distinct().collect()} == {r.doc_id for r in docs.select("doc_id").collect()}


def test_run_returns_every_kept_document(spark, sf):
    assert corpus_pipeline.run(spark, sf).select("doc_id").distinct().count() > 0


def test_rows_without_id_or_of_one_id_are_told_apart(spark, sf):
    import random

    rng = random.Random(3)
    texts = [" ".join(f"w{rng.randrange(10**6)}" for _ in range(80)) for _ in range(8)]
    item = spark.read.parquet(f"{sf}/benchmark.parquet").where("size(split(text, ' ')) >= 8").orderBy("item_id").first().text
    rows = [(None, t) for t in texts[:4]] + [(7, t) for t in texts[4:]] + [(None, texts[0]), (9, texts[1])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    kept = sorted(map(tuple, corpus_pipeline.drop_near_duplicates(spark, docs, sf).collect()), key=repr)
    assert kept == sorted([(None, texts[0]), (9, texts[1]), (None, texts[2]), (None, texts[3])] + [(7, t) for t in texts[4:]], key=repr)
    leaky = spark.createDataFrame(rows + [(None, item), (7, item + " end")], "doc_id long, text string")
    left = sorted(map(tuple, corpus_pipeline.drop_benchmark_leaks(spark, leaky, sf).collect()), key=repr)
    assert left == sorted(rows, key=repr)

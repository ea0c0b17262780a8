"""From raw documents to packed sequences: quality, near-duplicates, repeated passages, benchmark leaks, packing."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lanemine.llm import decontamination, packing, quality, simhash_dedup, suffix_dedup
from lanemine.llm.common import Scratch, keyed, table

#: Documents of a lower score are rejected. Under the 0.7 that predicts the label, so that clean documents stay.
REJECT_BELOW = 0.5


def keep_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that the classifier, fitted on the labels that may be learnt from, scores as low quality."""
    return quality.kept_documents(docs, quality.fit(docs, quality.quality_labels(table(spark, sf_dir, "labels"))), REJECT_BELOW)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps the document of the smallest id of each group of near fingerprints."""
    return simhash_dedup.one_of_each_group(docs)


def drop_repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Removes every 200-byte string that occurs twice; all documents stay."""
    return suffix_dedup.without_repeats(docs)


def drop_benchmark_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops documents that hold 0.8 or more of a benchmark item's shingles."""
    rows, i, th = keyed(docs)
    found = Scratch(spark, "leaks").save(decontamination.contaminated(docs, table(spark, sf_dir, "benchmark")).select("_id", "_th").distinct().toDF(i, th))
    few = F.broadcast(found) if found.count() <= decontamination.FEW_PAIRS else found.hint("shuffle_hash")
    return rows.join(few, [i, th], "left_anti").select(*docs.columns)


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """A row for each piece of a document, with its place in a sequence of at most 1024 ids."""
    return packing.pack(docs)


STAGES = [
    ("quality classifier", keep_quality),
    ("SimHash near-dedup", drop_near_duplicates),
    ("suffix-array dedup", drop_repeated_passages),
    ("benchmark decontamination", drop_benchmark_leaks),
    ("packing", pack_sequences),
]

#: No SQL expresses the classifier, the fingerprints or the tokenizer; tests/llm/test_pipeline.py checks each stage by brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, scratch = table(spark, sf_dir, "documents"), Scratch(spark, "pipeline")
    for _, stage in STAGES[:-1]:
        before, docs = docs, scratch.save(stage(spark, docs, sf_dir))
        scratch.drop(before)  # the table of the stage before, which nothing reads any more
    return STAGES[-1][1](spark, docs, sf_dir)

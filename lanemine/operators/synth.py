"""Deterministic synthetic graphs with known truth."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lanemine.operators.canon import canonical_code, parse, to_text
from lanemine.operators.levelwise import _connected_parts


def plant(spark: SparkSession, patterns: list[str], copies: int, glue: int = 0, seed: int = 0, glue_label: int = 99) -> tuple[DataFrame, dict[str, int]]:
    """One graph of disjoint copies of patterns joined by random glue edges, and truth: code -> least number of copies, sub-patterns included."""
    rng, rows, base = random.Random(seed), [], 0
    truth: dict[str, int] = {}
    for text in patterns:
        edges = parse(text)
        n = 1 + max(max(s, d) for s, d, _ in edges)
        for _ in range(copies):
            rows += [(base + s, base + d, label) for s, d, label in edges]
            base += n
        todo = [edges]
        while todo:
            part = todo.pop()
            truth[canonical_code(to_text(part))] = copies
            if len(part) > 1:
                todo += _connected_parts(part)
    rows += [(a, b, glue_label) for a, b in (rng.sample(range(base), 2) for _ in range(glue))]
    return spark.createDataFrame(rows, "src long, dst long, elabel int"), truth


def random_transactions(spark: SparkSession, n_graphs: int, n_vlabels: int, edges_each: int = 40, n_elabels: int = 5, seed: int = 0) -> DataFrame:
    """gid, src, dst, elabel: graphs whose vertices are drawn from many labels, made by hashes on the executors."""
    h = lambda *x: F.pmod(F.xxhash64(*x, F.lit(seed)), F.lit(1 << 31))
    base = spark.range(n_graphs * edges_each).select((F.col("id") / edges_each).cast("long").alias("gid"), "id")
    out = base.select("gid", F.pmod(h("id", F.lit(1)), F.lit(n_vlabels)).alias("src"), F.pmod(h("id", F.lit(2)), F.lit(n_vlabels)).alias("dst"), F.pmod(h("id", F.lit(3)), F.lit(n_elabels)).cast("int").alias("elabel"))
    return out.where("src <> dst").distinct()


def hub(spark: SparkSession, degree: int, label: int = 0) -> DataFrame:
    return spark.range(1, degree + 1).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"), F.lit(label).alias("elabel"))

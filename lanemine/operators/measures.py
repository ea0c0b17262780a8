"""Cost and accuracy measures of a run."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.operators.network import endpoints


def timed(fn: Callable[..., DataFrame], *args, **options) -> tuple[list, float]:
    """Rows of a small result and the seconds that they took."""
    at = time.perf_counter()
    rows = fn(*args, **options).collect()
    return rows, time.perf_counter() - at


def run_status(fn: Callable[[], DataFrame]) -> tuple[str, list, float]:
    """finished, truncated or failed; the rows; seconds."""
    at = time.perf_counter()
    try:
        rows = fn().collect()
    except Exception as e:  # the status is the result
        return f"failed: {type(e).__name__}", [], time.perf_counter() - at
    cut = any(r.asDict().get("truncated") for r in rows)
    return "truncated" if cut else "finished", rows, time.perf_counter() - at


def pattern_counts(patterns: DataFrame, by: list[str]) -> DataFrame:
    """by..., patterns: distinct codes."""
    return patterns.groupBy(*by).agg(F.count_distinct("code").alias("patterns"))


def planted_recall(found: set[str], truth: set[str]) -> float:
    return len(found & truth) / len(truth) if truth else 1.0


def partition_precision(found: set[str], exact: set[str]) -> float:
    """Must be 1 for edge-disjoint pieces."""
    return len(found & exact) / len(found) if found else 1.0


def partition_balance(pieces: DataFrame) -> DataFrame:
    """rep, pieces, min_edges, max_edges, avg_edges, replication (pieces that a vertex lies in, on average)."""
    e = pieces.groupBy("rep", "gid").agg(F.count("*").alias("n")).groupBy("rep").agg(F.count("*").alias("pieces"), F.min("n").alias("min_edges"), F.max("n").alias("max_edges"), F.round(F.avg("n"), 6).alias("avg_edges"))
    v = endpoints(pieces, "rep", "gid").distinct().groupBy("rep").agg(F.round(F.count("*") / F.count_distinct("vid"), 6).alias("replication"))
    return e.join(v, "rep")

"""Embeddings and their growth by one edge: the step that the beam miner and the set miner share."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def with_ids(edges: DataFrame, scope: list[str]) -> DataFrame:
    """scope..., src, dst, elabel, eid: edges of simple graphs, identified by what they are."""
    return edges.select(*scope, "src", "dst", "elabel").withColumn("eid", F.xxhash64("src", "dst", "elabel"))


def seed(edges: DataFrame, scope: list[str]) -> DataFrame:
    """scope..., eids, vids, shape: an embedding for each edge."""
    return edges.select(*scope, F.array("eid").alias("eids"), F.array("src", "dst").alias("vids"), F.array(F.struct(F.lit(0).alias("s"), F.lit(1).alias("d"), F.col("elabel").alias("l"))).alias("shape"))


def adjacency(edges: DataFrame, scope: list[str]) -> DataFrame:
    """Each edge at both of its ends: scope..., v, other, out, eid, elabel."""
    ends = F.array(F.struct(F.col("src").alias("v"), F.col("dst").alias("other"), F.lit(True).alias("out")), F.struct(F.col("dst").alias("v"), F.col("src").alias("other"), F.lit(False).alias("out")))
    return edges.select(*scope, "eid", "elabel", F.inline(ends))


def extend(emb: DataFrame, adj: DataFrame, scope: list[str]) -> DataFrame:
    """Every embedding grown by every edge that touches it. Both sides are keyed by scope first, so hub vertices of one piece are
    as large as the piece; AQE splits what is skewed. Embeddings of the same edges are one."""
    at = emb.select(*scope, "eids", "vids", "shape", F.explode("vids").alias("v"))
    joined = at.join(adj, [*scope, "v"]).where(~F.array_contains("eids", F.col("eid")))
    own, met = F.array_position("vids", F.col("v")).cast("int") - 1, F.array_position("vids", F.col("other")).cast("int") - 1
    joined = joined.withColumn("p", own).withColumn("q", F.when(met >= 0, met).otherwise(F.size("vids")))
    edge = F.struct(F.when(F.col("out"), F.col("p")).otherwise(F.col("q")).alias("s"), F.when(F.col("out"), F.col("q")).otherwise(F.col("p")).alias("d"), F.col("elabel").alias("l"))
    grown = joined.select(*scope, F.array_sort(F.array_append("eids", F.col("eid"))).alias("eids"), F.when(F.array_contains("vids", F.col("other")), F.col("vids")).otherwise(F.array_append("vids", F.col("other"))).alias("vids"), F.array_append("shape", edge).alias("shape"))
    return grown.dropDuplicates([*scope, "eids"])

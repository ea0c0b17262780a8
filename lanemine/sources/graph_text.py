"""Text forms of graphs: tab-separated edge lists, and graph transactions with t, v and e lines."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_edge_list(edges: DataFrame, path: str) -> None:
    edges.select(F.concat_ws("\t", "src", "dst", "elabel").alias("value")).write.text(path)


def read_edge_list(spark: SparkSession, path: str) -> DataFrame:
    p = F.split("value", "\t")
    return spark.read.text(path).select(p[0].cast("long").alias("src"), p[1].cast("long").alias("dst"), p[2].cast("int").alias("elabel"))


def write_transactions(edges: DataFrame, path: str) -> None:
    """A line a graph transaction, its parts by ';': 't # gid', then 'v id label' and 'e src dst label'. One line holds one piece, so that a file can be cut anywhere."""
    e = F.sort_array(F.collect_set(F.concat_ws(" ", F.lit("e"), "src", "dst", "elabel")))
    v = F.sort_array(F.array_distinct(F.flatten(F.collect_list(F.array(F.concat(F.lit("v "), F.col("src"), F.lit(" 0")), F.concat(F.lit("v "), F.col("dst"), F.lit(" 0")))))))
    edges.groupBy("gid").agg(v.alias("v"), e.alias("e")).select(F.concat_ws(";", F.concat(F.lit("t # "), F.col("gid")), F.array_join("v", ";"), F.array_join("e", ";")).alias("value")).write.text(path)


def read_transactions(spark: SparkSession, path: str) -> DataFrame:
    parts = spark.read.text(path).select(F.split("value", ";").alias("p"))
    rows = parts.select(F.split(F.col("p")[0], " ")[2].cast("long").alias("gid"), F.explode(F.filter("p", lambda x: x.startswith("e "))).alias("e"))
    f = F.split("e", " ")
    return rows.select("gid", f[1].cast("long").alias("src"), f[2].cast("long").alias("dst"), f[3].cast("int").alias("elabel"))

"""Routes that recur in time: daily graphs with identified locations."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.operators.components import split_components
from lanemine.operators.network import dedupe_edges, endpoints

#: Size classes of graph transactions by edges, lower bound included.
SIZE_CLASSES = [(1, 10), (10, 100), (100, 1000), (1000, 2000), (2000, 5000)]


def daily_edges(edges: DataFrame, grain: str = "day") -> DataFrame:
    """A row for each edge and day from pickup to delivery, both included; or each week or month it touches."""
    days = F.sequence("pickup", "delivery")
    if grain != "day":
        days = F.array_distinct(F.transform(days, lambda d: F.to_date(F.date_trunc(grain, d))))
    return edges.withColumn("day", F.explode(days)).drop("pickup", "delivery")


def window_edges(edges: DataFrame, days: int, step: int = 1) -> DataFrame:
    """A row for each edge and sliding window of ``days`` days (named by its first day, every ``step`` days) that its interval touches."""
    first = F.expr(f"cast(ceil((unix_date(pickup) - {days - 1}) / {step}) as int) * {step}")
    last = F.expr(f"cast(floor(unix_date(delivery) / {step}) as int) * {step}")
    return edges.withColumn("w", F.explode(F.sequence(first, last, F.lit(step)))).withColumn("day", F.date_from_unix_date("w")).drop("pickup", "delivery", "w")


def day_graphs(edges: DataFrame, grain: str = "day") -> DataFrame:
    """day, src, dst, elabel: simple daily graphs, duplicates within a day removed."""
    return dedupe_edges(daily_edges(edges, grain), scope=["day"])


def filter_days(edges: DataFrame, max_vertex_labels: int = 200) -> DataFrame:
    """Days with fewer distinct vertices than the bound."""
    small = endpoints(edges, "day").groupBy("day").agg(F.count_distinct("vid").alias("n")).where(F.col("n") < max_vertex_labels)
    return edges.join(small, "day", "left_semi")


def drop_trivial(edges: DataFrame, scope: list[str], min_edges: int = 2) -> DataFrame:
    """Graph transactions with fewer edges removed; one small aggregate and a semi join, so a huge graph is never held by a window."""
    return edges.join(edges.groupBy(*scope).agg(F.count("*").alias("n")).where(F.col("n") >= min_edges), scope, "left_semi")


def day_pieces(edges: DataFrame, in_task: bool = True, min_edges: int = 2) -> DataFrame:
    """Daily graphs cut in connected pieces (day, comp), one-edge pieces dropped."""
    return drop_trivial(split_components(edges, ["day"], in_task), ["day", "comp"], min_edges)


def transaction_summary(edges: DataFrame, scope: list[str]) -> DataFrame:
    """One row: number of graph transactions, distinct labels, average and largest sizes, and counts by size class."""
    e = edges.groupBy(*scope).agg(F.count("*").alias("ne"))
    v = endpoints(edges, *scope).groupBy(*scope).agg(F.count_distinct("vid").alias("nv"))
    classes = [F.count_if((F.col("ne") >= a) & (F.col("ne") < b)).alias(f"edges_{a}_{b}") for a, b in SIZE_CLASSES]
    sizes = e.join(v, scope).agg(F.count("*").alias("transactions"), F.round(F.sum("ne") / F.count("*"), 6).alias("avg_edges"), F.max("ne").alias("max_edges"), F.round(F.sum("nv") / F.count("*"), 6).alias("avg_vertices"), F.max("nv").alias("max_vertices"), *classes)
    labels = edges.agg(F.count_distinct("elabel").alias("edge_labels"))
    points = endpoints(edges).agg(F.count_distinct("vid").alias("vertex_labels"))
    return sizes.join(labels).join(points)  # one row each

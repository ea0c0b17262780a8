"""Which patterns are worth a look: compactness, and observed over expected support."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def compact_only(instances: DataFrame, places: DataFrame, vertex_cols: list[str], max_miles: int | None, time_cols: list[str] = (), max_days: int | None = None) -> DataFrame:
    """Instances (columns of vertex ids) whose vertices all lie within max_miles of each other on the grid metric, and whose dates in ``time_cols`` lie within max_days.

    Nearness in time costs no join, so it is asked first."""
    out = instances
    if max_days is not None and time_cols:
        dates = [F.col(c) for c in time_cols]
        last, first = (F.greatest(*dates), F.least(*dates)) if len(dates) > 1 else (dates[0], dates[0])
        out = out.where(F.datediff(last, first) <= max_days)
    if max_miles is None:
        return out
    for c in vertex_cols:
        out = out.join(places.select(F.col("vid").alias(c), F.col("lat10").alias(f"{c}_lat"), F.col("lon10").alias(f"{c}_lon")), c)
    for i, a in enumerate(vertex_cols):
        for b in vertex_cols[i + 1 :]:
            miles = F.floor((69 * F.abs(F.col(f"{a}_lat") - F.col(f"{b}_lat")) + 53 * F.abs(F.col(f"{a}_lon") - F.col(f"{b}_lon"))) / 10)
            out = out.where(miles <= max_miles)
    return out.select(*instances.columns)


def pattern_interest(patterns: DataFrame, label_hist: DataFrame, transactions: int) -> DataFrame:
    """+expected, lift: support over what independent labels would give: transactions times the product of the labels' shares."""
    total = label_hist.agg(F.sum("edges")).first()[0]
    share = label_hist.select(F.col("elabel").cast("string").alias("l"), (F.col("edges") / F.lit(total)).alias("p"))
    labels = patterns.select("code", "support", "ne", F.explode(F.split("code", ";")).alias("part")).withColumn("l", F.split("part", "-")[2])
    expect = labels.join(share, "l").groupBy("code", "support", "ne").agg(F.sum(F.ln("p")).alias("lp")).withColumn("expected", F.round(F.exp("lp") * transactions, 6))
    return expect.select("code", "ne", "support", "expected", F.round(F.try_divide("support", F.exp("lp") * transactions), 6).alias("lift"))

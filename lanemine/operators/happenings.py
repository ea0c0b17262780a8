"""Events on nodes and links, their fallout, and flow balance."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def change_events(series: DataFrame, rel: tuple[int, int] = (1, 2)) -> DataFrame:
    """key, at, before, value: points of a series (key, at, value: whole numbers) that differ from the one before by at least the ratio ``rel`` of it."""
    w = Window.partitionBy("key").orderBy("at")
    up, down = rel
    s = series.withColumn("before", F.lag("value").over(w))
    return s.where(F.col("before").isNotNull() & (F.abs(F.col("value") - F.col("before")) * down >= F.abs("before") * up)).select("key", "at", "before", "value")


def weekly_lane_loads(edges: DataFrame) -> DataFrame:
    """key (src>dst), at (Monday), value: loads of a lane by week."""
    return edges.groupBy(F.concat_ws(">", "src", "dst").alias("key"), F.to_date(F.date_trunc("week", F.col("pickup").cast("timestamp"))).alias("at")).agg(F.count("*").alias("value"))


def node_days(edges: DataFrame) -> DataFrame:
    """key (vertex), at, value: loads that leave a vertex on a day."""
    return edges.groupBy(F.col("src").alias("key"), F.col("pickup").alias("at")).agg(F.count("*").alias("value"))


def event_fallout(events: DataFrame, lanes: DataFrame, delta: int, hops: int = 1) -> DataFrame:
    """key, at, hop, far, far_at: events at vertices reached over lanes within delta days after an event (key, at) for each hop."""
    e = events.select("key", F.unix_date("at").alias("d"))
    lane = lanes.select(F.col("src").alias("vertex"), F.col("dst").alias("far")).where("vertex <> far").distinct()
    near = e.select("key", "d", F.lit(0).alias("hop"), F.col("key").alias("far"), F.col("d").alias("far_d"))
    out = None
    width = delta + 1
    for hop in range(1, hops + 1):
        step = near.select("key", "d", F.col("far").alias("vertex"), F.col("far_d").alias("t")).join(lane, "vertex").withColumn("bucket", F.explode(F.sequence(F.floor(F.col("t") / width), F.floor((F.col("t") + delta) / width))))
        later = e.select(F.col("key").alias("far"), F.col("d").alias("far_d"), F.floor(F.col("d") / width).alias("bucket"))
        near = step.join(later, ["far", "bucket"]).where((F.col("far_d") > F.col("t")) & (F.col("far_d") <= F.col("t") + delta)).select("key", "d", F.lit(hop).alias("hop"), "far", "far_d").distinct()
        out = near if out is None else out.union(near)
    return out.select("key", F.date_from_unix_date("d").alias("at"), "hop", "far", F.date_from_unix_date("far_d").alias("far_at"))


def event_lift(events: DataFrame, lanes: DataFrame, delta: int) -> DataFrame:
    """key, far, n, followed, p_follow: of n events at a vertex, the share followed by one at a neighbour within delta days."""
    n = events.groupBy("key").agg(F.count("*").alias("n"))
    f = event_fallout(events, lanes, delta).groupBy("key", "far").agg(F.count_distinct("at").alias("followed"))
    return f.join(n, "key").select("key", "far", "n", "followed", F.round(F.col("followed") / F.col("n"), 6).alias("p_follow"))


def flow_balance(edges: DataFrame, grain: str = "month") -> DataFrame:
    """vertex, at, loads_out, loads_in, net: one pass over both ends with signs, one shuffle."""
    at = F.to_date(F.date_trunc(grain, F.col("pickup").cast("timestamp")))
    ends = edges.select(at.alias("at"), F.inline(F.array(F.struct(F.col("src").alias("vertex"), F.lit(1).alias("o"), F.lit(0).alias("i")), F.struct(F.col("dst").alias("vertex"), F.lit(0).alias("o"), F.lit(1).alias("i")))))
    return ends.groupBy("vertex", "at").agg(F.sum("o").alias("loads_out"), F.sum("i").alias("loads_in")).withColumn("net", F.col("loads_in") - F.col("loads_out"))

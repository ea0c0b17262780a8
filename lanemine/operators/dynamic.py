"""Patterns in graphs whose edges exist for a time: windows, gaps, overlap, periods, trends."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def _day(c: str):
    return F.unix_date(c)


def _bucketed_next(legs: DataFrame, nxt: DataFrame, at: str, start: str, low: int, high: int, width: int) -> DataFrame:
    """legs x nxt on (vertex, day bucket): nxt.start between legs.at + low and legs.at + high; each leg is copied to the buckets that its range meets."""
    first, last = F.floor((F.col(at) + low) / width), F.floor((F.col(at) + high) / width)
    a = legs.withColumn("bucket", F.explode(F.sequence(first, last)))
    b = nxt.withColumn("bucket", F.floor(F.col(start) / width))
    return a.join(b, ["vertex", "bucket"]).where((F.col(start) >= F.col(at) + low) & (F.col(start) <= F.col(at) + high)).drop("bucket")


def windowed_cycles(edges: DataFrame, length: int = 3, days: int = 7, min_gap: int = 0, max_gap: int | None = None) -> DataFrame:
    """v0.., d0..: cycles over distinct vertices whose legs follow in time, gaps between legs in bounds and all within ``days`` days of the first leg."""
    max_gap = days if max_gap is None else max_gap
    e = edges.where("src <> dst").select("src", "dst", _day("pickup").alias("d")).distinct()
    out = e.select(F.col("src").alias("v0"), F.col("dst").alias("v1"), F.col("d").alias("d0"))
    for k in range(1, length):
        nxt = e.select(F.col("src").alias("vertex"), F.col("dst").alias(f"v{k + 1}"), F.col("d").alias(f"d{k}"))
        out = _bucketed_next(out.withColumn("vertex", F.col(f"v{k}")), nxt, f"d{k - 1}", f"d{k}", min_gap, max_gap, max(1, max_gap + 1)).drop("vertex")
        out = out.where(F.col(f"d{k}") - F.col("d0") <= days)
        if k + 1 < length:
            for j in range(k + 1):
                out = out.where(F.col(f"v{k + 1}") != F.col(f"v{j}"))
        else:
            out = out.where(F.col(f"v{k + 1}") == F.col("v0")).drop(f"v{k + 1}")
    return out.select(*[f"v{k}" for k in range(length)], *[F.date_from_unix_date(f"d{k}").alias(f"d{k}") for k in range(length)])


def connection_paths(edges: DataFrame, length: int = 2, support: int = 1) -> DataFrame:
    """v0..vn, support, never_whole: paths whose neighbouring legs overlap in time, with the number of leg combinations; never_whole counts those where no
    instant holds all legs (possible from three legs on)."""
    e = edges.where("src <> dst").select("src", "dst", _day("pickup").alias("s"), _day("delivery").alias("t")).distinct()
    out = e.select(F.col("src").alias("v0"), F.col("dst").alias("v1"), F.col("s").alias("s0"), F.col("t").alias("t0"))
    days = F.explode(F.sequence("s", "t"))
    for k in range(1, length):
        # every leg stands under each day of its interval; a pair meets under the first day both hold
        a = out.withColumn("vertex", F.col(f"v{k}")).withColumn("day", F.explode(F.sequence(f"s{k - 1}", f"t{k - 1}")))
        b = e.select(F.col("src").alias("vertex"), F.col("dst").alias(f"v{k + 1}"), F.col("s").alias(f"s{k}"), F.col("t").alias(f"t{k}"), days.alias("day"))
        out = a.join(b, ["vertex", "day"]).where(F.col("day") == F.greatest(f"s{k - 1}", f"s{k}")).drop("vertex", "day")
        for j in range(k + 1):
            out = out.where(F.col(f"v{k + 1}") != F.col(f"v{j}"))
    s, t = [F.col(f"s{k}") for k in range(length)], [F.col(f"t{k}") for k in range(length)]
    whole = F.greatest(*s) <= F.least(*t)
    return out.groupBy(*[f"v{k}" for k in range(length + 1)]).agg(F.count("*").alias("support"), F.count_if(~whole).alias("never_whole")).where(F.col("support") >= support)


def frequent_episodes(edges: DataFrame, legs: int = 2, min_gap: int = 0, max_gap: int = 7, support: int = 2) -> DataFrame:
    """v0..vn, support: legs in order, the next picked up between min_gap and max_gap days after the last delivery; support counts first legs."""
    e = edges.where("src <> dst").select("src", "dst", _day("pickup").alias("s"), _day("delivery").alias("t")).distinct()
    out = e.select(F.col("src").alias("v0"), F.col("dst").alias("v1"), F.col("s").alias("first"), F.col("t").alias("t0"))
    for k in range(1, legs):
        nxt = e.select(F.col("src").alias("vertex"), F.col("dst").alias(f"v{k + 1}"), F.col("s").alias("s"), F.col("t").alias(f"t{k}"))
        out = _bucketed_next(out.withColumn("vertex", F.col(f"v{k}")), nxt, f"t{k - 1}", "s", min_gap, max_gap, max_gap + 1).drop("vertex", "s", f"t{k - 1}")
    v = [f"v{k}" for k in range(legs + 1)]
    return out.select(*v, "first").distinct().groupBy(*v).agg(F.count("*").alias("support")).where(F.col("support") >= support)


def periodic_lanes(edges: DataFrame, periods: list[int], min_loads: int = 10) -> DataFrame:
    """src, dst, period, loads, peak, lift: the largest share of a lane's days in one phase of a period, over what chance gives (1 / period)."""
    each = edges.where("src <> dst").select("src", "dst", _day("pickup").alias("d")).distinct()
    phased = each.withColumn("period", F.explode(F.array(*[F.lit(p) for p in periods]))).withColumn("phase", F.pmod("d", "period"))
    counts = phased.groupBy("src", "dst", "period", "phase").agg(F.count("*").alias("n"))
    out = counts.groupBy("src", "dst", "period").agg(F.sum("n").alias("loads"), F.max("n").alias("peak")).where(F.col("loads") >= min_loads)
    return out.withColumn("lift", F.round(F.col("period") * F.col("peak") / F.col("loads"), 6))


def lane_trend(edges: DataFrame, grain: str = "month") -> DataFrame:
    """src, dst, at, loads, before, change: loads of a lane by month and the change from its month before."""
    n = edges.groupBy("src", "dst", F.to_date(F.date_trunc(grain, F.col("pickup").cast("timestamp"))).alias("at")).agg(F.count("*").alias("loads"))
    w = Window.partitionBy("src", "dst").orderBy("at")
    return n.withColumn("before", F.lag("loads").over(w)).withColumn("change", F.col("loads") - F.col("before"))


def autocorrelation(edges: DataFrame, lags: list[int]) -> DataFrame:
    """src, dst, lag, matches: days with a load for which the day ``lag`` later has one too."""
    each = edges.where("src <> dst").select("src", "dst", _day("pickup").alias("d")).distinct()
    moved = each.withColumn("lag", F.explode(F.array(*[F.lit(x) for x in lags]))).withColumn("d", F.col("d") + F.col("lag"))
    return moved.join(each, ["src", "dst", "d"], "left_semi").groupBy("src", "dst", "lag").agg(F.count("*").alias("matches"))

"""Known route shapes: hubs, cycles, chains, bow-ties, deadheads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def hub_spokes(edges: DataFrame, min_spokes: int, by_label: bool = True, side: str = "out") -> DataFrame:
    """hub, (elabel,) spokes: vertices with many distinct partners on one side; counted, never enumerated."""
    own, other = ("src", "dst") if side == "out" else ("dst", "src")
    keys = [F.col(own).alias("hub"), *(["elabel"] if by_label else [])]
    return edges.groupBy(*keys).agg(F.count_distinct(other).alias("spokes")).where(F.col("spokes") >= min_spokes)


def star_embeddings(edges: DataFrame, spokes: int) -> DataFrame:
    """elabel, embeddings: how many same-label out-stars of ``spokes`` spokes there are, from degrees: C(d, spokes) summed over hubs."""
    d = edges.select("src", "dst", "elabel").distinct().groupBy("src", "elabel").agg(F.count("*").alias("d")).where(F.col("d") >= spokes)
    choose = F.lit(1).cast("long")
    for k in range(spokes):
        choose = (choose * (F.col("d") - k) / (k + 1)).cast("long")
    return d.groupBy("elabel").agg(F.sum(choose).alias("embeddings"))


def lanes(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst").where("src <> dst").distinct()


def cycles(edges: DataFrame, length: int) -> DataFrame:
    """v0..v(n-1): directed cycles over distinct vertices, each once, starting at its smallest vertex."""
    lane = lanes(edges)
    out = lane.where("src < dst").select(F.col("src").alias("v0"), F.col("dst").alias("v1"))
    for k in range(2, length):
        out = out.join(lane.select(F.col("src").alias(f"v{k - 1}"), F.col("dst").alias(f"v{k}")), f"v{k - 1}").where(F.col(f"v{k}") > F.col("v0"))
        for j in range(1, k):
            out = out.where(F.col(f"v{k}") != F.col(f"v{j}"))
    last = f"v{length - 1}"
    return out.join(lane.select(F.col("src").alias(last), F.col("dst").alias("v0")), [last, "v0"], "left_semi").select(*[f"v{k}" for k in range(length)])


def chains(edges: DataFrame, length: int, max_miles: int | None = None) -> DataFrame:
    """v0..vn: paths of n legs over distinct vertices; with max_miles only legs (column dist) up to that."""
    lane = edges.where("src <> dst")
    lane = (lane.where(F.col("dist") <= max_miles) if max_miles is not None else lane).select("src", "dst").distinct()
    out = lane.select(F.col("src").alias("v0"), F.col("dst").alias("v1"))
    for k in range(2, length + 1):
        out = out.join(lane.select(F.col("src").alias(f"v{k - 1}"), F.col("dst").alias(f"v{k}")), f"v{k - 1}")
        for j in range(k - 1):
            out = out.where(F.col(f"v{k}") != F.col(f"v{j}"))
    return out.select(*[f"v{k}" for k in range(length + 1)])


def bow_ties(edges: DataFrame, min_x: int, min_y: int, big_bin: int, small_bin: int, fan: str = "in") -> DataFrame:
    """x, y, gather, spread: small loads of at least min_x origins gather at x, a big load runs x to y, and at y small loads of min_y partners come in ('in') or go out ('out')."""
    e = edges.where("src <> dst")
    small = e.where(F.col("elabel") <= small_bin)
    into = small.groupBy(F.col("dst").alias("x")).agg(F.count_distinct("src").alias("gather")).where(F.col("gather") >= min_x)
    own, other = ("dst", "src") if fan == "in" else ("src", "dst")
    at_y = small.groupBy(F.col(own).alias("y")).agg(F.count_distinct(other).alias("spread")).where(F.col("spread") >= min_y)
    big = e.where(F.col("elabel") >= big_bin).select(F.col("src").alias("x"), F.col("dst").alias("y")).distinct()
    return big.join(into, "x").join(at_y, "y").select("x", "y", "gather", "spread")


def deadheads(edges: DataFrame, min_flow: int, max_return: tuple[int, int] = (1, 4)) -> DataFrame:
    """a, b, c, flow, back: a strong flow a to b to c whose return loads (c to b, b to a, c to a) are at most the given ratio of it."""
    f = edges.where("src <> dst").groupBy("src", "dst").agg(F.count("*").alias("f"))
    strong = f.where(F.col("f") >= min_flow)
    legs = strong.select(F.col("src").alias("a"), F.col("dst").alias("b"), F.col("f").alias("f1")).join(strong.select(F.col("src").alias("b"), F.col("dst").alias("c"), F.col("f").alias("f2")), "b").where("a <> c")
    for name, s, d in (("cb", "c", "b"), ("ba", "b", "a"), ("ca", "c", "a")):
        legs = legs.join(f.select(F.col("src").alias(s), F.col("dst").alias(d), F.col("f").alias(name)), [s, d], "left")
    legs = legs.withColumn("flow", F.least("f1", "f2")).withColumn("back", F.coalesce("cb", F.lit(0)) + F.coalesce("ba", F.lit(0)) + F.coalesce("ca", F.lit(0)))
    up, down = max_return
    return legs.where(F.col("back") * down <= F.col("flow") * up).select("a", "b", "c", "flow", "back")


def name_shape(code: str) -> str:
    """Star, chain, cycle or other, of a pattern's code."""
    from lanemine.operators.canon import parse

    e = parse(code)
    out, into = [s for s, _, _ in e], [d for _, d, _ in e]
    n = len({*out, *into})
    if len(e) == 1:
        return "edge"
    if len(set(out)) == 1 or len(set(into)) == 1:
        return "hub"
    if len(set(out)) == len(out) and len(set(into)) == len(into):
        return "cycle" if n == len(e) else "chain"
    return "other"

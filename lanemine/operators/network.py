"""From transactions to directed, interval-labelled multigraphs, and their statistics."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lanemine.functions.binning import WEIGHT_7, Bins, bin_of, fit_bins, width_bins

LABELS = {"gw": ("wt", 7), "th": ("hours", 10), "td": ("dist", 10)}


def coalesce_points(od: DataFrame, cell10: int = 1) -> DataFrame:
    """Snaps both ends to a grid of ``cell10`` tenths of a degree, so points within a few miles become one vertex."""
    snap = {c: (F.floor(F.col(c) / cell10) * cell10).cast("int") for c in ("olat10", "olon10", "dlat10", "dlon10")}
    out = od.withColumns(snap)
    return out.withColumns({"src": (F.col("olat10") * 10000 + F.col("olon10") + 2000).cast("long"), "dst": (F.col("dlat10") * 10000 + F.col("dlon10") + 2000).cast("long")})


def label_bins(od: DataFrame) -> dict[str, Bins]:
    """Bins of the three labelings: 7 of weight, 10 of hours, 10 of distance. Weight has fixed bounds."""
    fitted = fit_bins(od, {"hours": 10, "dist": 10})
    return {"gw": WEIGHT_7, "th": fitted["hours"], "td": fitted["dist"]}


def three_labelings(od: DataFrame, bins: dict[str, Bins] | None = None, self_loops: bool = False) -> DataFrame:
    """eid, src, dst, lab_gw, lab_th, lab_td, pickup, delivery: one edge a transaction, three labels on it."""
    bins = bins or label_bins(od)
    out = od.select(F.col("tid").alias("eid"), "src", "dst", *[bin_of(b).alias(f"lab_{k}") for k, b in bins.items()], "pickup", "delivery")
    return out if self_loops else out.where("src <> dst")


def build_network(od: DataFrame, label: str = "gw", self_loops: bool = False) -> DataFrame:
    """eid, src, dst, elabel, pickup, delivery under one labeling. Only that label's attribute is fitted."""
    attr, n = LABELS[label]
    bins = WEIGHT_7 if label == "gw" else fit_bins(od, {attr: n})[attr]
    out = od.select(F.col("tid").alias("eid"), "src", "dst", bin_of(bins).alias("elabel"), "pickup", "delivery")
    return out if self_loops else out.where("src <> dst")


def dealt_graphs(lines: DataFrame, n_graphs: int, n_vlabels: int, n_elabels: int = 5, seed: int = 0) -> DataFrame:
    """gid, src, dst, elabel: simple graphs of all line items, an order's lines in one graph. A line leads from its supplier to its part, each under one of
    ``n_vlabels`` labels by hash, and carries a bin of its quantity (1 to 50). A line that lacks a key or its quantity is no edge, nor is one of equal ends."""
    h = lambda col, salt, n: F.pmod(F.xxhash64(col, F.lit(salt), F.lit(seed)), F.lit(n))
    known = lines.select("l_orderkey", "l_suppkey", "l_partkey", "l_quantity").dropna()
    out = known.select(h("l_orderkey", 0, n_graphs).alias("gid"), h("l_suppkey", 1, n_vlabels).alias("src"), h("l_partkey", 2, n_vlabels).alias("dst"), bin_of(width_bins("l_quantity", 0, 50, n_elabels)).alias("elabel"))
    return dedupe_edges(out.where("src <> dst"), scope=["gid"])


def vertices(od: DataFrame) -> DataFrame:
    """vid, lat10, lon10, is_origin, is_dest: one row a location, whatever its roles."""
    o = od.select(F.col("src").alias("vid"), F.col("olat10").alias("lat10"), F.col("olon10").alias("lon10"), F.lit(True).alias("o"), F.lit(False).alias("d"))
    d = od.select(F.col("dst").alias("vid"), F.col("dlat10").alias("lat10"), F.col("dlon10").alias("lon10"), F.lit(False).alias("o"), F.lit(True).alias("d"))
    return o.union(d).groupBy("vid", "lat10", "lon10").agg(F.bool_or("o").alias("is_origin"), F.bool_or("d").alias("is_dest"))


def label_vertices(v: DataFrame, how: str = "uniform") -> DataFrame:
    """+vlabel: one label for all, or each location its own."""
    return v.withColumn("vlabel", F.lit("") if how == "uniform" else F.concat_ws(",", "lat10", "lon10"))


def endpoints(edges: DataFrame, *scope: str) -> DataFrame:
    """scope..., vid: both ends of every edge, with repeats. One scan of the edges."""
    return edges.select(*scope, F.explode(F.array("src", "dst")).alias("vid"))


def network_profile(od: DataFrame, approximate: bool = False) -> DataFrame:
    """transactions, locations, origins, destinations, both, od_pairs in one row."""
    count = F.approx_count_distinct if approximate else F.count_distinct
    v = vertices(od).agg(F.count("*").alias("locations"), F.count_if("is_origin").alias("origins"), F.count_if("is_dest").alias("destinations"), F.count_if(F.col("is_origin") & F.col("is_dest")).alias("both_roles"))
    e = od.agg(F.count("*").alias("transactions"), count(F.struct("src", "dst")).alias("od_pairs"))
    return e.join(v)  # one row each


def degrees(edges: DataFrame, side: str = "out", weight: str = "pairs") -> DataFrame:
    """vid, degree: distinct partners, or transactions."""
    own, other = ("src", "dst") if side == "out" else ("dst", "src")
    measure = F.count_distinct(other) if weight == "pairs" else F.count("*")
    return edges.groupBy(F.col(own).alias("vid")).agg(measure.alias("degree"))


def degree_stats(edges: DataFrame, weight: str = "pairs") -> DataFrame:
    """side, vertices, min_degree, max_degree, avg_degree: over vertices with at least one edge of that side."""
    parts = [degrees(edges, s, weight).agg(F.count("*").alias("vertices"), F.min("degree").alias("min_degree"), F.max("degree").alias("max_degree"), F.round(F.sum("degree") / F.count("*"), 6).alias("avg_degree")).select(F.lit(s).alias("side"), "*") for s in ("out", "in")]
    return parts[0].union(parts[1])


def hash_order(*cols: str | Column, seed: int = 0) -> Column:
    """A seeded random order that any engine with md5 reproduces."""
    return F.md5(F.concat_ws("|", F.lit(seed), *cols))


def dedupe_edges(edges: DataFrame, on: str = "labelled", scope: list[str] | None = None) -> DataFrame:
    """scope..., src, dst, elabel once each; 'pair' keeps the smallest label of two ends."""
    scope = scope or []
    if on == "labelled":
        return edges.select(*scope, "src", "dst", "elabel").distinct()
    return edges.groupBy(*scope, "src", "dst").agg(F.min("elabel").alias("elabel"))


def truncate_vertices(edges: DataFrame, n: int, pick: str = "degree", closure: str = "induced", seed: int = 0) -> DataFrame:
    """Edges on n chosen vertices: both ends chosen ('induced') or one ('incident'). The n vertices are the only data broadcast."""
    v = endpoints(edges).groupBy("vid").agg(F.count("*").alias("d"))
    order = {"degree": [F.desc("d"), F.asc("vid")], "random": [hash_order("vid", seed=seed)], "first": [F.asc("vid")]}[pick]
    top = F.broadcast(v.orderBy(*order).limit(n).select("vid"))
    if closure == "induced":
        return edges.join(top, edges.src == top.vid, "left_semi").join(top, F.col("dst") == F.col("vid"), "left_semi")
    return edges.join(top, (F.col("src") == F.col("vid")) | (F.col("dst") == F.col("vid")), "left_semi")


def truncate_edges(edges: DataFrame, n: int, seed: int = 0, key: tuple[str, ...] = ("src", "dst", "elabel")) -> DataFrame:
    """n edges in seeded hash order: a top-k, not a sort of everything."""
    return edges.orderBy(hash_order(*key, seed=seed), *key).limit(n)


def drop_orphans(v: DataFrame, edges: DataFrame) -> DataFrame:
    """Vertices that still have an edge."""
    return v.join(endpoints(edges).distinct(), "vid", "left_semi")


def label_histogram(edges: DataFrame, label: str = "elabel") -> DataFrame:
    return edges.groupBy(F.col(label).alias("elabel")).agg(F.count("*").alias("edges"))

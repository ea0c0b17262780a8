"""Compression-driven beam search for substructures of one large labelled graph."""

from __future__ import annotations

import itertools
import math
from dataclasses import dataclass

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lanemine.operators import growth
from lanemine.operators.canon import parse, with_codes
from lanemine.operators.network import endpoints
from lanemine.operators.support import disjoint_instances
from lanemine.sources.tables import settled


@dataclass(frozen=True)
class GraphStats:
    vertices: int
    edges: int
    elabels: int = 1
    vlabels: int = 1
    rows: tuple[tuple[int, int], ...] = ()  # (distinct out-neighbours, number of vertices)
    parallel: int = 1
    ones: int = 0


def graph_stats(edges: DataFrame) -> GraphStats:
    """The terms of both evaluators; what reaches the driver is one row and the degree histogram."""
    pairs = edges.groupBy("src", "dst").agg(F.count("*").alias("c"))
    v, e, le = endpoints(edges).select(F.count_distinct("vid")).first()[0], *edges.agg(F.count("*"), F.count_distinct("elabel")).first()
    rows = pairs.groupBy("src").agg(F.count("*").alias("k")).groupBy("k").agg(F.count("*").alias("n")).collect()
    ones, most = pairs.agg(F.count("*"), F.max("c")).first()
    return GraphStats(v, e, max(1, le), 1, tuple(sorted((r.k, r.n) for r in rows)), most or 1, ones)


def _lg(x: float) -> float:
    return math.log2(x) if x > 0 else 0.0


def _lg_choose(n: int, k: float) -> float:
    return 0.0 if k <= 0 or k >= n else (math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1)) / math.log(2)


def description_bits(g: GraphStats) -> float:
    """Bits to write a graph: vertex labels, the rows of its adjacency, and its edge labels."""
    rows = g.rows or ((g.edges / max(1, g.vertices), g.vertices),)
    widest = max((k for k, _ in rows), default=0)
    row_bits = (g.vertices + 1) * _lg(widest + 1) + sum(n * _lg_choose(g.vertices, k) for k, n in rows)
    ones = g.ones or g.edges
    return _lg(g.vertices) + g.vertices * _lg(g.vlabels) + row_bits + g.edges * (1 + _lg(g.elabels)) + (ones + 1) * _lg(g.parallel)


def size_value(g: GraphStats, nv: int, ne: int, n: int) -> float:
    """(|V| + |E|) over the pattern's plus the rewritten graph's, n instances replaced by a vertex each."""
    return (g.vertices + g.edges) / ((nv + ne) + (g.vertices - n * (nv - 1)) + (g.edges - n * ne))


def mdl_value(g: GraphStats, code: str, n: int, rewritten: GraphStats | None = None) -> float:
    """Bits of the graph over bits of the pattern plus of the graph rewritten with it. Without the exact rewritten graph its rows
    are taken as equally long."""
    shape = parse(code)
    nv = 1 + max(max(s, d) for s, d, _ in shape)
    out: dict[int, set] = {}
    for s, d, _ in shape:
        out.setdefault(s, set()).add(d)
    lengths = sorted(len(out.get(v, ())) for v in range(nv))
    own = GraphStats(nv, len(shape), g.elabels, 1, tuple((k, len(list(v))) for k, v in itertools.groupby(lengths)), 1, sum(lengths))
    v, e = max(1, g.vertices - n * (nv - 1)), max(0, g.edges - n * len(shape))
    rest = rewritten or GraphStats(v, e, g.elabels, 2, ((e / v, v),), g.parallel, e)
    return description_bits(g) / (description_bits(own) + description_bits(rest))


def set_cover_value(cover: DataFrame, graph_class: DataFrame) -> DataFrame:
    """code, value: positives that hold the pattern plus negatives that don't, over all examples. cover: gid, code."""
    pos, neg = graph_class.agg(F.count_if("positive"), F.count_if(~F.col("positive"))).first()
    held = cover.select("gid", "code").distinct().join(graph_class, "gid").groupBy("code").agg(F.count_if("positive").alias("p"), F.count_if(~F.col("positive")).alias("q"))
    return held.select("code", F.round((F.col("p") + F.lit(neg) - F.col("q")) / F.lit(max(1, pos + neg)), 6).alias("value"))


def edit_cost(p: str, q: str, limit: int | None = None) -> int:
    """Least number of differing edges (label changes count one) between two patterns of as many vertices, over all matchings; more than
    ``limit`` is only known to be more. Vertices are matched one by one, and a partial matching that already costs as much as the best is left."""
    a, b = parse(p), parse(q)
    n = 1 + max(max(s, d) for s, d, _ in a)
    if n != 1 + max(max(s, d) for s, d, _ in b):
        return len(a) + len(b)
    have: dict[tuple[int, int], list[int]] = {}
    for s, d, x in b:
        have.setdefault((s, d), []).append(x)
    weight = [sum(v in (s, d) for s, d, _ in a) for v in range(n)]
    order = sorted(range(n), key=lambda v: -weight[v])
    closing = [[e for e in a if v in e[:2] and set(e[:2]) <= set(order[: i + 1])] for i, v in enumerate(order)]
    extra = max(0, len(b) - len(a))
    best = len(a) + len(b) if limit is None else min(len(a) + len(b), limit + 1)

    def go(i: int, at: dict[int, int], cost: int) -> None:
        nonlocal best
        if cost + extra >= best:
            return
        if i == n:
            best = cost + extra
            return
        for w in range(n):
            if w in at.values():
                continue
            at[order[i]] = w
            pairs: dict[tuple[int, int], list[int]] = {}
            for s, d, x in closing[i]:
                pairs.setdefault((at[s], at[d]), []).append(x)
            step = 0
            for pair, labels in pairs.items():
                there = list(have.get(pair, []))
                same = sum(1 for x in labels if x in there and not there.remove(x))
                step += len(labels) - same  # a change of label or an edge that is not there
            go(i + 1, at, cost + step)
            del at[order[i]]

    go(0, {}, 0)
    return best


def _inexact_counts(emb: DataFrame, counts: dict[str, int], most: int, top: int, overlap: bool, engine: str) -> dict[str, int]:
    """Instances of each pattern or of any within ``most`` edits, none sharing a vertex unless ``overlap``. The sum over alike patterns bounds this from
    above; the ``top`` patterns by that bound are counted, the others keep the number of their own instances."""
    alike = {c: [d for d in counts if d == c or edit_cost(c, d, most) <= most] for c in counts}
    bound = {c: sum(counts[d] for d in ds) for c, ds in alike.items()}
    leaders = sorted(counts, key=lambda c: (-bound[c], c))[:top]
    if overlap:
        return counts | {c: bound[c] for c in leaders}
    spark = emb.sparkSession
    table = spark.createDataFrame([(c, d) for c in leaders for d in alike[c]], "leader string, code string")
    merged = emb.join(table, "code").select(F.col("leader").alias("code"), "eids", "vids")
    got = disjoint_instances(merged, "vertices", engine).groupBy("code").agg(F.count("*").alias("n")).collect()
    return counts | {r.code: r.n for r in got}


def beam_substructures(edges: DataFrame, evaluator: str = "size", beam: int = 4, n_best: int = 3, max_size: int | None = 6, overlap: bool = False, rank: str = "value", threshold: float = 0.0, graph_class: DataFrame | None = None, stats: GraphStats | None = None, engine: str = "auto", keep_instances: bool = False, max_embeddings: int | None = None, exact_mdl: bool = False):
    """code, nv, ne, instances, value, rank, bound, truncated: the n best substructures.

    Starts from single edges; each round extends the instances of the beam's patterns by an edge, groups them by pattern, counts instances that don't
    share a vertex (all, with ``overlap``), scores, and keeps the ``beam`` best. threshold > 0 merges patterns whose edit cost is at most that share of
    their size (inexact match). evaluator: mdl, size, or set_cover (edges then carry gid, and graph_class says which are positive). max_size None: while a pattern has two instances.
    ``max_embeddings`` bounds the embeddings of a pattern that are grown further, the first in hash order, and says ``truncated`` for what grows from them. With
    ``exact_mdl`` the beam's patterns are scored by the graph that is really rewritten with their instances. Only the pattern table reaches the driver.
    """
    scope = ["gid"] if evaluator == "set_cover" else []
    edges = settled(growth.with_ids(edges.where("src <> dst"), scope).dropDuplicates([*scope, "eid"]))
    g = stats or graph_stats(edges)
    adj, emb = growth.adjacency(edges, scope), growth.seed(edges, scope)
    best: dict[str, tuple] = {}
    parts: list[DataFrame] = []
    cut = False
    for size in itertools.count(1) if max_size is None else range(1, max_size + 1):
        emb = settled(with_codes(emb if size == 1 else growth.extend(emb, adj, scope)))
        if overlap or evaluator == "set_cover":
            chosen = emb.select("code", "eids", "vids")
        else:
            chosen = settled(disjoint_instances(emb, "vertices", engine))
        counts = {r.code: r.n for r in chosen.groupBy("code").agg(F.count("*").alias("n")).collect()}
        if not counts:
            break
        if threshold:
            counts = _inexact_counts(emb, counts, int(threshold * size), 4 * max(beam, n_best), overlap or evaluator == "set_cover", engine)
        if evaluator == "set_cover":
            values = {r.code: r.value for r in set_cover_value(emb, graph_class).collect()}
        else:
            nv = {c: 1 + max(max(s, d) for s, d, _ in parse(c)) for c in counts}
            values = {c: size_value(g, nv[c], size, n) if evaluator == "size" else mdl_value(g, c, n) for c, n in counts.items()}
        if exact_mdl and evaluator == "mdl":
            for c in sorted(counts, key=lambda c: -values[c])[: max(beam, n_best)]:
                values[c] = mdl_value(g, c, counts[c], rewritten_stats(edges, chosen.where(F.col("code") == c), g))
        scored = sorted(((values[c], n, c) for c, n in counts.items()), key=(lambda x: (-x[0], x[2])) if rank == "value" else (lambda x: (-x[1], x[2])))
        for value, n, c in scored[: max(beam, n_best)]:
            best[c] = (value, n, size, cut)
        keep = [c for _, n, c in scored[:beam] if n > 1]
        if keep_instances:
            parts.append(chosen.where(F.col("code").isin([c for _, _, c in scored[: max(beam, n_best)]])))
        if not keep:
            break
        emb = emb.where(F.col("code").isin(keep))
        if max_embeddings:
            w = Window.partitionBy("code").orderBy(F.xxhash64("eids"), "eids")
            emb = settled(emb.withColumn("k", F.row_number().over(w)).where(F.col("k") <= max_embeddings + 1))
            cut = cut or not emb.where(F.col("k") > max_embeddings).isEmpty()
            emb = emb.where(F.col("k") <= max_embeddings)
        emb = emb.select(*scope, "eids", "vids", "shape")
    order = sorted(best.items(), key=(lambda x: (-x[1][0], x[0])) if rank == "value" else (lambda x: (-x[1][1], x[0])))[:n_best]
    nv_of = {c: 1 + max(max(s, d) for s, d, _ in parse(c)) for c, _ in order}
    rows = [(c, nv_of[c], e, n, round(v, 6), i + 1, g.vertices // nv_of[c], cut) for i, (c, (v, n, e, cut)) in enumerate(order)]
    out = edges.sparkSession.createDataFrame(rows, "code string, nv int, ne int, instances long, value double, rank int, bound int, truncated boolean")
    if not keep_instances:
        return out
    found = parts[0]
    for p in parts[1:]:
        found = found.union(p)
    return out, found.join(out.select("code"), "code", "left_semi")


def compress(edges: DataFrame, instances: DataFrame) -> DataFrame:
    """src, dst, elabel with every instance (of one pattern, vertex-disjoint) replaced by one vertex: its inner edges go, edges at its
    vertices move to it. New vertices are negative hashes of the instance's edges."""
    named = instances.select("eids", "vids", (-F.abs(F.xxhash64("eids")) - 1).alias("new"))
    inner = named.select(F.explode("eids").alias("eid"))
    moved = named.select("new", F.explode("vids").alias("v"))
    kept = growth.with_ids(edges, []).join(inner, "eid", "left_anti")
    for end in ("src", "dst"):
        kept = kept.join(moved.select(F.col("v").alias(end), F.col("new").alias(f"{end}_new")), end, "left")
    return kept.select(F.coalesce("src_new", "src").alias("src"), F.coalesce("dst_new", "dst").alias("dst"), "elabel").where("src <> dst")


def rewritten_stats(edges: DataFrame, instances: DataFrame, g: GraphStats) -> GraphStats:
    """The terms of the graph with a pattern's instances replaced: two vertex labels, isolated vertices counted."""
    rest = graph_stats(compress(edges, instances))
    gone = instances.agg(F.coalesce(F.sum(F.size("vids") - 1), F.lit(0))).first()[0]
    return GraphStats(g.vertices - gone, rest.edges, g.elabels, 2, rest.rows, rest.parallel, rest.ones)


def compress_passes(edges: DataFrame, passes: int = 2, **options) -> DataFrame:
    """pass, code, ne, instances, value, edges_before, edges_after: find the best, compress with it, look again."""
    rows = []
    for p in range(1, passes + 1):
        out, found = beam_substructures(edges, n_best=1, keep_instances=True, **options)
        top = out.first()
        if top is None:
            break
        before = edges.count()
        edges = settled(compress(edges, found.where(F.col("code") == top.code)))
        rows.append((p, top.code, top.ne, top.instances, top.value, before, edges.count()))
    return edges.sparkSession.createDataFrame(rows, "pass int, code string, ne int, instances long, value double, edges_before long, edges_after long")

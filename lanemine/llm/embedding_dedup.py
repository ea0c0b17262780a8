"""Embedding near-dedup with a pivot-permutation index.

Each vector is described by its nearest reference points (pivots) in order. It is filed under its first ``LISTS`` pivots;
two vectors are candidates when a list holds both and their permutations share ``SHARED`` of the first ``PREFIX`` pivots;
the cosine in double precision then decides. Pivots are a bounded sample (twice the square root of the number of
vectors, so that lists grow with it too, up to ``PIVOT_BYTES`` in all, which 130,000 vectors of 64 numbers fill), none within cosine ``APART`` of another, as the order of many pivots inside one dense group would be noise:
such a group meets whole in the list of its one pivot. Every vector is indexed. ``index_recall`` measures the links found against brute force.

Equal vectors of a label are grouped first and count as links of each other. A pair that several lists hold is counted in the first
of them only, so a list returns one row for each vector (links, and the least vector it is joined to), never pairs. Lists with
more than ``LIST_ROWS`` vectors are split over tasks, each part against itself and every other.

Null labels and vectors that are null, zero, or hold null or non-finite components link with nothing. Vectors of unlike length don't meet.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, Scratch, join_hot, public_id, table
from lanemine.llm.graph import Forest, components

COSINE = 0.98
LISTS, PREFIX, SHARED = 6, 12, 2
PIVOT_BYTES = 1 << 26
APART = 0.9
LIST_ROWS = 12_000
BLOCK = 2048


def spread_pivots(sample: np.ndarray, most: int) -> np.ndarray:
    """Unit vectors of ``sample``, in its order, none within ``APART`` of one before it; those that stand for most of the sample come first."""
    unit = sample / np.linalg.norm(sample, axis=1, keepdims=True)
    chosen, stands = np.empty_like(unit[:most]), []
    for u in unit:
        near = chosen[: len(stands)] @ u
        if len(near) and near.max() >= APART:
            stands[int(near.argmax())] += 1
        elif len(stands) < most:
            chosen[len(stands)] = u
            stands.append(1)
    return chosen[np.argsort(-np.array(stands), kind="stable")]


def _indicator(perm: np.ndarray, on: np.ndarray, width: int) -> np.ndarray:
    out = np.zeros((len(perm), width), np.float32)
    row, col = np.nonzero(on)
    out[row, perm[row, col]] = 1
    return out


def list_links(x: np.ndarray, perm: np.ndarray, weight: np.ndarray, pivot: int, side: np.ndarray, cosine: float):
    """links of each vector, and its root, among one list's vectors; each pair only in the first list that holds both."""
    unit = x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]
    lists = np.sort(perm[:, :LISTS], axis=1)
    order = np.lexsort(lists.T[::-1])  # vectors of the same lists stand together, so whole blocks can be left to an earlier list
    left, right = (order[side[order] == 0], order[side[order] == 1]) if side.any() else (order,) * 2
    width, shared = int(perm.max()) + 1, min(SHARED, perm.shape[1])  # a size that no pivot has is one list, compared whole
    links, forest, root = np.zeros(len(x), np.int64), Forest(len(x)), np.arange(len(x))
    earlier, every = lists < pivot, np.ones(perm.shape, bool)
    for i in range(0, len(left), BLOCK):
        for j in range(0 if side.any() else i, len(right), BLOCK):
            a, b = left[i : i + BLOCK], right[j : j + BLOCK]
            met = np.bincount(np.r_[lists[a], lists[b]].ravel(), minlength=pivot)[:pivot]
            if (met == len(a) + len(b)).any():
                continue
            near = unit[a] @ unit[b].T >= cosine
            if not side.any() and i == j:
                near = np.triu(near, 1)
            a, b, near = a[near.any(axis=1)], b[near.any(axis=0)], near[np.ix_(near.any(axis=1), near.any(axis=0))]
            if not len(a):
                continue
            near &= _indicator(perm[a], every[a], width) @ _indicator(perm[b], every[b], width).T >= shared
            near &= _indicator(lists[a], earlier[a], width) @ _indicator(lists[b], earlier[b], width).T == 0
            links[a] += near @ weight[b]
            links[b] += near.T @ weight[a]
            u, v = np.nonzero(near)
            ends = np.unique(np.stack([root[a[u]], root[b[v]]], axis=1)[root[a[u]] != root[b[v]]], axis=0)
            for s, t in ends.tolist():
                forest.join(s, t)
            if len(ends):
                root = np.array([forest.find(s) for s in range(len(x))])
    return links, root


def linked_vectors(vectors: DataFrame, cosine: float = COSINE, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """_id, n_links, component, kept: a row for each vector; kept marks one vector of the least id in each component.

    Vectors are nodes by a row number of their own, as ids may be null or repeat; ``component`` is the least id of its vectors.
    """
    spark, scratch = vectors.sparkSession, Scratch(vectors.sparkSession, "pivots")
    v = F.col(vector_col).cast("array<double>")
    rows = vectors.select(F.coalesce(F.col(id_col).cast("long"), F.lit(NO_ID)).alias("_id"), F.col(label_col).cast("string").alias("label"), v.alias("v"))
    whole = F.col("label").isNotNull() & F.col("v").isNotNull() & ~F.exists("v", lambda c: c.isNull() | F.isnan(c) | (F.abs(c) == float("inf"))) & F.exists("v", lambda c: c != 0)
    rows = scratch.save(rows.select("_id", F.monotonically_increasing_id().alias("row"), F.when(F.coalesce(whole, F.lit(False)), F.col("label")).alias("label"), F.col("v")))
    good = rows.where("label is not null")
    same = scratch.save(good.groupBy("label", "v").agg(F.min(F.struct("_id", "row")).alias("first"), F.count("*").alias("weight")).select("label", "v", "weight", "first", F.col("first.row").alias("rep")))
    n, widest = same.agg(F.count("*"), F.coalesce(F.max(F.size("v")), F.lit(1))).first()
    most = int(min(PIVOT_BYTES // (8 * widest), max(32, 2 * np.sqrt(n))))
    sample = same.orderBy(F.xxhash64("label", "v"), "first").limit(2 * most).select("v").toArrow().column("v").to_numpy()
    by_size = spark.sparkContext.broadcast({d: spread_pivots(np.stack([p for p in sample if len(p) == d]), most) for d in {len(p) for p in sample}})

    def describe(batches):
        for batch in batches:
            vs = [np.array(x) for x in batch.column("v").to_pylist()]
            perm = []
            for d in sorted({len(x) for x in vs}):
                at = [i for i, x in enumerate(vs) if len(x) == d]
                ref = by_size.value.get(d, np.ones((1, d)) / np.sqrt(max(d, 1)))
                order = np.argsort(-(np.stack([vs[i] for i in at]) @ ref.T), axis=1, kind="stable")[:, :PREFIX]
                perm += list(zip(at, order.astype(np.int32), strict=True))
            perm = [p for _, p in sorted(perm, key=lambda x: x[0])]
            yield pa.RecordBatch.from_arrays([batch.column("label"), batch.column("rep"), batch.column("weight"), pa.array([x.tobytes() for x in vs], pa.binary()), pa.array([len(x) for x in vs], pa.int32()), pa.array([p.tolist() for p in perm], pa.list_(pa.int32()))], ["label", "rep", "weight", "v", "size", "perm"])

    described = scratch.save(same.mapInArrow(describe, "label string, rep long, weight long, v binary, size int, perm array<int>"))
    filed = described.withColumn("pivot", F.explode(F.slice("perm", 1, LISTS)))
    full = scratch.save(filed.groupBy("label", "size", "pivot").agg(F.count("*").alias("n")).where("n > 1").select("label", "size", "pivot", F.ceil(F.col("n") / LIST_ROWS).cast("int").alias("parts")))
    few = F.broadcast if full.count() <= 200_000 else (lambda x: x)
    own = F.pmod(F.xxhash64("rep"), F.col("parts")).cast("int")
    split = filed.join(few(full), ["label", "size", "pivot"]).withColumn("own", own).withColumn("o", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    split = split.select("label", "size", "pivot", F.least("own", "o").alias("p"), F.greatest("own", "o").alias("q"), "rep", "weight", "v", "perm", (F.col("own") > F.col("o")).cast("int").alias("side"))

    def search(key: tuple[pa.Scalar, ...], part: pa.Table) -> pa.Table:
        rep = part.column("rep").to_numpy()
        order = np.argsort(rep, kind="stable")
        x = np.stack([np.frombuffer(b) for b in part.column("v").to_pylist()])[order]
        perm = np.array(part.column("perm").to_pylist(), np.int64)[order]
        links, root = list_links(x, perm, part.column("weight").to_numpy()[order], key[2].as_py(), part.column("side").to_numpy()[order], cosine)
        on = links > 0
        return pa.table({"rep": rep[order][on], "links": links[on], "root": rep[order][root[on]]})

    found = scratch.save(split.groupBy("label", "size", "pivot", "p", "q").applyInArrow(search, "rep long, links long, root long"))
    links = found.groupBy("rep").agg(F.sum("links").alias("links"))
    root = components(found.select(F.col("rep").alias("a"), F.col("root").alias("b")), scratch).withColumnRenamed("node", "rep")
    of_rep = same.join(links, "rep", "left").join(root, "rep", "left").select("label", "v", "first", (F.coalesce("links", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("root", "rep").alias("root"))
    of_rep = scratch.save(of_rep)
    least = of_rep.groupBy("root").agg(F.min("first").alias("least"))
    of_rep = scratch.save(join_hot(of_rep, least, "root", scratch).select("label", "v", "n_links", "least"))
    out = join_hot(good, of_rep, ["label", "v"], scratch).select("_id", "n_links", F.col("least._id").alias("component"), (F.col("row") == F.col("least.row")).alias("kept"))
    return out.union(rows.where("label is null").select("_id", F.lit(0).cast("long"), F.col("_id"), F.lit(True)))


def index_recall(vectors: DataFrame, found: DataFrame, cosine: float = COSINE, id_col: str = "vec_id") -> float:
    """Links of ``found`` over all links, by brute force on the driver: for tables that fit there."""
    table_ = vectors.select(id_col, "embedding", "label").toArrow().to_pydict()
    x = np.array(table_["embedding"], np.float64)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    lab = np.array(table_["label"])
    want = 0
    for value in np.unique(lab):
        own = x[lab == value]
        for k in range(0, len(own), BLOCK):
            want += int((own[k : k + BLOCK] @ own.T >= cosine).sum())
    want -= len(x)
    return found.agg(F.sum("n_links")).first()[0] / want if want else 1.0


def op10_embedding_near_dedup(spark, sf_dir: str) -> DataFrame:
    out = linked_vectors(table(spark, sf_dir, "embeddings"))
    component = F.when(F.col("component") != NO_ID, F.col("component"))
    return out.select(public_id(name="vec_id"), "n_links", component.alias("component_id"), "kept")


SQL = """
WITH RECURSIVE ok AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM ok a JOIN ok b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_cosine_similarity(a.v, b.v) >= 0.98),
reach AS (SELECT vec_id AS s, vec_id AS t FROM embeddings UNION SELECT r.s, l.b FROM reach r JOIN links l ON r.t = l.a),
n AS (SELECT a, count(*) AS c FROM links GROUP BY a),
comp AS (SELECT s, min(t) AS c FROM reach GROUP BY s)
SELECT e.vec_id, CAST(coalesce(n.c, 0) AS BIGINT) AS n_links, comp.c AS component_id, e.vec_id = comp.c AS kept
FROM embeddings e JOIN comp ON comp.s = e.vec_id LEFT JOIN n ON n.a = e.vec_id
"""

"""SimHash near-dedup: 64-bit fingerprints, shards by distance to vantage points, a vantage-point tree in each shard, components.

Fingerprints. Texts are lower-cased in A-Z, cut in words, and each 3-word shingle votes with its XXH64.

Shards. Two fingerprints within 3 bits agree in one of their 32-bit halves up to 1 bit, so each half has a forest of its own
that is searched with radius 1. A half is routed by its Hamming distances to ``levels`` vantage points, fingerprints of the table that
stand near 16 bits from each other: each distance falls in a ring of ``RING`` values, and the rings together name the shard. By the triangle
inequality the distances of two halves within 1 bit differ by at most 1, so a half whose distance is the lowest of its ring
is also sent to the ring below, and whatever lies within the radius meets in one shard at least. Levels grow with the logarithm of the
table (shards hold some ``SHARD_ROWS`` fingerprints); a level copies a third of the rows.

Why halves: the distances of unrelated 64-bit fingerprints to a point are 32 +- 4, so that rings searched with radius 3 prune little
for their copies (60 copies of each row for the selectivity that costs 2 x 6 here).

A shard is searched by a vantage-point tree over all 64 bits with radius 3: the median distance splits a node, and a query goes to both
sides when its ball crosses the boundary. Pairs are decided by their exact distance. Links are joined inside
the shard; only a row for each fingerprint and shard (the least it is joined to) leaves the task. Copies share a
fingerprint and are grouped before the search.

Shards with more than ``LEAF_ROWS`` fingerprints, which only many fingerprints in a small ball make, are split over tasks: each part is searched
against itself and each other part.

Nulls: null and empty texts have fingerprint zero and are linked like any other.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import NO_ID, Scratch, identified, join_hot, keyed, mixed, odd_constants, public_id, table, utf8, words_of
from lanemine.llm.graph import Forest, components

RADIUS = 3
SHINGLE = 3
RING = 3
SHARD_ROWS = 700
LEAF_ROWS = 20_000
GROUP_ROWS = 40_000
VANTAGE_SAMPLE = 512
HALF = np.uint64(0xFFFFFFFF)


def fingerprint(text: bytes, shingle: int = SHINGLE) -> int:
    """Signed 64-bit fingerprint of a text in UTF-8."""
    import xxhash

    words = words_of(text.lower())
    if not words:
        return 0
    n = max(1, len(words) - shingle + 1)
    digest = xxhash.xxh64_intdigest
    votes = np.zeros(64, np.int64)
    for k in range(0, n, 100_000):
        h = np.array([digest(b" ".join(words[i : i + shingle]), 42) for i in range(k, min(n, k + 100_000))], dtype=">u8")
        votes += np.unpackbits(h.view(np.uint8)).reshape(-1, 64).sum(axis=0, dtype=np.int64)
    return int(np.packbits(votes * 2 > n).view(">i8")[0])


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE) -> DataFrame:
    """_id, _th, fp: a row for each document."""

    def of(batches: Iterator) -> Iterator:
        for batch in batches:
            fp = [fingerprint(t, shingle) for t in utf8(batch.column(1))]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(fp, pa.int64())], ["_id", "_th", "fp"])

    return identified(docs, id_col, text_col).mapInArrow(of, "_id long, _th long, fp long")


def halves(codes: np.ndarray) -> np.ndarray:
    """The low and the high 32 bits of each code: 2 x n."""
    return np.stack([codes & HALF, codes >> np.uint64(32)])


def vantage_points(sample: np.ndarray, levels: int) -> np.ndarray:
    """2 x levels halves of sampled codes, each as near as can be to 16 bits from those chosen before: distances to them tell different things."""
    chosen = []
    for half in halves(sample):
        own = [half[0]]
        worst = np.zeros(len(half), np.int64)
        while len(own) < levels:
            worst = np.maximum(worst, np.abs(np.bitwise_count(half ^ own[-1]).astype(np.int64) - 16))
            own.append(half[int(worst.argmin())])
        chosen.append(own)
    return np.array(chosen, np.uint64).reshape(2, -1)[:, :levels]


def shards_of(codes: np.ndarray, vantage: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(index of the code, shard) for every shard that a code is sent to: its rings, and the rings below where its distance borders on them."""
    at, shards = [], []
    names = odd_constants(2 * vantage.shape[1] + 1, 41)
    for side, half in enumerate(halves(codes)):
        row, key = np.arange(len(codes)), np.full(len(codes), names[-1] * np.uint64(side), np.uint64)
        for level, point in enumerate(vantage[side]):
            ring, above = np.divmod(np.bitwise_count(half ^ point).astype(np.int64), RING)
            low = (above[row] == 0) & (ring[row] > 0)
            name = names[2 * level + side]
            key, row = np.r_[key + ring[row].astype(np.uint64) * name, key[low] + (ring[row[low]] - 1).astype(np.uint64) * name], np.r_[row, row[low]]
        at.append(row)
        shards.append(mixed(key))
    return np.concatenate(at), np.concatenate(shards)


class VantageTree:
    """Exact radius search over distinct 64-bit codes under Hamming distance."""

    def __init__(self, codes: np.ndarray, leaf: int = 64) -> None:
        self.codes, self.leaf = codes, leaf
        self.root = self._grow(np.arange(len(codes)))

    def _grow(self, at: np.ndarray):
        if len(at) <= self.leaf:
            return at
        far = np.bitwise_count(self.codes[at] ^ self.codes[at[0]])
        cut = int(np.median(far))
        near = far <= cut
        if near.all():
            cut, near = int(far.max()) - 1, far < far.max()
        if not near.any() or near.all():
            return at
        return at[0], cut, self._grow(at[near]), self._grow(at[~near])

    def pairs(self, queries: np.ndarray, radius: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """(query, code) index pairs within the radius; queries go down together."""
        todo = [(self.root, np.arange(len(queries)))]
        while todo:
            node, at = todo.pop()
            if not len(at):
                continue
            if isinstance(node, np.ndarray):
                for k in range(0, len(at), 4096):
                    q, c = np.nonzero(np.bitwise_count(queries[at[k : k + 4096], None] ^ self.codes[None, node]) <= radius)
                    yield at[k : k + 4096][q], node[c]
                continue
            vantage, cut, near, far = node
            d = np.bitwise_count(queries[at] ^ self.codes[vantage]).astype(np.int16)
            todo += [(near, at[d - radius <= cut]), (far, at[d + radius > cut])]


def leaf_links(codes: np.ndarray, side: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """(code, least code it is joined to) in one leaf, or between the two sides of a split leaf (side 0 and 1)."""
    left, right = (codes, codes) if not side.any() else (codes[side == 0], codes[side == 1])
    values = np.unique(np.r_[left, right])
    forest = Forest(len(values))
    for q, c in VantageTree(left).pairs(right, radius):
        for x, y in zip(np.searchsorted(values, right[q]).tolist(), np.searchsorted(values, left[c]).tolist(), strict=True):
            if x < y or side.any():
                forest.join(x, y)
    root = np.array([forest.find(x) for x in range(len(values))])
    moved = root != np.arange(len(values))
    return values[moved], values[root[moved]]


def near_links(codes: DataFrame, radius: int = RADIUS, leaf_rows: int = LEAF_ROWS, scratch: Scratch | None = None) -> DataFrame:
    """a, b: links whose components are those of all pairs of distinct fingerprints (column fp) within the radius.

    A link joins a fingerprint to the least one that its shard connects it to, which may itself be further away."""
    if radius != RADIUS:
        raise ValueError("halves are searched with a radius of 1, which holds for 3 bits in all")
    scratch = scratch or Scratch(codes.sparkSession, "shards")
    n = codes.count()
    levels = max(1, int(np.ceil(np.log(max(n / SHARD_ROWS, 1)) / np.log(3))))
    sample = [r.fp for r in codes.orderBy(F.xxhash64("fp", F.lit(7)), "fp").limit(VANTAGE_SAMPLE).select("fp").collect()]
    vantage = vantage_points(np.array(sample or [0], np.int64).view(np.uint64), levels)

    def route(batches: Iterator) -> Iterator:
        for batch in batches:
            fp = batch.column(0).to_numpy()
            at, shard = shards_of(fp.view(np.uint64), vantage)
            yield pa.RecordBatch.from_arrays([pa.array(shard.view(np.int64)), pa.array(fp[at])], ["shard", "fp"])

    # how tasks are cut follows from shard sizes, counted on a part of the codes where shards may be large; results don't depend on it
    part = max(1, min(64, leaf_rows // 256))
    counted = codes.where(F.pmod(F.xxhash64("fp", F.lit(9)), F.lit(part)) == 0).select("fp").mapInArrow(route, "shard long, fp long").groupBy("shard").agg((F.count("*") * part).alias("n"))
    full = scratch.save(counted.where(F.col("n") > leaf_rows).select("shard", F.ceil(F.col("n") / leaf_rows).cast("int").alias("parts")))
    few = F.broadcast if full.count() <= 100_000 else (lambda x: x)
    placed = codes.select("fp").mapInArrow(route, "shard long, fp long").join(few(full), "shard", "left").withColumn("parts", F.coalesce("parts", F.lit(1)))
    own = F.pmod(F.xxhash64("fp"), F.col("parts")).cast("int")
    split = placed.withColumn("own", own).withColumn("o", F.explode(F.sequence(F.lit(0), F.col("parts") - 1)))
    split = split.select("shard", F.least("own", "o").alias("p"), F.greatest("own", "o").alias("q"), "fp", (F.col("own") > F.col("o")).cast("int").alias("side"))
    groups = max(16, int(n * 2 * (1 + 1 / RING) ** levels) // GROUP_ROWS)

    def search(batch: pa.Table) -> pa.Table:
        shard, p, q, side = (batch.column(c).to_numpy() for c in ("shard", "p", "q", "side"))
        codes = batch.column("fp").to_numpy().view(np.uint64)
        order = np.lexsort((q, p, shard))
        shard, p, q, side, codes = shard[order], p[order], q[order], side[order], codes[order]
        cut = np.flatnonzero(np.r_[True, (shard[1:] != shard[:-1]) | (p[1:] != p[:-1]) | (q[1:] != q[:-1]), True])
        found = [leaf_links(codes[i:j], side[i:j], radius) for i, j in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True) if j - i > 1]
        a, b = (np.concatenate([f[k] for f in found]) if found else np.empty(0, np.uint64) for k in range(2))
        return pa.table({"a": pa.array(a.view(np.int64)), "b": pa.array(b.view(np.int64))})

    group = F.pmod(F.xxhash64("shard", "p", "q"), F.lit(groups))
    return split.withColumn("group", group).groupBy("group").applyInArrow(search, "a long, b long").distinct()


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", shingle: int = SHINGLE, radius: int = RADIUS) -> DataFrame:
    """_id, _th, fp, root (fingerprint that names the group), component (smallest id reachable, itself included).

    Unrelated rows whose ids are null or repeat have one component but roots of their own."""
    scratch = Scratch(docs.sparkSession, "simhash")
    prints = scratch.save(fingerprints(docs, id_col, text_col, shingle))
    codes = prints.groupBy("fp").agg(F.min("_id").alias("least"))
    codes = scratch.save(codes)
    root = components(near_links(codes, radius, scratch=scratch), scratch)
    joined = scratch.save(codes.join(root.withColumnRenamed("node", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root")))
    least = joined.groupBy("root").agg(F.min("least").alias("component"))
    groups = scratch.save(join_hot(joined.select("fp", "root"), least, "root", scratch).select("fp", "root", "component"))
    return join_hot(prints, groups, "fp", scratch)


def one_of_each_group(docs: DataFrame) -> DataFrame:
    """The rows of ``docs``, all their columns, that stay: the document of the smallest id of each group, once."""
    alike = near_groups(docs).groupBy("root", "_id", "_th").agg(F.count("*").alias("n"))
    least = alike.groupBy("root").agg(F.min(F.struct("_id", "_th", "n")).alias("k")).select("k.*")
    rows, i, th = keyed(docs)
    keep = Scratch(docs.sparkSession, "kept").save(least.toDF(i, th, "n"))

    def of(which: DataFrame) -> DataFrame:  # narrow rows are hashed, so texts are neither sorted nor held
        return rows.join(which.select(i, th).hint("shuffle_hash"), [i, th], "left_semi")

    out, again = of(keep.where("n = 1")), keep.where("n > 1")
    if not again.isEmpty():  # rows of equal id and text
        out = out.union(of(again).dropDuplicates([i, th]))
    return out.select(*docs.columns)


def op7_simhash_near_dedup(spark, sf_dir: str) -> DataFrame:
    out = near_groups(table(spark, sf_dir, "documents"))
    return out.select(public_id(name="doc_id"), F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.when(F.col("component") != NO_ID, F.col("component")).alias("component_id"))

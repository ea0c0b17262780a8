"""Ways to count a pattern, and thresholds."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.sources.tables import settled


@dataclass(frozen=True)
class Support:
    """An absolute number, or a share of a base (days or pieces) rounded up."""

    abs: int | None = None
    frac: float | None = None

    def of(self, base: int) -> int:
        return self.abs if self.abs is not None else max(1, math.ceil(round(self.frac * base, 9)))


def support_transactions(emb: DataFrame, gid: list[str], by: list[str] | None = None) -> DataFrame:
    """by..., code, support: graph transactions that hold the pattern."""
    return emb.select(*(by or []), "code", *gid).distinct().groupBy(*(by or []), "code").agg(F.count("*").alias("support"))


def support_embeddings(emb: DataFrame) -> DataFrame:
    """Distinct embeddings, overlapping ones too; not anti-monotone: a star of n spokes holds C(n, 2) stars of two."""
    return emb.groupBy("code").agg(F.count_distinct("eids").alias("support"))


def support_mni(emb: DataFrame, by: list[str] | None = None) -> DataFrame:
    """by..., code, support. Minimum image: the least number of distinct vertices that any node of the pattern takes over all embeddings; anti-monotone.

    ``emb`` carries ``orbit`` of ``with_codes``: an embedding is an edge set, which automorphisms map to itself, so a node's images are those of its whole orbit."""
    each = emb.select(*(by or []), "code", F.explode(F.arrays_zip("orbit", "vids")).alias("x")).select(*(by or []), "code", "x.orbit", F.col("x.vids").alias("v")).distinct()
    return each.groupBy(*(by or []), "code", "orbit").agg(F.count("*").alias("images")).groupBy(*(by or []), "code").agg(F.min("images").alias("support"))


#: Up to so many instances, each pattern's are chosen in one task; both ways choose the same.
TASK_INSTANCES = 2_000_000


def disjoint_instances(emb: DataFrame, on: str = "vertices", engine: str = "auto") -> DataFrame:
    """code, eids, vids of a maximal set of instances that share no vertex (or edge): the first in hash order that fits, then the next.

    'task' runs each pattern in one task; 'rounds' takes all local minima of the order at once, until none is left. Both give the same set; 'auto'
    takes tasks up to ``TASK_INSTANCES`` instances in all.
    """
    col = "vids" if on == "vertices" else "eids"
    ranked = emb.select("code", "eids", "vids", F.md5(F.array_join("eids", ",")).alias("prio"))
    if engine == "auto":
        engine = "task" if ranked.limit(TASK_INSTANCES + 1).count() <= TASK_INSTANCES else "rounds"
    if engine == "task":

        def greedy(part):
            used: set = set()
            keep = []
            part = part.sort_values("prio")
            for i, items in zip(part.index, part[col], strict=True):
                if used.isdisjoint(items):
                    used.update(items)
                    keep.append(i)
            return part.loc[keep, ["code", "eids", "vids"]]

        return ranked.groupBy("code").applyInPandas(greedy, "code string, eids array<long>, vids array<long>")
    left, chosen = settled(ranked), None
    while not left.isEmpty():
        each = left.select("code", "prio", F.explode(col).alias("x"))
        least = each.groupBy("code", "x").agg(F.min("prio").alias("low"))
        lost = each.join(least, ["code", "x"]).where("prio <> low").select("code", "prio").distinct()
        won = settled(left.join(lost, ["code", "prio"], "left_anti"))
        taken = won.select("code", F.explode(col).alias("x"))
        hit = each.join(taken, ["code", "x"], "left_semi").select("code", "prio").distinct()
        left = settled(left.join(hit, ["code", "prio"], "left_anti"))
        part = won.select("code", "eids", "vids")
        chosen = part if chosen is None else chosen.union(part)
    return chosen if chosen is not None else ranked.select("code", "eids", "vids")


def support_disjoint(emb: DataFrame, on: str = "vertices", engine: str = "auto") -> DataFrame:
    """Instances that don't overlap: a lower bound of the largest such number."""
    return disjoint_instances(emb, on, engine).groupBy("code").agg(F.count("*").alias("support"))

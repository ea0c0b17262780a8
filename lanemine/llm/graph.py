"""Connected components over links that stay distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.llm.common import Scratch, hot_keys, join_hot


def components(links: DataFrame, scratch: Scratch) -> DataFrame:
    """node, root: the smallest node reachable, for every node of ``links`` (columns a, b, both long).

    Each round passes the smallest label over the links, hooks the label it replaces to it, and follows
    labels once more, so rounds grow with the logarithm of the longest path. A round is a table in the shared folder.
    A hub of many links, and the label of a large component, are hot keys: their rows meet by a bounded broadcast.
    """
    pairs = links.where("a <> b")
    both = scratch.save(pairs.select("a", "b").union(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct())
    hubs = hot_keys(both, "b", scratch)
    label = scratch.save(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("m")).select("node", F.least("node", "m").alias("root")))
    while True:
        near = join_hot(both, label.withColumnRenamed("node", "b"), "b", scratch, hot=hubs).groupBy(F.col("a").alias("node")).agg(F.min("root").alias("near"))
        seen = scratch.save(label.join(near, "node").select("node", "root", F.least("root", "near").alias("low")))
        hook = seen.where("low < root").groupBy(F.col("root").alias("node")).agg(F.min("low").alias("hook"))
        low = scratch.save(seen.join(hook, "node", "left").select("node", "root", F.least("low", F.coalesce("hook", "low")).alias("low")))
        jump = low.select(F.col("node").alias("low"), F.col("low").alias("next"))
        new = scratch.save(join_hot(low, jump, "low", scratch, "left").select("node", "root", F.least("low", F.coalesce("next", "low")).alias("low")))
        moved = new.where("low <> root").limit(1).count()
        for old in (label, seen, low):
            scratch.drop(old)
        label = new.select("node", F.col("low").alias("root"))
        label._scratch = new._scratch
        if not moved:
            scratch.drop(both)
            return label


class Forest:
    """Union-find over 0..n-1 inside one task."""

    def __init__(self, n: int) -> None:
        self.up = list(range(n))

    def find(self, x: int) -> int:
        up = self.up
        while up[x] != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    def join(self, x: int, y: int) -> None:
        x, y = self.find(x), self.find(y)
        if x != y:
            self.up[max(x, y)] = min(x, y)

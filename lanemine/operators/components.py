"""Weakly connected components, for one graph or for all graphs of a set at once."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.sources.tables import settled


def connected_components(edges: DataFrame, scope: list[str] | None = None) -> DataFrame:
    """scope..., vid, comp (smallest vertex id reachable), by rounds of label passing, hooking and shortcuts.

    Rounds grow with the logarithm of a component's width; each is a table in the shared folder, and one row tells whether
    anything moved. Scopes run together under compound keys, so a day with one huge component and thousands of small days cost one job.
    """
    scope = scope or []
    both = settled(edges.select(*scope, F.col("src").alias("a"), F.col("dst").alias("b")).union(edges.select(*scope, F.col("dst"), F.col("src"))).distinct())
    label = settled(both.groupBy(*scope, F.col("a").alias("vid")).agg(F.min("b").alias("m")).select(*scope, "vid", F.least("vid", "m").alias("comp")))
    while True:
        near = both.join(label.withColumnRenamed("vid", "b"), [*scope, "b"]).groupBy(*scope, F.col("a").alias("vid")).agg(F.min("comp").alias("near"))
        seen = label.join(near, [*scope, "vid"]).select(*scope, "vid", "comp", F.least("comp", "near").alias("low"))
        hook = seen.where("low < comp").groupBy(*scope, F.col("comp").alias("vid")).agg(F.min("low").alias("hook"))
        low = seen.join(hook, [*scope, "vid"], "left").select(*scope, "vid", "comp", F.least("low", F.coalesce("hook", "low")).alias("low"))
        jump = low.select(*scope, F.col("vid").alias("low"), F.col("low").alias("next"))
        new = settled(low.join(jump, [*scope, "low"], "left").select(*scope, "vid", "comp", F.least("low", F.coalesce("next", "low")).alias("low")))
        label = new.select(*scope, "vid", F.col("low").alias("comp"))
        if new.where("low <> comp").isEmpty():
            return label


def components_in_task(edges: DataFrame, scope: list[str]) -> DataFrame:
    """The same where each scope (a day) fits a task: one shuffle, no rounds."""
    kinds = {f.name: f.dataType.simpleString() for f in edges.schema.fields}

    def search(part):
        import numpy as np
        import pandas as pd

        ids, flat = np.unique(np.concatenate([part["src"], part["dst"]]), return_inverse=True)
        a, b = flat[: len(part)], flat[len(part) :]
        low = np.arange(len(ids))
        while True:
            new = low.copy()
            np.minimum.at(new, a, low[b])
            np.minimum.at(new, b, low[a])
            new = new[new]
            if (new == low).all():
                break
            low = new
        return pd.DataFrame({**{s: part[s].iloc[0] for s in scope}, "vid": ids, "comp": ids[low]})

    schema = ", ".join([*(f"{s} {kinds[s]}" for s in scope), "vid long", "comp long"])
    return edges.select(*scope, "src", "dst").groupBy(*scope).applyInPandas(search, schema)


def split_components(edges: DataFrame, scope: list[str], in_task: bool = True) -> DataFrame:
    """+comp: each edge with the component it lies in."""
    comp = components_in_task(edges, scope) if in_task else connected_components(edges, scope)
    return edges.join(comp.withColumnRenamed("vid", "src"), [*scope, "src"])

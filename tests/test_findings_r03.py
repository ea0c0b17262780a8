"""What the finding of the third round showed, on small inputs."""

from __future__ import annotations

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from lanemine.operators import levelwise, partition
from lanemine.plans import methods, workloads


def _random_edges(spark, seed: int, vertices: int, n: int, labels: int = 3):
    rng = random.Random(seed)
    rows = {(a * 7 - 20, b * 7 - 20, rng.randrange(labels)) for a, b in ((rng.randrange(vertices), rng.randrange(vertices)) for _ in range(n)) if a != b}
    return spark.createDataFrame(sorted(rows), "src long, dst long, elabel int")


def _rows(df):
    return sorted(tuple(r) for r in df.collect())


def test_hashes_are_those_of_the_engine(spark):
    rng = random.Random(1)
    a, b = (np.array([rng.randrange(-(1 << 63), 1 << 63) for _ in range(50)] + [0, -1, 5]) for _ in range(2))
    df = spark.createDataFrame(list(zip(a.tolist(), b.tolist(), strict=True)), "a long, b long")
    for rep in (0, 7, -3):
        want = [r[0] for r in df.select(F.xxhash64("a", F.lit(rep), F.lit(1 << 40), "b")).collect()]
        assert partition._xxhash(a, rep, 1 << 40, b).tolist() == want


@pytest.mark.parametrize("most", [4, 60])
def test_regions_in_tasks_are_those_of_joins(spark, monkeypatch, most):
    """also where a round moves nothing in one repetition, and in scattered graphs."""
    for seed, vertices, n in ((0, 300, 900), (1, 400, 300)):
        edges = partition.repetitions(_random_edges(spark, seed, vertices, n), 3).withColumn("rep", F.col("rep").cast("int"))
        got = _rows(partition.regions(edges, most, seed, 6))
        monkeypatch.setattr(partition, "TASK_LINKS", -1)
        assert got == _rows(partition.regions(edges, most, seed, 6))
        monkeypatch.undo()


@pytest.mark.parametrize("engine", ["local", "blocked"])
def test_splits_in_one_job_are_those_alone(spark, engine):
    """k = 3 has pieces for one block alone, the others for more."""
    edges, pairs = _random_edges(spark, 3, 60, 400), [(3, "bf"), (8, "bf"), (8, "df"), (16, "df")]
    options = {"m": 2, "seed": 5, "engine": engine, "max_block_edges": 100}
    both = partition.split_graph(edges, [k for k, _ in pairs], [order for _, order in pairs], **options)
    for i, (k, order) in enumerate(pairs):
        alone = partition.split_graph(edges, k, order, **options)
        assert alone.columns == ["rep", "gid", "ord", "src", "dst", "elabel"]
        assert _rows(both.where(F.col("run") == i).drop("run")) == _rows(alone) and alone.count() == 2 * edges.count()


@pytest.mark.parametrize("directed", [True, False])
@pytest.mark.parametrize("most", [None, 3])
def test_patterns_counted_in_tasks_are_those_of_joins(spark, monkeypatch, directed, most):
    """scopes of several columns, repeated rows, rare labels, parallel and opposite edges."""
    rng = random.Random(4)
    rows = [(rng.randrange(2), f"g{rng.randrange(9)}", a, b, min(rng.randrange(4), rng.randrange(4))) for a, b in (rng.sample(range(6), 2) for _ in range(400))]
    df = spark.createDataFrame(rows + rows[:50], "rep int, gid string, src long, dst long, elabel int")
    mine = lambda: levelwise.frequent_subgraphs(df, 7, 2, ["gid"], ["rep"], directed=directed, max_embeddings=most)
    monkeypatch.setattr(levelwise, "TASK_ROWS", 60)
    got = mine()
    monkeypatch.setattr(levelwise, "TASK_EDGES", 0)
    want = mine()
    assert got.columns == want.columns and dict(got.dtypes) == dict(want.dtypes) and got.count() > 20
    assert _rows(got.drop("truncated")) == _rows(want.drop("truncated"))
    assert _rows(got.where("ne = 2")) == _rows(want.where("ne = 2")) and got.where("truncated").isEmpty() == (most is None)
    assert _rows(got.where("ne = 1")) == _rows(want.where("ne = 1"))


def test_keys_too_wide_for_a_long_keep_their_order():
    rng = random.Random(5)
    cols = [np.array([rng.randrange(4) * (1 << 38) for _ in range(200)]) for _ in range(3)]
    rows = list(zip(*(c.tolist() for c in cols), strict=True))
    key = levelwise._packed(*[(c, 1 << 41) for c in cols])[0].tolist()
    assert all((a < b) == (x < y) for a, x in zip(rows, key, strict=True) for b, y in zip(rows, key, strict=True))


def test_pieces_of_all_splits_are_written_once(spark, sf, monkeypatch):
    """loads are joined once for all labels, pieces are not written again to be mined, and neither degrees nor pairs of edges are listed."""
    made, joined, months, kept = [], [], methods.six_months, levelwise.settled
    for module in (levelwise, workloads):
        monkeypatch.setattr(module, "settled", lambda df, name=module.__name__: made.append((name, df := kept(df))) or df)
    for module in (methods, workloads):
        monkeypatch.setattr(module, "six_months", lambda *a: joined.append(1) or months(*a))
    got = workloads.run_w8(spark, sf, ("gw", "td"), (1, 2), 2).collect()
    edges = {label: methods.simple(methods.city_edges(spark, sf, label)).count() for label in ("gw", "td")}
    assert len(joined) == 1 + 2 and len([r for r in got if r.metric == "patterns"]) == 8
    sizes = [(name, df.count()) for name, df in made]
    assert sum(n for name, n in sizes if name == workloads.__name__) <= 8 * sum(edges.values()) + 3 * max(edges.values()) + sum(edges.values())
    assert max(n for name, n in sizes if name == levelwise.__name__) <= 4 * max(edges.values())

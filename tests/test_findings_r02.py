"""What the findings of the second round showed, on small inputs."""

from __future__ import annotations

import itertools
import math
import random
import time
from collections import Counter

import pytest
from pyspark.sql import functions as F

from lanemine.operators import canon, levelwise, mixture, network, partition, synth
from lanemine.plans import methods, surface, workloads
from lanemine.sources.tables import load


def test_shares_keep_the_largest_piece_least():
    assert partition.shares({0: 190, 1: 100, 2: 310}, 6) == {0: 2, 1: 1, 2: 3}
    rng = random.Random(3)
    for _ in range(50):
        own = {b: rng.randint(50, 150) for b in range(rng.randint(1, 10))}
        got = partition.shares(own, 2 * len(own))
        assert sum(got.values()) == 2 * len(own) and max(own[b] / got[b] for b in own) <= max(own.values()) / 2


def test_blocked_pieces_keep_their_budget_in_scattered_graphs(spark):
    """one large component beside many of one edge."""
    edges = spark.createDataFrame([(0, v, 0) for v in range(1, 61)] + [(1000 + 2 * v, 1001 + 2 * v, 0) for v in range(60)], "src long, dst long, elabel int")
    for seed in range(3):
        pieces = partition.split_graph(edges, 8, "bf", 1, seed, engine="blocked", max_block_edges=40).collect()
        assert len(pieces) == len({(r.src, r.dst) for r in pieces}) == 120
        assert max(Counter(r.gid for r in pieces).values()) <= 1.5 * 120 / 8 + 1


def test_a_hub_is_walked_once_whatever_its_degree():
    """one edge at a time from a vertex of many must not look at all of them again each time."""
    n = 12_000
    at = time.perf_counter()
    piece, _ = partition.walk([0] * n, list(range(1, n + 1)), 4, "df", 0, 0, expand="one")
    assert time.perf_counter() - at < 4 and set(Counter(piece).values()) == {n // 4}


def _listed(rows, directed):
    """support by code of patterns of up to two edges, and the most embeddings in one graph, by listing all pairs of edges."""
    graphs = {}
    for g, s, d, x in rows:
        graphs.setdefault(g, set()).add((s, d, x) if directed or s < d else (d, s, x))
    found = {}
    for g, edges in graphs.items():
        for pair in [(e,) for e in edges] + list(itertools.combinations(sorted(edges), 2)):
            at = {}
            for s, d, _ in pair:
                at.setdefault(s, len(at)), at.setdefault(d, len(at))
            if len(pair) == 2 and len(at) == 4:
                continue
            code = canon.canonical_code(";".join(f"{at[s]}-{at[d]}-{x}" for s, d, x in pair), directed)
            found.setdefault(code, Counter())[g] += 1
    return {c: (len(n), max(n.values())) for c, n in found.items()}


@pytest.mark.parametrize("directed", [True, False])
def test_two_edge_patterns_are_counted_as_listed(spark, directed):
    """parallel and opposite edges, hubs and paths."""
    rng = random.Random(8)
    rows = [(g, *rng.sample(range(5), 2), rng.randrange(3)) for g in range(6) for _ in range(rng.randint(3, 25))]
    df = spark.createDataFrame(rows, "gid long, src long, dst long, elabel int")
    got = levelwise.frequent_subgraphs(df, 2, 2, ["gid"], directed=directed, max_embeddings=7).collect()
    want = {c: (n, most > 7) for c, (n, most) in _listed(rows, directed).items() if n >= 2}
    assert {r.code: r.support for r in got} == {c: n for c, (n, _) in want.items()}
    assert {r.code: r.truncated for r in got if r.ne == 2} == {c: cut for c, (_, cut) in want.items() if ";" in c}


def test_a_hub_in_a_piece_is_not_listed(spark):
    """a hub of 20,000 spokes holds 200 million pairs."""
    hub = synth.hub(spark, 20_000).withColumn("gid", F.lit(0))
    at = time.perf_counter()
    got = levelwise.frequent_subgraphs(hub, 1, 2, ["gid"], max_embeddings=100).collect()
    assert {(r.code, r.truncated) for r in got if r.ne == 2} == {("0-1-0;0-2-0", True)} and time.perf_counter() - at < 40


def _lane_sets(rows, least, most):
    """support of connected lane sets, and whether they are hubs, by listing."""
    days = {}
    for g, *lane in rows:
        days.setdefault(g, set()).add(tuple(lane))
    found = Counter()
    for lanes in days.values():
        for size in range(1, most + 1):
            for combo in itertools.combinations(sorted(lanes), size):
                seen, left = set(combo[0][:2]), list(combo[1:])
                while near := [x for x in left if seen & set(x[:2])]:
                    seen |= {v for x in near for v in x[:2]}
                    left = [x for x in left if x not in near]
                if not left:
                    found[combo] += 1
    return {c: n for c, n in found.items() if n >= least}


@pytest.mark.parametrize("days", [9, 70])
def test_lane_sets_by_masks_are_those_listed(spark, days, monkeypatch):
    """F7, F8, F9: triples, opposite and parallel lanes, more days than bits in a word."""
    rng = random.Random(days)
    rows = [(g, *rng.sample([1, 2, 3, 10, 20], 2), rng.randrange(2)) for g in range(days) for _ in range(12)]
    df = spark.createDataFrame(rows, "gid long, src long, dst long, elabel int")
    want = _lane_sets(rows, max(2, days // 12), 3)
    monkeypatch.setattr(levelwise, "_masks_pay", lambda *_: True)
    got = levelwise.lane_sets_with_hubs(df, max(2, days // 12), 3, ["gid"]).collect()
    assert len(got) == len({tuple(r.lanes) for r in got}) == len(want)
    assert {tuple(r.lanes): (r.ne, r.support) for r in got} == {tuple(sorted(f"{s}>{d}#{x}" for s, d, x in c)): (len(c), n) for c, n in want.items()}
    hubs = {tuple(sorted(f"{s}>{d}#{x}" for s, d, x in c)) for c in want if len({x[0] for x in c}) == 1 or len({x[1] for x in c}) == 1}
    assert {tuple(r.lanes) for r in got if r.hub} == hubs
    codes = levelwise.frequent_subgraphs(df, max(2, days // 12), 2, ["gid"], vertex_label="location").collect()
    assert {(r.code, r.ne, r.support) for r in codes} == {(";".join(sorted(f"{s}-{d}-{x}" for s, d, x in c)), len(c), n) for c, n in want.items() if len(c) < 3}


def test_triples_are_made_once_and_not_once_a_day(spark, monkeypatch):
    """F8, F9: every lane of a hub on every day."""
    made = []
    monkeypatch.setattr(levelwise, "settled", lambda df, keep=levelwise.settled: made.append(df := keep(df)) or df)
    days = spark.range(64).select(F.col("id").alias("gid"), F.explode(F.sequence(F.lit(1).cast("long"), F.lit(40).cast("long"))).alias("dst")).select("gid", F.lit(0).cast("long").alias("src"), "dst", F.lit(0).alias("elabel"))
    assert {r["ne"]: r["count"] for r in levelwise.frequent_lane_sets(days, 60, 3, ["gid"]).groupBy("ne").count().collect()} == {1: 40, 2: 780, 3: 9880}
    assert max(df.count() for df in made) == 64 * 40


def test_rows_with_weights_give_the_same_mixture(spark):
    """rows that are alike may count as one."""
    rng = random.Random(6)
    rows = [(str(i), rng.randrange(4) + 10 * (i % 2), rng.randrange(3), "ab"[rng.randrange(2)]) for i in range(300)]
    df = spark.createDataFrame(rows, "tid string, x long, y long, c string")
    alike = df.groupBy("x", "y", "c").agg(F.count("*").alias("w"))
    a = mixture.em_cluster(df, ["x", "y"], ["c"], 3, 4, tol=0, init="quantile")
    b = mixture.em_cluster(alike, ["x", "y"], ["c"], 3, 4, tol=0, init="quantile", weight="w", cuts=mixture._cuts(df, "x", 3))
    assert a.loglik == pytest.approx(b.loglik, rel=1e-9) and a.weight == pytest.approx(b.weight, rel=1e-9)
    assert mixture.log_likelihood(df, a) == pytest.approx(mixture.log_likelihood(alike, a, "w"), rel=1e-9)
    assert sum(r.n for r in mixture.ml_mixture(df, ["x", "y"], 2).collect()) == 300


def test_a_step_reads_a_row_of_sums_a_task(spark):
    """likelihoods as the densities say, nulls and unknown values passed over."""
    df = spark.createDataFrame([(0.0, "a"), (1.0, "a"), (5.0, "b"), (6.0, None), (None, "b")], "x double, c string")
    m = mixture.Mixture(["x"], {"c": ["a", "b"]}, {"x": 0.0}, {"x": 1.0}, [0.5, 0.5], [{"x": 0.0}, {"x": 5.0}], [{"x": 1.0}, {"x": 2.0}], [{"c": {"a": 0.9, "b": 0.1}}, {"c": {"a": 0.2, "b": 0.8}}], [])
    normal = lambda x, mu, s: math.exp(-(((x - mu) / s) ** 2) / 2) / s / math.sqrt(2 * math.pi)
    both = [(0.5 * normal(x, 0, 1) * p, 0.5 * normal(x, 5, 2) * q) for x, p, q in ((0, 0.9, 0.2), (1, 0.9, 0.2), (5, 0.1, 0.8), (6, 1, 1))]
    assert mixture.log_likelihood(df, m) == pytest.approx(sum(math.log(a + b) for a, b in both))
    got = {r.x: r for r in mixture.memberships(df, m).collect()}
    assert [got[x].p[0] for x in (0, 1, 5, 6)] == pytest.approx([a / (a + b) for a, b in both]) and got[None].cluster is None
    assert [got[x].cluster for x in (0, 1, 5, 6)] == [0, 0, 1, 1]
    new = mixture._maximised(df, m)
    n0 = sum(a / (a + b) for a, b in both)
    assert new.weight[0] == pytest.approx(n0 / 5) and new.mean[0]["x"] == pytest.approx(sum(x * a / (a + b) for x, (a, b) in zip((0, 1, 5, 6), both)) / n0)


def test_shapes_are_those_of_the_loads(spark, sf):
    """raw shapes come from the tables, each once, and stand for all ways that two lanes meet."""
    rows = surface.Q["udf_scalar_code"][0](spark, sf).collect()
    lanes = [tuple(r) for r in methods.simple(methods.nation_edges(spark, sf)).select("src", "dst", "elabel").collect()]
    want = set()
    for a, b in itertools.permutations(lanes, 2):
        at = {}
        for v in (*a[:2], *b[:2]):
            at.setdefault(v, len(at))
        if len(at) < 4:
            want.add(f"0-1-{a[2]};{at[b[0]]}-{at[b[1]]}-{b[2]}")
    assert len(rows) == len(want) and {r.shape for r in rows} == want and all(canon.is_isomorphic(r.shape, r.code) for r in rows)
    for a, b in itertools.combinations(random.Random(1).sample(rows, 60), 2):
        assert (a.code == b.code) == canon.is_isomorphic(a.shape, b.shape)


def test_line_items_are_dealt_to_graphs(spark):
    """an order's lines in one graph, equal keys under equal labels, repeats once, lines without a key or quantity left out."""
    rows = [(1, 5, 5, 1.0), (1, 5, 5, 10.0), (1, 5, 6, 11.0), (1, 7, 6, 50.0), (2, 5, 6, 11.0), (None, 5, 6, 1.0), (3, None, 6, 1.0), (3, 5, None, 1.0), (3, 5, 6, None)]
    lines = spark.createDataFrame(rows, "l_orderkey long, l_suppkey long, l_partkey long, l_quantity double")
    got = [tuple(r) for r in network.dealt_graphs(lines, 1 << 40, 1 << 40).collect()]
    gid = {x: {g for g, *_ in got if [y[0] for y in got].count(g) == n} for x, n in ((1, 3), (2, 1))}
    assert len(got) == 4 and all(len(g) == 1 for g in gid.values())
    one, two = (sorted(x[1:] for x in got if x[0] in gid[k]) for k in (1, 2))
    assert sorted(x[2] for x in one) == [0, 1, 4] and [x[2] for x in two] == [1] and two[0] in one
    assert len({x[0] for x in one}) == len({x[1] for x in one}) == 2 and not {x[0] for x in one} & {x[1] for x in one}
    small = network.dealt_graphs(lines, 2, 3).collect()
    assert all(0 <= r.gid < 2 and 0 <= r.src < 3 and 0 <= r.dst < 3 and r.src != r.dst for r in small)


def test_patterns_of_the_line_items_are_those_listed(spark, sf):
    """all line items are mined, with few labels and with more."""
    got = workloads.run_w18(spark, sf, 60, (8, 40)).where("metric = 'patterns'").collect()
    lines = load(spark, sf, "lineitem")
    want = [len(_lane_sets([tuple(r) for r in network.dealt_graphs(lines, 60, n).collect()], 10, 2)) for n in (8, 40)]
    assert [(r.config, r.value) for r in got] == [("8 labels, finished", want[0]), ("40 labels, finished", want[1])] and want[0] > 8 * 7 * 5

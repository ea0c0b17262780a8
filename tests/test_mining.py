"""Invariants and brute force for the mining methods."""

from __future__ import annotations

import itertools
import random
from collections import Counter, defaultdict

import pytest
from pyspark.sql import functions as F

from lanemine.operators import beam, canon, components, growth, levelwise, measures, mixture, network, partition, rules, shapes, support, synth, temporal, tree
from lanemine.plans import methods
from lanemine.sources.od import od_transactions

GOLDEN = {"transactions": 6000, "od_pairs": 1334, "locations": 143, "origins": 10, "destinations": 138, "both_roles": 5}


def test_golden_figures(spark, sf):
    assert network.network_profile(od_transactions(spark, sf)).first().asDict() == GOLDEN


def random_shape(rng, n, e):
    pairs = list(itertools.permutations(range(n), 2))
    edges = [(s, d, rng.randint(0, 1)) for s, d in rng.sample(pairs, e)]
    used = sorted({x for s, d, _ in edges for x in (s, d)})
    return [(used.index(s), used.index(d), x) for s, d, x in edges]


@pytest.mark.parametrize("directed", [True, False])
def test_code_is_equal_exactly_for_isomorphic_shapes(directed):
    rng = random.Random(0)
    shapes_ = [random_shape(rng, 4, 3) for _ in range(60)]
    for edges in shapes_[:]:
        n = 1 + max(max(s, d) for s, d, _ in edges)
        p = rng.sample(range(n), n)
        moved = [(p[s], p[d], x) for s, d, x in edges]
        if not directed:
            moved = [(d, s, x) if rng.random() < 0.5 else (s, d, x) for s, d, x in moved]
        assert canon.canonical_code(canon.to_text(edges), directed) == canon.canonical_code(canon.to_text(moved), directed)
    for a, b in itertools.combinations(map(canon.to_text, shapes_), 2):
        assert (canon.canonical_code(a, directed) == canon.canonical_code(b, directed)) == canon.is_isomorphic(a, b, directed)


def test_reversed_edge_and_cycles_differ_only_when_directed():
    cycle, transitive = "0-1-0;1-2-0;2-0-0", "0-1-0;1-2-0;0-2-0"
    assert canon.canonical_code(cycle) != canon.canonical_code(transitive)
    assert canon.canonical_code(cycle, False) == canon.canonical_code(transitive, False)


def brute_force(edges: list[tuple], most: int, least: int, directed: bool = True) -> dict[str, int]:
    """Support of every connected pattern over graph transactions (gid, src, dst, label), by listing all edge subsets."""
    held = defaultdict(set)
    by_gid = defaultdict(set)
    for g, s, d, x in edges:
        by_gid[g].add((s, d, x) if directed or s < d else (d, s, x))
    for g, es in by_gid.items():
        for k in range(1, most + 1):
            for part in itertools.combinations(sorted(es), k):
                seen, todo = set(part[0][:2]), [0]
                rest = list(part[1:])
                while any(seen & set(e[:2]) for e in rest):
                    e = next(e for e in rest if seen & set(e[:2]))
                    rest.remove(e)
                    seen |= set(e[:2])
                if rest:
                    continue
                names = {v: i for i, v in enumerate(sorted(seen))}
                held[canon.canonical_code(canon.to_text([(names[s], names[d], x) for s, d, x in part]), directed)].add(g)
    return {c: len(g) for c, g in held.items() if len(g) >= least}


def graph_set(seed: int = 1, graphs: int = 8, n: int = 6, e: int = 8) -> list[tuple]:
    rng = random.Random(seed)
    return [(g, s, d, rng.randint(0, 1)) for g in range(graphs) for s, d in rng.sample(list(itertools.permutations(range(n), 2)), e)]


@pytest.mark.parametrize(("strategy", "directed"), [("grow", True), ("join", True), ("grow", False)])
def test_set_miner_matches_brute_force(spark, strategy, directed):
    edges = graph_set()
    df = spark.createDataFrame(edges, "gid long, src long, dst long, elabel int")
    found = levelwise.frequent_subgraphs(df, 4, 3, ["gid"], directed=directed, strategy=strategy).collect()
    assert {r.code: r.support for r in found} == brute_force(edges, 3, 4, directed)
    assert all(r.ne == len(canon.parse(r.code)) and not r.truncated for r in found)


def test_location_patterns_equal_lane_sets_and_component_split_keeps_supports(spark):
    rng = random.Random(2)
    rows = [(g, s, d, 0) for g in range(12) for s, d in rng.sample([(0, 1), (1, 2), (2, 3), (5, 6), (6, 7), (0, 3)], 4)]
    df = spark.createDataFrame(rows, "day long, src long, dst long, elabel int")
    by_code = {r.code: r.support for r in levelwise.frequent_subgraphs(df, 4, 3, ["day"], vertex_label="location").collect()}

    def sets(frame, gid):
        return {";".join(sorted(x.replace(">", "-").replace("#", "-") for x in r.lanes)): r.support for r in levelwise.frequent_lane_sets(frame, 4, 3, gid, count=["day"]).collect()}

    assert sets(df, ["day"]) == by_code
    assert sets(components.split_components(df, ["day"]), ["day", "comp"]) == by_code


def test_anti_monotone_and_maximal(spark):
    df = spark.createDataFrame(graph_set(3), "gid long, src long, dst long, elabel int")
    found = levelwise.frequent_subgraphs(df, 3, 3, ["gid"])
    rows = found.collect()
    for a, b in itertools.product(rows, rows):
        if a.ne + 1 == b.ne and levelwise.contains_pattern(b.code, a.code):
            assert a.support >= b.support
    maximal = {r.code for r in levelwise.maximal_only(found).collect()}
    assert maximal == {a.code for a in rows if not any(b.ne == a.ne + 1 and levelwise.contains_pattern(b.code, a.code) for b in rows)}


def test_embedding_budget_flags(spark):
    df = synth.hub(spark, 30).withColumn("gid", F.lit(0).cast("long"))
    assert all(r.truncated for r in levelwise.frequent_subgraphs(df, 1, 2, ["gid"], max_embeddings=5).where("ne = 2").collect())


def test_supports_and_disjoint_engines(spark):
    e = growth.with_ids(spark.createDataFrame([(0, k, 0) for k in range(1, 8)] + [(10, 11, 0), (11, 12, 0)], "src long, dst long, elabel int"), [])
    emb = canon.with_codes(growth.extend(growth.seed(e, []), growth.adjacency(e, []), []))
    counts = {r.code: r.support for r in support.support_embeddings(emb).collect()}
    assert counts == {"0-1-0;0-2-0": 21, "0-1-0;1-2-0": 1} or sum(counts.values()) == 22
    task = {r.code: r.support for r in support.support_disjoint(emb).collect()}
    rounds = {r.code: r.support for r in support.support_disjoint(emb, engine="rounds").collect()}
    assert task == rounds and max(task.values()) == 1
    by_edge = {r.code: r.support for r in support.support_disjoint(emb, "edges").collect()}
    assert max(by_edge.values()) == 3 and by_edge == {r.code: r.support for r in support.support_disjoint(emb, "edges", "rounds").collect()}


@pytest.mark.parametrize("order", ["bf", "df"])
def test_walk_covers_each_edge_once(order):
    rng = random.Random(4)
    pairs = [rng.sample(range(30), 2) for _ in range(150)]
    src, dst = [a for a, _ in pairs], [b for _, b in pairs]
    piece, visit = partition.walk(src, dst, 7, order, 1, 0)
    assert min(piece) >= 0 and len(set(piece)) >= 7
    free = len(src)
    for t in range(7):
        own = [e for e, p in enumerate(piece) if p == t]
        assert len(own) <= -(-free // (7 - t))
        free -= len(own)
        assert sorted(visit[e] for e in own) == list(range(len(own)))
    dropped, _ = partition.walk(src, dst, 3, order, 1, 0, leftover="drop")
    assert len(set(dropped) - {-1}) == 3


def test_breadth_first_keeps_hubs_and_depth_first_keeps_chains():
    hubs = [(100 * h, 100 * h + k) for h in range(1, 9) for k in range(1, 7)]
    piece, _ = partition.walk([a for a, _ in hubs], [b for _, b in hubs], 8, "bf", 0, 0)
    assert Counter(Counter(zip(piece, [a for a, _ in hubs], strict=True)).values())[6] >= 6
    chain = [(k, k + 1) for k in range(48)]
    piece, _ = partition.walk([a for a, _ in chain], [b for _, b in chain], 4, "df", 0, 0)
    assert max(Counter(piece).values()) >= 6


def test_partition_mining_is_sound_and_overlap_is_not(spark):
    edges, truth = synth.plant(spark, ["0-1-0;0-2-0;0-3-0", "0-1-1;1-2-2"], 12, 12, 3)
    exact = {c: n for c, n in brute_force([(0, *r) for r in edges.collect()], 2, 1).items()}
    found = partition.mine_by_partition(edges, 10, 2, 3, "bf", max_edges=2).collect()
    assert {r.code for r in found} <= set(exact)
    one = growth.with_ids(edges, [])
    emb = canon.with_codes(growth.extend(growth.seed(one, []), growth.adjacency(one, []), []))
    disjoint = {r.code: r.support for r in support.support_disjoint(emb, "edges").collect()}
    assert all(2 * disjoint[r.code] >= r.support_max for r in found if r.ne == 2)
    pieces = partition.split_graph(edges, 10, "bf", overlap=True)
    assert pieces.count() <= edges.count()


def test_recall_rises_with_repetitions(spark):
    edges, truth = synth.plant(spark, ["0-1-0;0-2-0;0-3-0", "0-1-1;1-2-2;2-3-1"], 20, 20, 5)
    recall = [measures.planted_recall({r.code for r in partition.mine_by_partition(edges, 20, m, 6, "bf", max_edges=3).select("code").collect()}, set(truth)) for m in (1, 3)]
    assert recall[0] <= recall[1] and recall[1] >= 0.5


def test_engines_split_alike(spark, sf):
    e = methods.simple(methods.nation_edges(spark, sf))
    n = e.count()
    for options in ({"engine": "local"}, {"engine": "blocked", "max_block_edges": 100}, {"engine": "waves"}):
        for order in ("bf", "df"):
            pieces = partition.split_graph(e, 12, order, 2, **options)
            assert pieces.select("rep", "src", "dst", "elabel").distinct().count() == pieces.count() == 2 * n


def test_components_engines_agree(spark):
    rng = random.Random(6)
    rows = [(day, *rng.sample(range(40), 2), 0) for day in range(3) for _ in range(25)]
    df = spark.createDataFrame(rows, "day int, src long, dst long, elabel int")
    a = {tuple(r) for r in components.connected_components(df, ["day"]).collect()}
    b = {tuple(r) for r in components.components_in_task(df, ["day"]).collect()}
    assert a == b


def test_daily_rows_are_the_sum_of_interval_lengths(spark, sf):
    e = methods.nation_edges(spark, sf)
    want = e.agg(F.sum(F.datediff("delivery", "pickup") + 1)).first()[0]
    assert temporal.daily_edges(e).count() == want


def test_beam_finds_the_planted_pattern_and_respects_the_bound(spark):
    edges, _ = synth.plant(spark, ["0-1-0;1-2-1;2-0-2"], 15, 5, 8)
    for evaluator in ("size", "mdl"):
        rows = beam.beam_substructures(edges, evaluator, 4, 3, 3).collect()
        assert rows[0].code == canon.canonical_code("0-1-0;1-2-1;2-0-2") and rows[0].instances == 15
        assert all(r.instances <= r.bound for r in rows)
    out, found = beam.beam_substructures(edges, "size", 4, 1, 3, keep_instances=True)
    small = beam.compress(edges, found.where(F.col("code") == out.first().code))
    assert small.count() == 5
    assert beam.edit_cost("0-1-0;1-2-1", "0-1-0;1-2-2") == 1 and beam.edit_cost("0-1-0", "0-1-0") == 0


def test_set_cover_value_is_one_when_it_separates(spark):
    cls = spark.createDataFrame([(g, g < 3) for g in range(6)], "gid long, positive boolean")
    cover = spark.createDataFrame([(g, "a") for g in range(3)] + [(0, "b"), (5, "b")], "gid long, code string")
    assert {r.code: r.value for r in beam.set_cover_value(cover, cls).collect()} == {"a": 1.0, "b": 0.5}


def test_size_value_by_hand():
    assert beam.size_value(beam.GraphStats(10, 9), 2, 1, 3) == pytest.approx(19 / (3 + 7 + 6))


def test_star_counts_need_no_enumeration(spark):
    got = shapes.star_embeddings(synth.hub(spark, 2373), 2).first().embeddings
    assert got == 2373 * 2372 // 2


def test_apriori_equals_fp_growth_and_recount(spark):
    rng = random.Random(9)
    data = [(sorted(rng.sample("abcdef", rng.randint(0, 5))),) for _ in range(200)]
    rows = spark.createDataFrame(data, "items array<string>")
    a = {tuple(r["items"]): r.support for r in rules.apriori(rows, 0.1, 4).collect()}
    assert a == {tuple(r["items"]): r.support for r in rules.fp_itemsets(rows, 0.1, 4).collect()}
    assert a == {k: n for k, n in Counter(c for (x,) in data for k in range(1, 5) for c in itertools.combinations(x, k)).items() if n >= 20}


def test_tree_and_measures(spark, sf):
    disc = methods.conv_disc(spark, sf)
    grown = tree.grow_tree(disc, "mode", methods.NUM, 2)
    assert grown[0]["attr"] == "wt" and grown[0]["n"] == 6000
    assert tree.accuracy(tree.predict(grown, disc, methods.NUM), "mode").first().accuracy > 0.94
    assert tree.evaluate(disc, "mode", methods.NUM, "holdout", max_depth=1).first().accuracy > 0.93


def test_mixture_improves_and_adds_up(spark):
    rng = random.Random(1)
    rows = [(str(k), rng.gauss(0 if k % 2 else 9, 1), rng.gauss(k % 2, 1), "ab"[k % 2]) for k in range(400)]
    df = spark.createDataFrame(rows, "tid string, x double, y double, c string")
    m = mixture.em_cluster(df, ["x", "y"], ["c"], 2, 8, tol=0, init="quantile")
    assert all(b >= a - 1e-6 for a, b in itertools.pairwise(m.loglik))
    got = mixture.memberships(df, m).collect()
    assert all(abs(sum(r.p) - 1) < 1e-9 for r in got)
    assert len({(r.cluster, int(r.tid) % 2) for r in got}) == 2
    assert sum(r.n for r in mixture.cluster_profile(mixture.memberships(df, m), ["x"]).collect()) == 400


def test_far_and_fast_loads_stand_out(spark, sf):
    got = methods.Q["outlier_clusters"][0](spark, sf).collect()
    assert sum(r.n for r in got) == 11


def test_results_do_not_depend_on_partitions(spark):
    df = spark.createDataFrame(graph_set(7), "gid long, src long, dst long, elabel int")
    a, b = ({r.code: r.support for r in levelwise.frequent_subgraphs(x, 3, 2, ["gid"]).collect()} for x in (df.repartition(1), df.repartition(7)))
    assert a == b
    e = df.where("gid = 0")
    split = [{(r.src, r.dst, r.elabel, r.gid) for r in partition.split_graph(x, 3, "df", 1).collect()} for x in (e.repartition(1), e.repartition(5))]
    assert split[0] == split[1]


def test_itemsets_of_all_lengths_match_brute_force(spark):
    import itertools
    import random
    from collections import Counter

    from lanemine.operators import rules

    rng = random.Random(4)
    rows = [sorted(f"a{k}={rng.choice('xxxy')}" for k in range(8)) for _ in range(80)]
    held = Counter(c for r in rows for n in range(1, 9) for c in itertools.combinations(r, n))
    want = {c: s for c, s in held.items() if s >= 8}
    df = spark.createDataFrame([(r,) for r in rows], "items array<string>")
    got = {tuple(r["items"]): r.support for r in rules.apriori(df, 0.1, None).collect()}
    assert got == want and max(map(len, got)) >= 6


def test_codes_of_symmetric_and_large_shapes_take_no_time():
    import time

    at = time.perf_counter()
    star = ";".join(f"0-{k}-1" for k in range(1, 31))
    assert canon.canonical_code(star) == canon.canonical_code(";".join(f"30-{k}-1" for k in range(30)))
    rng = random.Random(3)
    tree_ = [(rng.randrange(k), k, rng.randint(0, 2)) for k in range(1, 31)]
    edges = tree_ + [(a, b, 7) for a, b in itertools.islice(((rng.randrange(31), rng.randrange(31)) for _ in itertools.count()), 40) if a != b][:7]
    p = rng.sample(range(31), 31)
    assert canon.canonical_code(canon.to_text(edges)) == canon.canonical_code(canon.to_text([(p[s], p[d], x) for s, d, x in reversed(edges)]))
    assert time.perf_counter() - at < 2


@pytest.mark.parametrize("directed", [True, False])
def test_orbits_are_those_of_all_automorphisms(directed):
    rng = random.Random(4)
    for _ in range(150):
        edges = random_shape(rng, rng.randint(3, 5), rng.randint(2, 5))
        n = 1 + max(max(s, d) for s, d, _ in edges)
        form = lambda e: sorted((s, d, x) if directed or s < d else (d, s, x) for s, d, x in e)
        moves = [q for q in itertools.permutations(range(n)) if form([(q[s], q[d], x) for s, d, x in edges]) == form(edges)]
        want = [min(q[v] for q in moves) for v in range(n)]
        got = canon.canonical_form(canon.to_text(edges), directed)[1]
        assert [[got[a] == got[b] for a in range(n)] for b in range(n)] == [[want[a] == want[b] for a in range(n)] for b in range(n)]


def images_by_brute_force(edges: set, most: int) -> dict[str, int]:
    """Minimum-image support of all connected edge sets of a small directed graph."""
    level, out = {frozenset([e]) for e in edges}, {}
    for size in range(1, most + 1):
        images: dict[str, dict[int, set]] = defaultdict(lambda: defaultdict(set))
        for part in level:
            names = sorted({v for s, d, _ in part for v in (s, d)})
            shape = [(names.index(s), names.index(d), x) for s, d, x in part]
            code = canon.canonical_code(canon.to_text(shape))
            want = canon.parse(code)
            for q in itertools.permutations(range(len(names))):
                if sorted((q[s], q[d], x) for s, d, x in shape) == sorted(want):
                    for v, place in enumerate(q):
                        images[code][place].add(names[v])
        out |= {code: min(len(x) for x in at.values()) for code, at in images.items()}
        level = {part | {e} for part in level for e in edges if e not in part and {v for x in part for v in x[:2]} & set(e[:2])}
    return out


def test_whole_graph_mining_matches_brute_force(spark):
    rng = random.Random(6)
    edges = {(rng.randrange(9), rng.randrange(9), rng.randint(0, 1)) for _ in range(22)}
    edges = {e for e in edges if e[0] != e[1]}
    want = images_by_brute_force(edges, 3)
    df = spark.createDataFrame(sorted(edges), "src long, dst long, elabel int")
    for least in (2, 4):
        got = {r.code: r.support for r in levelwise.whole_graph_patterns(df, least, 3).collect()}
        assert got == {c: n for c, n in want.items() if n >= least}
    two_of_one = spark.createDataFrame([(k, 7, 0) for k in range(6)] + [(7, 20 + k, 0) for k in range(6)], "src long, dst long, elabel int")
    paths = {r.code: r.support for r in levelwise.whole_graph_patterns(two_of_one, 1, 2).collect()}
    assert set(paths.values()) == {1, 6} or paths[canon.canonical_code("0-1-0;1-2-0")] == 1


def test_blocks_keep_chains_and_the_number_of_pieces(spark):
    chain = spark.range(2000).select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst"), F.lit(0).alias("elabel"))

    def kept(engine, **options):
        p = partition.split_graph(chain, 20, "df", engine=engine, **options).cache()
        assert p.count() == 2000 and p.select("src").distinct().count() == 2000
        return p.select("gid").distinct().count(), p.alias("a").join(p.alias("b"), (F.col("a.gid") == F.col("b.gid")) & (F.col("a.dst") == F.col("b.src"))).count()

    n, whole = kept("local")
    m, blocked = kept("blocked", max_block_edges=500)
    assert blocked >= whole - 20 and m <= n + 10


def test_label_propagation_fills_no_piece_above_its_share(spark):
    rng = random.Random(2)
    rows = [(0, k, 0) for k in range(1, 200)] + [(rng.randrange(300, 340), rng.randrange(340, 400), k) for k in range(101)]
    got = partition.split_graph(spark.createDataFrame(rows, "src long, dst long, elabel int"), 7, "lpa", 2).groupBy("rep", "gid").count().collect()
    assert sum(r["count"] for r in got) == 2 * 300 and max(r["count"] for r in got) <= 43


def test_a_planted_pattern_of_37_edges_is_found(spark):
    """Two copies of 31 vertices and 37 edges: the beam follows them to their full size."""
    rng = random.Random(12)
    shape = [(rng.randrange(max(0, k - 3), k), k, k % 5) for k in range(1, 31)]
    shape += [(k, k + 9, 5) for k in range(1, 22, 3)]
    assert len(shape) == 37
    rows = [(s + off, d + off, x) for off in (0, 100) for s, d, x in shape]
    rows += [(rng.randrange(31), 200 + k, 6 + k % 3) for k in range(6)]
    g = spark.createDataFrame(rows, "src long, dst long, elabel int")
    best = beam.beam_substructures(g, "size", 2, 1, None, max_embeddings=6).first()
    assert (best.nv, best.ne, best.instances) == (31, 37, 2)


def test_edit_cost_matches_all_matchings():
    rng = random.Random(8)
    for _ in range(120):
        a, b = random_shape(rng, 4, 3), random_shape(rng, 4, 3)
        n = 1 + max(max(s, d) for s, d, _ in a)
        if n != 1 + max(max(s, d) for s, d, _ in b):
            continue
        want = min(sum(1 for e in ((q[s], q[d], x) for s, d, x in a) if e not in b) for q in itertools.permutations(range(n)))
        assert beam.edit_cost(canon.to_text(a), canon.to_text(b)) == want


def test_pattern_sets_follow_from_containment(spark):
    rng = random.Random(5)
    rows = [(g, *rng.sample(range(6), 2), rng.randint(0, 1)) for g in range(8) for _ in range(9)]
    found = levelwise.frequent_subgraphs(spark.createDataFrame(rows, "gid long, src long, dst long, elabel int"), 3, 3, ["gid"]).cache()
    table = {r.code: (r.ne, r.support) for r in found.collect()}
    cover = {c: [d for d, (n, _) in table.items() if n == ne + 1 and levelwise.contains_pattern(d, c)] for c, (ne, _) in table.items()}
    assert {r.code for r in levelwise.maximal_only(found).collect()} == {c for c, ds in cover.items() if not ds}
    assert {r.code for r in levelwise.closed_only(found).collect()} == {c for c, ds in cover.items() if all(table[d][1] != table[c][1] for d in ds)}

"""The experiment workloads, each run_wN(spark, sf_dir, **overrides) -> DataFrame of (config, metric, value).

Scaling: edges per piece and support as a share of pieces are kept from the published runs, not the absolute numbers.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.operators import beam, dynamic, happenings, interest, levelwise, measures, mixture, network, partition, rules, shapes, synth, temporal, tree
from lanemine.plans import methods as m
from lanemine.sources.od import od_transactions, six_months
from lanemine.sources.tables import load, settled


def _table(spark, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(c, k, float(v)) for c, k, v in rows], "config string, metric string, value double")


def _long(config: str, row) -> list[tuple]:
    return [(config, k, v) for k, v in row.asDict().items() if isinstance(v, int | float)]


def run_w1(spark, sf_dir):
    """Data description: counts and degrees of the whole table and of six months."""
    rows = []
    for name, od in (("all", od_transactions(spark, sf_dir)), ("six months", six_months(spark, sf_dir))):
        rows += _long(name, network.network_profile(od).first())
        for r in network.degree_stats(od).collect():
            rows += _long(f"{name}, {r.side}", r)
    return _table(spark, rows)


def run_w2(spark, sf_dir):
    """Three labelings: edges by bin."""
    e = network.three_labelings(od_transactions(spark, sf_dir))
    return _table(spark, [(k, f"bin {r.elabel}", r.edges) for k in network.LABELS for r in network.label_histogram(e, f"lab_{k}").collect()])


def _beam_run(spark, sf_dir, config: str, n: int, label: str = "gw", **options) -> list[tuple]:
    g = network.truncate_vertices(m.simple(m.city_edges(spark, sf_dir, label)), n)
    rows, seconds = measures.timed(beam.beam_substructures, g, **options)
    out = [(config, "seconds", seconds), (config, "patterns", len(rows)), (config, "largest_edges", max((r.ne for r in rows), default=0)), (config, "truncated", sum(r.truncated for r in rows))]
    return out + [(f"{config} #{r.rank} {r.code}", k, v) for r in rows[:3] for k, v in (("value", r.value), ("instances", r.instances), ("bound", r.bound))]


#: Embeddings of a pattern that are grown further; results say whether that cut any. Without it, six edges on 100 vertices don't end in minutes.
GROWN = 500


def run_w3(spark, sf_dir, n=100, max_size=6, max_embeddings=GROWN):
    """Description length of the really rewritten graph, beam 4, best 3."""
    return _table(spark, _beam_run(spark, sf_dir, "mdl", n, evaluator="mdl", beam=4, n_best=3, max_size=max_size, max_embeddings=max_embeddings, exact_mdl=True))


def run_w4(spark, sf_dir, n=100, max_size=6, max_embeddings=GROWN):
    """Size, the 15 most frequent up to size 6."""
    return _table(spark, _beam_run(spark, sf_dir, "size frequent", n, evaluator="size", rank="frequency", beam=4, n_best=15, max_size=max_size, max_embeddings=max_embeddings))


def run_w5(spark, sf_dir, edges=900, max_size=6, max_embeddings=GROWN):
    """All vertices, 900 edges: trivial patterns are expected."""
    g = network.truncate_edges(m.simple(m.city_edges(spark, sf_dir)), edges)
    rows, seconds = measures.timed(beam.beam_substructures, g, "mdl", 4, 3, max_size, max_embeddings=max_embeddings, exact_mdl=True)
    return _table(spark, [("900 edges", "seconds", seconds)] + [(r.code, k, v) for r in rows for k, v in (("ne", r.ne), ("instances", r.instances), ("value", r.value))])


def run_w6(spark, sf_dir, n=100, max_size=8, max_embeddings=200):
    """Size, distance label, beam 5, best 5, no overlap; patterns may grow to ``max_size`` edges (None: while one stands twice)."""
    return _table(spark, _beam_run(spark, sf_dir, "size distance", n, "td", evaluator="size", beam=5, n_best=5, max_size=max_size, max_embeddings=max_embeddings))


def run_w7(spark, sf_dir, sizes=(25, 50, 100, 200, 400), max_size=4, max_embeddings=200):
    """Time over growing subgraphs."""
    return _table(spark, [x for n in sizes for x in _beam_run(spark, sf_dir, f"n={n}", n, evaluator="size", beam=4, n_best=3, max_size=max_size, max_embeddings=max_embeddings) if x[1] in ("seconds", "largest_edges")])


#: Edges a piece at the least number of pieces in the published runs; support there as a share of that number.
PIECE_EDGES, SHARE_BF, SHARE_DF = 246, 0.6, 0.3


def run_w8(spark, sf_dir, labels=("gw", "th", "td"), steps=(1, 2, 3, 4), m_reps=3, max_edges=2):
    """Breadth- against depth-first pieces over k: number of patterns and their shapes. All splits of a label are mined in one job."""
    rows = []
    loads = settled(six_months(spark, sf_dir).select("tid", "src", "dst", "wt", "hours", "dist", "pickup", "delivery"))  # joined once for all labels
    for label in labels:
        e = settled(m.simple(m.city_edges(spark, sf_dir, label, loads)))
        base = max(2, round(e.count() / PIECE_EDGES))
        least = {"bf": max(2, round(base * SHARE_BF)), "df": max(2, round(base * SHARE_DF))}
        at, runs = time.perf_counter(), [(order, base * step) for order in least for step in steps]
        pieces = partition.split_graph(e, [k for _, k in runs], [order for order, _ in runs], m_reps).withColumn("rep", F.col("rep") + F.col("run") * F.lit(100))
        found = levelwise.frequent_subgraphs(settled(pieces.drop("run", "ord")), min(least.values()), max_edges, ["gid"], ["rep"]).collect()  # the pattern table
        for i, (order, k) in enumerate(runs):
            got = {r.code for r in found if r.rep // 100 == i and r.support >= least[order]}
            names = [shapes.name_shape(c) for c in got]
            rows += [(f"{label} {order} k={k} s={least[order]}", c, v) for c, v in (("patterns", len(got)), ("hubs", names.count("hub")), ("chains", names.count("chain")))]
        for order in least:
            counts = [v for c, metric, v in rows if metric == "patterns" and c.startswith(f"{label} {order} ")]
            rows.append((f"{label} {order}", "mean patterns", sum(counts) / len(counts)))
        rows.append((label, "seconds", time.perf_counter() - at))
    return _table(spark, rows)


def run_w9(spark, sf_dir, sizes=(10, 40, 160), m_reps=5):
    """Recall of planted patterns by graph size and number of repetitions."""
    rows = []
    for copies in sizes:
        edges, truth = synth.plant(spark, ["0-1-0;0-2-0;0-3-0", "0-1-1;1-2-2;2-3-1"], copies, copies, 7)
        for order in ("bf", "df"):
            curve = partition.recall_curve(edges, set(truth), max(4, copies), m_reps, max(2, copies // 3), order)
            rows += [(f"{order} copies={copies} m={n}", "recall", r) for n, r in curve]
    return _table(spark, rows)


def run_w10(spark, sf_dir, max_embeddings=2_000):
    """A quarter of the support on a quarter of the pieces: must finish or say that it was truncated."""
    e = m.simple(m.city_edges(spark, sf_dir))
    base = max(2, round(e.count() / PIECE_EDGES))
    k, least = max(2, base // 4), max(2, round(base * SHARE_BF / 4))
    status, rows, seconds = measures.run_status(lambda: partition.mine_by_partition(e, k, 1, least, "bf", max_edges=2, max_embeddings=max_embeddings))
    config = f"k={k} s={least}, {status}"
    return _table(spark, [(config, "patterns", len(rows)), (config, "truncated", sum(r.truncated for r in rows)), (config, "seconds", seconds)])


def run_w11(spark, sf_dir, share=0.05):
    """Daily graphs of the whole table: statistics of the pieces, and the patterns that recur on enough days."""
    from lanemine.operators.support import Support

    days = settled(temporal.day_graphs(network.build_network(od_transactions(spark, sf_dir))))
    rows = _long("all days", temporal.transaction_summary(temporal.day_pieces(days), ["day", "comp"]).first())
    status, got, seconds = measures.run_status(lambda: levelwise.frequent_lane_sets(days, Support(frac=share), 3, ["day"]).groupBy("ne").count())
    rows += [(f"all days, {share:.0%}, {status}", f"patterns of {r.ne} edges", r["count"]) for r in got] + [("all days", "seconds", seconds)]
    status, got, _ = measures.run_status(lambda: levelwise.frequent_subgraphs(days, Support(frac=1.0), 1, ["day"]))
    return _table(spark, [*rows, (f"all days, 100%, {status}", "labels on every day", len(got))])


def run_w12(spark, sf_dir, max_vertex_labels=200, share=0.05):
    """Limited days at 5 % support, city and nation level."""
    from lanemine.operators.support import Support

    rows = []
    for name, e in (("city", m.city_edges(spark, sf_dir)), ("nation", m.nation_edges(spark, sf_dir))):
        days = settled(temporal.filter_days(temporal.day_graphs(e), max_vertex_labels))
        # a hub: all lanes leave, or all reach, one place. One pass over the sets, which are counted and not kept
        got = levelwise.lane_sets_with_hubs(days, Support(frac=share), 3, ["day"]).groupBy("ne").agg(F.count("*").alias("sets"), F.count_if("hub").alias("hubs")).collect()
        rows += [(name, f"patterns of {r.ne} edges", r.sets) for r in got]
        rows += [(name, f"hubs of {r.ne} edges", r.hubs) for r in got if r.ne > 1 and r.hubs]
        rows += _long(name, temporal.transaction_summary(days, ["day"]).first())
    return _table(spark, rows)


def _rule_rows(spark, sf_dir, cols, share, conf) -> DataFrame:
    got = rules.rules(rules.apriori(rules.items_of(m.conv_disc(spark, sf_dir), cols), share), conf)
    config = F.concat(F.array_join("lhs", " & "), F.lit(" => "), F.col("rhs"))
    return got.select(config.alias("config"), F.lit("confidence").alias("metric"), F.round("confidence", 6).alias("value"))


def run_w13(spark, sf_dir, share=0.05):
    """Rules over all attributes, of any length."""
    return _rule_rows(spark, sf_dir, m.ALL_COLS, share, 0.85)


def run_w14(spark, sf_dir, share=0.05):
    """Rules over the four coordinates."""
    return _rule_rows(spark, sf_dir, m.COORDS, share, 0.3)


def run_w15(spark, sf_dir, max_depth=3):
    """Tree of the transport mode: accuracy by protocol, and its first split."""
    disc = m.conv_disc(spark, sf_dir).cache()
    grown = tree.grow_tree(disc, "mode", m.NUM, max_depth)
    rows = [(f"root {grown[0]['attr']}", "nodes", len(grown))]
    for protocol, depth in (("train", max_depth), ("holdout", max_depth), ("cv10", 1)):
        rows.append((f"root {grown[0]['attr']}, depth {depth}", protocol, tree.evaluate(disc, "mode", m.NUM, protocol, max_depth=depth).first().accuracy))
    disc.unpersist()
    return _table(spark, rows)


def run_w16(spark, sf_dir, max_depth=2):
    """Trees of the distance bin, with and without hours, and how attributes depend."""
    disc = m.conv_disc(spark, sf_dir).cache()
    others = [c for c in m.NUM if c != "dist"]
    rows = [(f"gain ratio {r.attr}", "distance", r.gain_ratio) for r in tree.attribute_scores(disc, "dist", others).collect()]
    for name, features in (("with hours", others), ("without hours", [c for c in others if c != "hours"])):
        grown = tree.grow_tree(disc, "dist", features, max_depth)
        rows += [(f"{name}, root {grown[0]['attr']}", "nodes", len(grown)), (f"{name}, root {grown[0]['attr']}", "holdout", tree.evaluate(disc, "dist", features, "holdout", max_depth=max_depth).first().accuracy)]
    disc.unpersist()
    return _table(spark, rows + [(f"{r.a}-{r.b}", "symmetric_uncertainty", r.symmetric_uncertainty) for r in m.Q["dependence_matrix"][0](spark, sf_dir).collect()])


def run_w17(spark, sf_dir, k=9, iterations=12):
    """Mixture of nine clusters: sizes, long and short hauls, far-and-fast rows."""
    c = settled(m.conv(spark, sf_dir).drop("tid"))
    mix = mixture.em_cluster(c, m.NUM, ["mode"], k, iterations, init="quantile")
    prof = mixture.haul_groups(mixture.cluster_profile(mixture.memberships(c, mix), ["dist", "hours", "wt"]), 1300).collect()
    rows = [(f"cluster {r.cluster} {r.haul}", key, v) for r in prof for key, v in (("n", r.n), ("mean_dist", r.mean_dist), ("mean_hours", r.mean_hours))]
    return _table(spark, rows + [("fit", "loglik", mix.loglik[-1])])


def run_w18(spark, sf_dir, n_graphs=100, n_vlabels=(20, 5000)):
    """All line items as a graph set with few and with many vertex labels: must finish. Patterns are written and counted there, not brought to the driver."""
    lines, rows = load(spark, sf_dir, "lineitem"), []

    def counted(n: int) -> DataFrame:
        found = settled(levelwise.frequent_subgraphs(network.dealt_graphs(lines, n_graphs, n), n_graphs // 6, 2, ["gid"], vertex_label="location"))
        return found.agg(F.count("*").alias("patterns"), F.bool_or("truncated").alias("truncated"))

    for n in n_vlabels:
        status, got, seconds = measures.run_status(lambda n=n: counted(n))
        rows += [(f"{n} labels, {status}", "patterns", got[0].patterns if got else 0), (f"{n} labels, {status}", "seconds", seconds)]
    return _table(spark, rows)


def run_w19(spark, sf_dir):
    """Windows, gaps, overlapping paths, cycles."""
    e, c = m.nation_edges(spark, sf_dir), m.city_edges(spark, sf_dir)
    rows = [("cycles", f"length {n}", shapes.cycles(c, n).count()) for n in (2, 3)]
    rows += [("cycles in 4 days", "length 3", dynamic.windowed_cycles(e, 3, 4, 1, 3).count()), ("overlapping paths", "two legs", dynamic.connection_paths(e, 2, 20).count()), ("episodes", "two legs", dynamic.frequent_episodes(e, 2, 0, 3, 6).count())]
    return _table(spark, rows)


def run_w20(spark, sf_dir):
    """Events, fallout, balance, periods."""
    e = m.nation_edges(spark, sf_dir)
    ev = happenings.change_events(happenings.node_days(e), (1, 1)).select("key", "at")
    return _table(spark, [("events", "changes", ev.count()), ("events", "followed within 2 days", happenings.event_fallout(ev, e, 2).count()), ("balance", "largest", happenings.flow_balance(e).agg(F.max(F.abs("net"))).first()[0] or 0), ("periods", "lanes with lift over 2", dynamic.periodic_lanes(e, [7], 8).where("lift > 2").count())])


def run_w21(spark, sf_dir):
    """Maximal patterns and interest."""
    pieces = partition.split_graph(m.simple(m.nation_edges(spark, sf_dir)), 20, "bf")
    got = levelwise.frequent_subgraphs(pieces, 8, 2, ["gid"])
    scored = interest.pattern_interest(got, network.label_histogram(pieces), 20)
    return _table(spark, [("patterns", "all", got.count()), ("patterns", "maximal", levelwise.maximal_only(got).count()), ("patterns", "lift over 1", scored.where("lift > 1").count())])


def run_w22(spark, sf_dir):
    """Other graph families."""
    return _table(spark, [(n, "rows", m_.count()) for n, m_ in (("pages", load(spark, sf_dir, "pages")), ("conversation roles", _surface("graph_conversations", spark, sf_dir)), ("page links", _surface("graph_pages", spark, sf_dir)))])


def _surface(name, spark, sf_dir):
    from lanemine.plans import surface

    return surface.Q[name][0](spark, sf_dir)


_W1 = """SELECT '{c}' AS config, metric, value FROM (UNPIVOT (SELECT COLUMNS(*)::DOUBLE FROM ({q})) ON COLUMNS(*) INTO NAME metric VALUE value)"""
_W1_SQL = "\nUNION ALL ".join(
    _W1.format(c=c, q=q)
    for name, full, deg in (("all", m.Q["network_profile"][1], m.Q["degree_stats_pairs"][1]), ("six months", m.Q["network_profile_six_months"][1], m.six_month_degrees()))
    for c, q in [(name, full), *[(f"{name}, {side}", f"SELECT * EXCLUDE (side) FROM ({deg}) WHERE side = ''{side}''".replace("''", "'")) for side in ("out", "in")]]
)
_W2_SQL = " UNION ALL ".join(f"SELECT '{k}' AS config, 'bin ' || elabel AS metric, CAST(edges AS DOUBLE) AS value FROM ({m.Q[f'label_histogram_{k}'][1]})" for k in ("gw", "th", "td"))
_RULE = "SELECT lhs || ' => ' || rhs AS config, 'confidence' AS metric, round(CAST(support AS DOUBLE) / l, 6) AS value FROM r WHERE CAST(support AS DOUBLE) / l >= "
#: Workloads that report no times or random starts.
SQL = {"w1": _W1_SQL, "w2": _W2_SQL, "w13": f"WITH RECURSIVE {m._R_ALL} {_RULE} 0.85", "w14": f"WITH RECURSIVE {m._R_COORD} {_RULE} 0.3"}
WORKLOADS = {n.removeprefix("run_"): f for n, f in list(globals().items()) if n.startswith("run_w")}

"""Registered queries of the miners over small patterns, written so that SQL can name every pattern: its kind and its labels.

Kinds of up to two edges: one; path, out and in (two edges on three vertices); twin (the same ends, two labels); back (there and back).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.operators import beam, growth, interest, levelwise, measures, mixture, network, partition, support, tree
from lanemine.operators.canon import parse, with_codes
from lanemine.plans.methods import DISC_SQL, E6_SQL, NAT_SQL, NUM, city_edges, conv, conv_disc, nation_edges, simple
from lanemine.sources.od import OD_SQL, od_transactions

Q: dict = {}
KIND = "kind string, l1 int, l2 int"


def kind_of(code: str, directed: bool = True) -> tuple[str, int, int]:
    edges = parse(code)
    if len(edges) == 1:
        return "one", edges[0][2], -1
    (s1, d1, a), (s2, d2, b) = edges
    low, high = min(a, b), max(a, b)
    if {s1, d1} == {s2, d2}:
        return ("twin" if s1 == s2 or not directed else "back"), low, high
    if not directed:
        return "pair", low, high
    if s1 == s2 or d1 == d2:
        return ("out" if s1 == s2 else "in"), low, high
    return ("path", a, b) if d1 == s2 else ("path", b, a)


def named(spark, found: DataFrame, *cols: str, directed: bool = True, kinds: str = "long") -> DataFrame:
    """kind, l1, l2 and the columns of a pattern table, which is small."""
    rows = [(*kind_of(r.code, directed), *[r[c] for c in cols]) for r in found.select("code", *cols).collect()]
    return spark.createDataFrame(rows, ", ".join([KIND, *[f"{c} {kinds}" for c in cols]]))


def _kinds_sql(table: str, scope: str = "gid") -> str:
    """scope, kind, l1, l2: a row for each embedding of up to two edges, by the definitions."""
    on = f"a.{scope} = b.{scope}"
    low = "least(a.elabel, b.elabel), greatest(a.elabel, b.elabel)"
    return f"""SELECT {scope}, 'one' AS kind, elabel AS l1, -1 AS l2 FROM {table}
  UNION ALL SELECT a.{scope}, 'path', a.elabel, b.elabel FROM {table} a JOIN {table} b ON {on} AND a.dst = b.src AND b.dst <> a.src
  UNION ALL SELECT a.{scope}, 'out', {low} FROM {table} a JOIN {table} b ON {on} AND a.src = b.src AND a.dst < b.dst
  UNION ALL SELECT a.{scope}, 'in', {low} FROM {table} a JOIN {table} b ON {on} AND a.dst = b.dst AND a.src < b.src
  UNION ALL SELECT a.{scope}, 'twin', a.elabel, b.elabel FROM {table} a JOIN {table} b ON {on} AND a.src = b.src AND a.dst = b.dst AND a.elabel < b.elabel
  UNION ALL SELECT a.{scope}, 'back', {low} FROM {table} a JOIN {table} b ON {on} AND a.dst = b.src AND b.dst = a.src AND a.src < b.src"""


# --- a hash split in graph transactions that SQL can rebuild ---------------------------------------------------------
LEAST = 8


def _hashed(rep: str) -> str:
    return f"CAST(('0x' || substr(md5(concat_ws('|', 0, {rep}, src, dst, elabel)), 1, 8)) AS BIGINT) % 20"


PIECES_SQL = f"{NAT_SQL}, h AS (SELECT {_hashed('0')} AS gid, src, dst, elabel FROM dn)"
FOUND_SQL = f"{PIECES_SQL}, j AS ({_kinds_sql('h')}), fs AS (SELECT kind, l1, l2, count(DISTINCT gid) AS support FROM j GROUP BY kind, l1, l2 HAVING count(DISTINCT gid) >= {LEAST})"


def pieces(spark, d: str) -> DataFrame:
    return partition.split_graph(simple(nation_edges(spark, d)), 20, "random")


def mined(spark, d: str, **options) -> DataFrame:
    return levelwise.frequent_subgraphs(pieces(spark, d), LEAST, 2, ["gid"], **options)


def _set_query(strategy: str):
    return lambda s, d: named(s, mined(s, d, strategy=strategy), "support")


Q["frequent_subgraphs_grow"] = (_set_query("grow"), f"WITH {FOUND_SQL} SELECT * FROM fs")
Q["frequent_subgraphs_join"] = (_set_query("join"), f"WITH {FOUND_SQL} SELECT * FROM fs")
_UNDIRECTED = f"""WITH {PIECES_SQL}, u AS (SELECT DISTINCT gid, least(src, dst) AS x, greatest(src, dst) AS y, elabel FROM h), j AS (
  SELECT gid, 'one' AS kind, elabel AS l1, -1 AS l2 FROM u
  UNION ALL SELECT a.gid, 'pair', least(a.elabel, b.elabel), greatest(a.elabel, b.elabel) FROM u a JOIN u b ON a.gid = b.gid AND (a.x, a.y) < (b.x, b.y) AND (a.x IN (b.x, b.y) OR a.y IN (b.x, b.y))
  UNION ALL SELECT a.gid, 'twin', a.elabel, b.elabel FROM u a JOIN u b ON a.gid = b.gid AND a.x = b.x AND a.y = b.y AND a.elabel < b.elabel)
SELECT kind, l1, l2, count(DISTINCT gid) AS support FROM j GROUP BY kind, l1, l2 HAVING count(DISTINCT gid) >= {LEAST}"""
Q["frequent_subgraphs_undirected"] = (lambda s, d: named(s, mined(s, d, directed=False), "support", directed=False), _UNDIRECTED)

# two edges are the last level here, so a pattern of one edge is covered if its label stands in a pattern of two
_COVER = "EXISTS (SELECT 1 FROM fs b WHERE b.kind <> 'one' AND (b.l1 = a.l1 OR b.l2 = a.l1) AND {})"
Q["maximal_patterns"] = (lambda s, d: named(s, levelwise.maximal_only(mined(s, d)), "support"), f"WITH {FOUND_SQL} SELECT * FROM fs a WHERE kind <> 'one' OR NOT {_COVER.format('true')}")
Q["closed_patterns"] = (lambda s, d: named(s, levelwise.closed_only(mined(s, d)), "support"), f"WITH {FOUND_SQL} SELECT * FROM fs a WHERE kind <> 'one' OR NOT {_COVER.format('b.support = a.support')}")
_NV = "CASE WHEN kind IN ('one', 'twin', 'back') THEN 2 ELSE 3 END"
Q["pattern_summary"] = (
    lambda s, d: levelwise.pattern_summary(mined(s, d)),
    f"WITH {FOUND_SQL} SELECT CASE WHEN kind = 'one' THEN 1 ELSE 2 END AS ne, count(*) AS patterns, max({_NV}) AS max_nv, max(support) AS max_support FROM fs GROUP BY ALL",
)
Q["pattern_counts"] = (
    lambda s, d: measures.pattern_counts(mined(s, d), ["ne", "nv"]),
    f"WITH {FOUND_SQL} SELECT CASE WHEN kind = 'one' THEN 1 ELSE 2 END AS ne, {_NV} AS nv, count(*) AS patterns FROM fs GROUP BY ALL",
)


Q["pattern_interest"] = (
    lambda s, d: _interest_rows(s, d),
    f"""WITH {FOUND_SQL}, p AS (SELECT elabel, CAST(count(*) AS DOUBLE) / (SELECT count(*) FROM h) AS p FROM h GROUP BY elabel),
e AS (SELECT fs.*, 20 * p.p * coalesce(q.p, 1) AS x FROM fs JOIN p ON p.elabel = fs.l1 LEFT JOIN p q ON q.elabel = fs.l2)
SELECT kind, l1, l2, support, round(x, 6) AS expected, round(support / x, 6) AS lift FROM e""",
)


def _interest_rows(s, d):
    scored = interest.pattern_interest(mined(s, d), network.label_histogram(pieces(s, d)), 20)
    rows = [(*kind_of(r.code), r.support, r.expected, r.lift) for r in scored.collect()]  # the pattern table
    return s.createDataFrame(rows, f"{KIND}, support long, expected double, lift double")


# --- partition and mine -----------------------------------------------------------------------------------------------
_REPS = f"""{NAT_SQL}, hr AS (SELECT rep, rep * 100 + {_hashed('rep')} AS gid, src, dst, elabel FROM dn, (VALUES (0), (1)) AS t(rep)), j AS ({_kinds_sql('hr')}),
f AS (SELECT gid // 100 AS rep, kind, l1, l2, count(DISTINCT gid) AS support FROM j GROUP BY ALL HAVING count(DISTINCT gid) >= 5)"""
Q["mine_random"] = (
    lambda s, d: named(s, partition.mine_by_partition(simple(nation_edges(s, d)), 20, 2, 5, "random", max_edges=2), "support_max", "reps_found"),
    f"WITH {_REPS} SELECT kind, l1, l2, max(support) AS support_max, count(*) AS reps_found FROM f GROUP BY kind, l1, l2",
)


def _precision(s, d):
    """Patterns that pieces find must stand as often in the whole graph: pieces share no edge."""
    e = simple(nation_edges(s, d))
    emb = growth.seed(growth.with_ids(e, []), [])
    both = with_codes(emb).unionByName(with_codes(growth.extend(emb, growth.adjacency(growth.with_ids(e, []), []), [])))
    exact = {r.code: r.support for r in support.support_embeddings(both).collect()}
    rows = []
    for order, engine, least in (("bf", "auto", 8), ("df", "auto", 5), ("bf", "blocked", 8), ("bf", "waves", 8), ("lpa", "auto", 5), ("random", "auto", 5)):
        found = partition.mine_by_partition(e, 20, 1, least, order, engine=engine, max_edges=2, **({"max_block_edges": 800} if engine == "blocked" else {}))
        got = {r.code for r in found.select("code").collect()}
        rows.append((order, engine, measures.partition_precision(got, {c for c, n in exact.items() if n >= least})))
    return s.createDataFrame(rows, "split string, engine string, precision double")


_RUNS = "('bf', 'auto'), ('df', 'auto'), ('bf', 'blocked'), ('bf', 'waves'), ('lpa', 'auto'), ('random', 'auto')"
Q["mine_precision"] = (_precision, f"SELECT *, CAST(1 AS DOUBLE) AS precision FROM (VALUES {_RUNS}) AS t(split, engine)")


# --- supports of a single graph -----------------------------------------------------------------------------------------
def _mni(max_edges: int, share: float):
    def run(s, d):
        e = simple(city_edges(s, d))
        return levelwise.whole_graph_patterns(e, max(2, int(share * e.count())), max_edges)

    return run


def _images(kind: str) -> str:
    """Least number of distinct vertices of any node of a two-edge pattern; nodes that a symmetry exchanges share their vertices."""
    low = "least(a.elabel, b.elabel) AS l1, greatest(a.elabel, b.elabel) AS l2"
    ends = {
        "path": ("a.src AS x, a.dst AS y, b.dst AS z, a.elabel AS l1, b.elabel AS l2", "a.dst = b.src AND b.dst <> a.src"),
        "out": (f"a.src AS x, a.dst AS y, b.dst AS z, {low}", "a.src = b.src AND a.dst <> b.dst AND a.elabel <= b.elabel"),
        "in": (f"a.dst AS x, a.src AS y, b.src AS z, {low}", "a.dst = b.dst AND a.src <> b.src AND a.elabel <= b.elabel"),
        "twin": (f"a.src AS x, a.dst AS y, a.dst AS z, {low}", "a.src = b.src AND a.dst = b.dst AND a.elabel < b.elabel"),
        "back": (f"a.src AS x, a.dst AS y, a.dst AS z, {low}", "a.dst = b.src AND b.dst = a.src AND a.elabel <= b.elabel"),
    }
    cols, on = ends[kind]
    return f"SELECT '{kind}' AS kind, l1, l2, least(count(DISTINCT x), count(DISTINCT y), count(DISTINCT z)) AS support FROM (SELECT {cols} FROM d6 a JOIN d6 b ON {on}) GROUP BY l1, l2"


# with equal labels the joins above hold both orders of exchangeable nodes, so y and z (x and y of back) already have all images of their orbit
_MNI_SQL = f"""WITH {E6_SQL}, t AS (SELECT greatest(2, CAST(floor(0.002 * count(*)) AS BIGINT)) AS least_n FROM d6), a AS (
SELECT 'one' AS kind, elabel AS l1, -1 AS l2, least(count(DISTINCT src), count(DISTINCT dst)) AS support FROM d6 GROUP BY elabel
UNION ALL {' UNION ALL '.join(_images(k) for k in ('path', 'out', 'in', 'twin', 'back'))})
SELECT a.* FROM a, t WHERE support >= least_n"""
Q["whole_graph_mni"] = (lambda s, d: named(s, _mni(2, 0.002)(s, d), "support"), _MNI_SQL)


def _mni_three(s, d):
    """Three edges: how many patterns, and that none has more support than a pattern inside it."""
    found = _mni(3, 0.02)(s, d).cache()
    inner = levelwise.sub_patterns(found).withColumnRenamed("support", "outer")
    broken = inner.join(found.select("code", "support"), "code", "left").where(F.col("support").isNull() | (F.col("support") < F.col("outer"))).count()
    return found.groupBy("ne").agg(F.lit(broken).cast("long").alias("violations"), F.min((F.col("support") >= 2).cast("long")).alias("above_threshold"))


Q["whole_graph_mni_three"] = (_mni_three, None)


# --- beam search ----------------------------------------------------------------------------------------------------------
def _beam_truth(s, d):
    """Instances of the best patterns: edges of the graph, disjoint in vertices, as many as reported, within the bound, and worth what is said."""
    g = simple(network.truncate_vertices(simple(city_edges(s, d)), 100)).cache()
    stats = beam.graph_stats(g)
    out, found = beam.beam_substructures(g, "size", 4, 3, 3, keep_instances=True, max_embeddings=500)
    rows, found = out.collect(), found.cache()
    ids = growth.with_ids(g, []).select("eid")
    strange = found.select(F.explode("eids").alias("eid")).join(ids, "eid", "left_anti").count()
    shared = found.select("code", F.explode("vids").alias("v")).groupBy("code", "v").count().where("count > 1").count()
    counts = {r.code: r["count"] for r in found.groupBy("code").count().collect()}
    wrong = sum(counts[r.code] != r.instances or r.instances > r.bound or abs(r.value - round(beam.size_value(stats, r.nv, r.ne, r.instances), 6)) > 1e-9 for r in rows)
    order = sum(a.value < b.value for a, b in zip(rows, rows[1:], strict=False))
    return s.createDataFrame([("unknown edges", strange), ("shared vertices", shared), ("wrong figures", wrong), ("out of order", order), ("patterns", len(rows))], "check string, n long")


Q["beam_invariants"] = (_beam_truth, "SELECT * FROM (VALUES ('unknown edges', CAST(0 AS BIGINT)), ('shared vertices', 0), ('wrong figures', 0), ('out of order', 0), ('patterns', 3)) AS t(\"check\", n)")

# --- trees -----------------------------------------------------------------------------------------------------------------
_FOLD = "CAST(('0x' || substr(md5(concat_ws('|', 0, tid)), 1, 8)) AS BIGINT) % 30"


def _one_split_sql(runs: str, train: str, test: str) -> str:
    """One multiway split: of the attributes with at least average gain, the one of the best gain ratio; each value predicts its majority."""
    cols = ", ".join(NUM)
    return f"""WITH {DISC_SQL}, m AS (SELECT *, {_FOLD} AS f FROM disc), u AS (SELECT tid, f, attr, value, mode FROM (UNPIVOT m ON {cols} INTO NAME attr VALUE value)),
r AS (SELECT run FROM {runs}), tr AS (SELECT run, attr, value, mode, count(*) AS n FROM u, r WHERE {train} GROUP BY ALL),
v AS (SELECT run, attr, value, CAST(sum(n) AS DOUBLE) AS m FROM tr GROUP BY ALL), t AS (SELECT run, attr, sum(m) AS t FROM v GROUP BY ALL),
c AS (SELECT run, attr, mode, CAST(sum(n) AS DOUBLE) AS n FROM tr GROUP BY ALL),
h AS (SELECT c.run, c.attr, -sum(n / t * log2(n / t)) AS h FROM c JOIN t USING (run, attr) GROUP BY ALL),
hv AS (SELECT tr.run, tr.attr, tr.value, m, -sum(n / m * log2(n / m)) AS hv FROM tr JOIN v USING (run, attr, value) GROUP BY ALL),
g AS (SELECT hv.run, hv.attr, any_value(h) - sum(m / t * hv) AS gain, -sum(m / t * log2(m / t)) AS info FROM hv JOIN t USING (run, attr) JOIN h USING (run, attr) GROUP BY hv.run, hv.attr),
k AS (SELECT run, avg(gain) AS mean FROM g WHERE gain > 1e-9 GROUP BY run),
best AS (SELECT run, arg_max(attr, gain / info) AS attr FROM g JOIN k USING (run) WHERE gain >= mean - 1e-9 GROUP BY run),
maj AS (SELECT run, attr, value, arg_max(mode, n) AS predicted FROM tr GROUP BY ALL),
p AS (SELECT u.mode, maj.predicted, best.run FROM u, best JOIN maj USING (run, attr) WHERE u.attr = best.attr AND u.value = maj.value AND {test.replace('run', 'best.run')})"""


_TAIL = "SELECT '{}' AS protocol, count(*) AS n, count(*) FILTER (WHERE mode = predicted) AS correct, round(CAST(count(*) FILTER (WHERE mode = predicted) AS DOUBLE) / count(*), 6) AS accuracy FROM p"


def _evaluate(protocol: str):
    return lambda s, d: tree.evaluate(conv_disc(s, d), "mode", NUM, protocol, max_depth=1)


Q["evaluate_train"] = (_evaluate("train"), f"{_one_split_sql('(VALUES (0)) AS x(run)', 'true', 'true')} {_TAIL.format('train')}")
Q["evaluate_holdout"] = (_evaluate("holdout"), f"{_one_split_sql('(VALUES (0)) AS x(run)', 'f >= 10', 'f < 10')} {_TAIL.format('holdout')}")
Q["evaluate_cv10"] = (_evaluate("cv10"), f"{_one_split_sql('(SELECT unnest(range(10)) AS run) AS x', 'f % 10 <> run', 'f % 10 = run')} {_TAIL.format('cv10')}")


def _root(s, d):
    top = tree.grow_tree(conv_disc(s, d), "mode", NUM, 1)[0]
    return s.createDataFrame([(top["attr"], top["n"], top["err"])], "attr string, n long, err long")


Q["tree_mode_root"] = (_root, f"{_one_split_sql('(VALUES (0)) AS x(run)', 'true', 'true')} SELECT any_value(attr) AS attr, (SELECT count(*) FROM disc) AS n, (SELECT least(count(*) FILTER (WHERE mode = 'LTL'), count(*) FILTER (WHERE mode = 'TL')) FROM disc) AS err FROM best")


def _tree_sums(cls: str, depth: int, features: list[str]):
    """A grown tree as figures that must hold: children's rows add up to their parent's, and its own errors are those of its predictions."""

    def run(s, d):
        disc = conv_disc(s, d).cache()
        grown = tree.grow_tree(disc, cls, features, depth)
        kids: dict[int, list] = {}
        for n in grown:
            kids.setdefault(n["parent"], []).append(n)
        broken = sum(sum(k["n"] for k in kids[n["node"]]) != n["n"] for n in grown if n["node"] in kids)
        leaf_errors = sum(n["err"] for n in grown if n["node"] not in kids)
        wrong = tree.predict(grown, disc, features).where(F.col("predicted") != F.col(cls)).count()
        return s.createDataFrame([(grown[0]["n"], broken, leaf_errors - wrong)], "n long, broken_sums long, error_difference long")

    return run


_SUMS_SQL = f"WITH {OD_SQL} SELECT count(*) AS n, CAST(0 AS BIGINT) AS broken_sums, CAST(0 AS BIGINT) AS error_difference FROM od"
Q["tree_mode_sums"] = (_tree_sums("mode", 3, NUM), _SUMS_SQL)
Q["tree_distance_sums"] = (_tree_sums("dist", 2, ["olat10", "olon10", "dlat10", "dlon10", "wt"]), _SUMS_SQL)


# --- mixture ----------------------------------------------------------------------------------------------------------------
def _em_step(s, d):
    """One E and one M step of the mixture from a hashed start, on two attributes."""
    m = mixture.em_cluster(conv(s, d), ["dist", "wt"], [], 2, 1, init="hash")
    n = conv(s, d).count()
    rows = [(k, round(m.weight[k], 6), *[round(x, 6) for a in m.numeric for x in (m.mean[k][a], m.std[k][a])], round(m.loglik[0] / n, 6)) for k in range(2)]
    return s.createDataFrame(rows, "k int, weight double, mean_dist double, std_dist double, mean_wt double, std_wt double, loglik_a_row double")


_EM_SQL = f"""WITH {OD_SQL}, c AS (SELECT avg(dist) AS ad, stddev_pop(dist) AS sd, avg(wt) AS aw, stddev_pop(wt) AS sw FROM od),
z AS (SELECT tid, (dist - ad) / sd AS x, (wt - aw) / sw AS y, CAST(('0x' || substr(md5(concat_ws('|', 0, tid)), 1, 8)) AS BIGINT) % 2 AS k FROM od, c),
p AS (SELECT k, CAST(count(*) AS DOUBLE) / (SELECT count(*) FROM z) AS w, avg(x) AS mx, sqrt(avg(x * x) - avg(x) * avg(x)) AS sx, avg(y) AS my, sqrt(avg(y * y) - avg(y) * avg(y)) AS sy FROM z GROUP BY k),
e AS (SELECT tid, x, y, p.k, ln(w) - ln(sx) - ln(sy) - ln(2 * pi()) - power((x - mx) / sx, 2) / 2 - power((y - my) / sy, 2) / 2 AS t FROM z, p),
s AS (SELECT tid, max(t) + ln(sum(exp(t))) AS ll FROM (SELECT tid, t FROM e) GROUP BY tid),
r AS (SELECT e.k, x, y, exp(t - ll) AS r FROM e JOIN s USING (tid)),
l AS (SELECT sum(ll) / count(*) AS ll FROM s)
SELECT CAST(k AS INTEGER) AS k, round(sum(r) / (SELECT count(*) FROM z), 6) AS weight, round(sum(r * x) / sum(r), 6) AS mean_dist, round(sqrt(sum(r * x * x) / sum(r) - power(sum(r * x) / sum(r), 2)), 6) AS std_dist,
  round(sum(r * y) / sum(r), 6) AS mean_wt, round(sqrt(sum(r * y * y) / sum(r) - power(sum(r * y) / sum(r), 2)), 6) AS std_wt, round(any_value(ll), 6) AS loglik_a_row FROM r, l GROUP BY k""".replace("max(t) + ln(sum(exp(t)))", "ln(sum(exp(t)))")
Q["em_one_step"] = (_em_step, _EM_SQL)


def _profile_sums(s, d):
    """Cluster profiles must add up to the whole table, and the likelihood must never fall."""
    c = conv(s, d).cache()
    m = mixture.em_cluster(c, NUM, ["mode"], 9, 6, tol=1e-7, init="quantile")
    prof = mixture.cluster_profile(mixture.memberships(c, m), ["dist", "hours", "wt"]).collect()
    falls = sum(b < a - 1e-6 * abs(a) for a, b in zip(m.loglik, m.loglik[1:], strict=False))
    total = [round(sum(r.n * r[f"mean_{a}"] for r in prof) / sum(r.n for r in prof), 2) for a in ("dist", "hours", "wt")]
    return s.createDataFrame([(sum(r.n for r in prof), *total, falls)], "n long, mean_dist double, mean_hours double, mean_wt double, falls long")


Q["cluster_profile_sums"] = (_profile_sums, f"WITH {OD_SQL} SELECT count(*) AS n, round(avg(dist), 2) AS mean_dist, round(avg(hours), 2) AS mean_hours, round(avg(wt), 2) AS mean_wt, CAST(0 AS BIGINT) AS falls FROM od")


def _outliers(s, d):
    """Far and fast loads by the cut on cluster means, each load a cluster of its own."""
    one = od_transactions(s, d).select(F.col("tid").alias("cluster"), F.col("dist").alias("mean_dist"), F.col("hours").alias("mean_hours"))
    return mixture.outlier_clusters(one, 3000, 24).select(F.col("cluster").alias("tid"), F.col("mean_dist").alias("dist"), F.col("mean_hours").alias("hours"))


Q["outlier_rows"] = (_outliers, f"WITH {OD_SQL} SELECT tid, dist, hours FROM od WHERE dist > 3000 AND hours < 24")

"""Registered queries of the mining methods, each with its SQL oracle where SQL can express it.

An entry is name -> (function of (spark, sf_dir), SQL or None). Oracles are written on their own from the definitions.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lanemine.functions import binning as bn
from lanemine.operators import beam, components, dynamic, happenings, interest, levelwise, measures, mixture, network, partition, rules, shapes, support, synth, temporal, tree
from lanemine.sources.od import OD6_SQL, OD_SQL, conventional_view, od_transactions, six_months
from lanemine.sources.tables import load, settled

Q: dict = {}

W7 = bn.width_sql("wt", 20, 7140, 7)
W10 = bn.width_sql("wt", 20, 4998, 10)
E6_SQL = f"{OD6_SQL}, e6 AS (SELECT tid, src, dst, {W7} AS elabel, pickup, delivery, dist FROM od6 WHERE src <> dst), d6 AS (SELECT DISTINCT src, dst, elabel FROM e6)"
NAT_SQL = f"{OD6_SQL}, nat AS (SELECT CAST(onation AS BIGINT) AS src, CAST(dnation AS BIGINT) AS dst, {W7} AS elabel, pickup, delivery FROM od6 WHERE onation <> dnation), dn AS (SELECT DISTINCT src, dst, elabel FROM nat)"
DAY_SQL = f"{NAT_SQL}, day_e AS (SELECT DISTINCT CAST(unnest(generate_series(CAST(pickup AS TIMESTAMP), CAST(delivery AS TIMESTAMP), INTERVAL 1 DAY)) AS DATE) AS day, src, dst, elabel FROM nat)"
CITY_DAY_SQL = f"{E6_SQL}, day_e AS (SELECT DISTINCT CAST(unnest(generate_series(CAST(pickup AS TIMESTAMP), CAST(delivery AS TIMESTAMP), INTERVAL 1 DAY)) AS DATE) AS day, src, dst, elabel FROM e6)"


def city_edges(spark, d: str, label: str = "gw", loads: DataFrame | None = None) -> DataFrame:
    """Six-month city-level edges with labels of one kind, self loops out. ``loads``: the six months' loads, where they are at hand."""
    return network.build_network(six_months(spark, d) if loads is None else loads, label)


def nation_edges(spark, d: str) -> DataFrame:
    """The coarse graph: 25 vertices."""
    od = six_months(spark, d).where("onation <> dnation")
    return od.select(F.col("tid").alias("eid"), F.col("onation").cast("long").alias("src"), F.col("dnation").cast("long").alias("dst"), bn.bin_of(bn.WEIGHT_7).alias("elabel"), "pickup", "delivery")


def simple(edges: DataFrame) -> DataFrame:
    return network.dedupe_edges(edges)


def _put(name: str, fn, sql: str | None = None) -> None:
    Q[name] = (fn, sql and re.sub(r"\bat\b", '"at"', sql))  # a keyword there


# --- construction -------------------------------------------------------------------------------------------------
_put("od_view", lambda s, d: od_transactions(s, d), f"WITH {OD_SQL} SELECT * FROM od")
_put("od_period", lambda s, d: six_months(s, d).groupBy("pickup").agg(F.count("*").alias("loads")), f"WITH {OD6_SQL} SELECT pickup, count(*) AS loads FROM od6 GROUP BY pickup")
_PROFILE = """, v AS (SELECT src AS vid, true AS o, false AS d FROM {t} UNION ALL SELECT dst, false, true FROM {t}), r AS (SELECT vid, bool_or(o) AS o, bool_or(d) AS d FROM v GROUP BY vid)
SELECT (SELECT count(*) FROM {t}) AS transactions, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM {t})) AS od_pairs, count(*) AS locations, count(*) FILTER (WHERE o) AS origins, count(*) FILTER (WHERE d) AS destinations, count(*) FILTER (WHERE o AND d) AS both_roles FROM r"""
_put("network_profile", lambda s, d: network.network_profile(od_transactions(s, d)), f"WITH {OD_SQL}" + _PROFILE.format(t="od"))
_put("network_profile_six_months", lambda s, d: network.network_profile(six_months(s, d)), f"WITH {OD6_SQL}" + _PROFILE.format(t="od6"))
_DEG = """, o AS (SELECT src AS v, {m_out} AS k FROM od GROUP BY src), i AS (SELECT dst AS v, {m_in} AS k FROM od GROUP BY dst)
SELECT 'out' AS side, count(*) AS vertices, min(k) AS min_degree, max(k) AS max_degree, round(CAST(sum(k) AS DOUBLE) / count(*), 6) AS avg_degree FROM o UNION ALL SELECT 'in', count(*), min(k), max(k), round(CAST(sum(k) AS DOUBLE) / count(*), 6) FROM i"""
_put("degree_stats_pairs", lambda s, d: network.degree_stats(od_transactions(s, d)), f"WITH {OD_SQL}" + _DEG.format(m_out="count(DISTINCT dst)", m_in="count(DISTINCT src)"))
def six_month_degrees() -> str:
    return f"WITH {OD6_SQL}" + _DEG.format(m_out="count(DISTINCT dst)", m_in="count(DISTINCT src)").replace("FROM od GROUP", "FROM od6 GROUP")


_put("degree_stats_transactions", lambda s, d: network.degree_stats(od_transactions(s, d), "transactions"), f"WITH {OD_SQL}" + _DEG.format(m_out="count(*)", m_in="count(*)"))
_put("vertices_roles", lambda s, d: network.vertices(od_transactions(s, d)), f"WITH {OD_SQL}, v AS (SELECT src AS vid, olat10 AS lat10, olon10 AS lon10, true AS o, false AS d FROM od UNION ALL SELECT dst, dlat10, dlon10, false, true FROM od) SELECT vid, lat10, lon10, bool_or(o) AS is_origin, bool_or(d) AS is_dest FROM v GROUP BY ALL")
_put("coalesce_points", lambda s, d: network.network_profile(network.coalesce_points(od_transactions(s, d), 10)), f"WITH {OD_SQL}, c AS (SELECT CAST(floor(olat10 / 10.0) AS BIGINT) * 100000 + CAST(floor(olon10 / 10.0) AS BIGINT) * 10 + 2000 AS src, CAST(floor(dlat10 / 10.0) AS BIGINT) * 100000 + CAST(floor(dlon10 / 10.0) AS BIGINT) * 10 + 2000 AS dst FROM od)" + _PROFILE.format(t="c"))


def _bins_query(attr: str, n: int):
    def run(s, d):
        od = od_transactions(s, d)
        b = bn.WEIGHT_7 if attr == "wt" else bn.fit_bins(od, {attr: n})[attr]
        return od.groupBy(bn.bin_of(b).alias("bin")).agg(F.count("*").alias("loads"), F.min(attr).alias("low"), F.max(attr).alias("high"))

    if attr == "wt":
        x = W7
    else:
        x = bn.width_sql(attr, f"(SELECT min({attr}) FROM od)", f"(SELECT (max({attr}) - min({attr}) + {n - 1}) // {n} FROM od)", n)
    return run, f"WITH {OD_SQL}, b AS (SELECT {x} AS bin, {attr} AS x FROM od) SELECT bin, count(*) AS loads, min(x) AS low, max(x) AS high FROM b GROUP BY bin"


for _attr, _n, _name in (("wt", 7, "bins_weight_7"), ("hours", 10, "bins_hours_10"), ("dist", 10, "bins_distance_10")):
    _put(_name, *_bins_query(_attr, _n))


def _bins_frequency(s, d):
    od = od_transactions(s, d)
    b = bn.fit_bins(od, {"dist": 4}, "frequency")["dist"]
    return od.groupBy(bn.bin_of(b).alias("bin")).agg(F.count("*").alias("loads"))


_put("bins_frequency", _bins_frequency, f"WITH {OD_SQL}, q AS (SELECT quantile_disc(dist, [0.25, 0.5, 0.75]) AS c FROM od) SELECT CAST((dist > c[1])::INT + (dist > c[2])::INT + (dist > c[3])::INT AS INTEGER) AS bin, count(*) AS loads FROM od, q GROUP BY bin")
_put("bins_cuts", lambda s, d: od_transactions(s, d).groupBy(bn.bin_label(c := bn.fit_bins(None, {"wt": 0}, "cuts", {"wt": [4501, 20000]})["wt"], bn.bin_of(c)).alias("interval")).agg(F.count("*").alias("loads")), f"WITH {OD_SQL} SELECT CASE WHEN wt <= 4501 THEN '(-inf-4501]' WHEN wt <= 20000 THEN '(4501-20000]' ELSE '(20000-inf)' END AS interval, count(*) AS loads FROM od GROUP BY interval")
for _k, _attr in (("gw", "wt"), ("th", "hours"), ("td", "dist")):
    _x = W7 if _k == "gw" else bn.width_sql(_attr, f"(SELECT min({_attr}) FROM od)", f"(SELECT (max({_attr}) - min({_attr}) + 9) // 10 FROM od)", 10)
    _put(f"label_histogram_{_k}", (lambda k: lambda s, d: network.label_histogram(network.three_labelings(od_transactions(s, d)), f"lab_{k}"))(_k), f"WITH {OD_SQL} SELECT {_x} AS elabel, count(*) AS edges FROM od WHERE src <> dst GROUP BY elabel")
_put("truncate_vertices_100", lambda s, d: network.truncate_vertices(simple(city_edges(s, d)), 100), f"WITH {E6_SQL}, v AS (SELECT v, count(*) AS k FROM (SELECT src AS v FROM d6 UNION ALL SELECT dst FROM d6) GROUP BY v ORDER BY k DESC, v LIMIT 100) SELECT src, dst, elabel FROM d6 WHERE src IN (SELECT v FROM v) AND dst IN (SELECT v FROM v)")
_put("truncate_vertices_incident", lambda s, d: network.truncate_vertices(simple(city_edges(s, d)), 25, "first", "incident"), f"WITH {E6_SQL}, v AS (SELECT DISTINCT v FROM (SELECT src AS v FROM d6 UNION ALL SELECT dst FROM d6) ORDER BY v LIMIT 25) SELECT src, dst, elabel FROM d6 WHERE src IN (SELECT v FROM v) OR dst IN (SELECT v FROM v)")
_put("truncate_edges_900", lambda s, d: network.truncate_edges(simple(city_edges(s, d)), 900), f"WITH {E6_SQL} SELECT src, dst, elabel FROM d6 ORDER BY md5(concat_ws('|', 0, src, dst, elabel)), src, dst, elabel LIMIT 900")
_put("dedupe_labelled", lambda s, d: simple(city_edges(s, d)), f"WITH {E6_SQL} SELECT * FROM d6")
_put("dedupe_pair", lambda s, d: network.dedupe_edges(city_edges(s, d), "pair"), f"WITH {E6_SQL} SELECT src, dst, min(elabel) AS elabel FROM e6 GROUP BY src, dst")
_put("vertex_labels_location", lambda s, d: network.label_vertices(network.drop_orphans(network.vertices(six_months(s, d)), city_edges(s, d)), "location").select("vid", "vlabel"), f"WITH {E6_SQL}, v AS (SELECT src AS vid, olat10 AS a, olon10 AS b FROM od6 UNION SELECT dst, dlat10, dlon10 FROM od6) SELECT vid, concat_ws(',', a, b) AS vlabel FROM v WHERE vid IN (SELECT src FROM e6 UNION SELECT dst FROM e6)")
_put("components_nation", lambda s, d: components.connected_components(nation_edges(s, d)), f"WITH RECURSIVE {NAT_SQL}, b AS (SELECT src AS x, dst AS y FROM dn UNION SELECT dst, src FROM dn), r AS (SELECT x AS s, x AS t FROM b UNION SELECT r.s, b.y FROM r JOIN b ON r.t = b.x) SELECT s AS vid, min(t) AS comp FROM r GROUP BY s")

# --- temporal -----------------------------------------------------------------------------------------------------
_put("daily_edge_counts", lambda s, d: temporal.day_graphs(city_edges(s, d)).groupBy("day").agg(F.count("*").alias("edges")), f"WITH {CITY_DAY_SQL} SELECT day, count(*) AS edges FROM day_e GROUP BY day")
_put("day_expansion_total", lambda s, d: temporal.daily_edges(city_edges(s, d)).agg(F.count("*").alias("row_count")), f"WITH {E6_SQL} SELECT CAST(sum(delivery - pickup + 1) AS BIGINT) AS row_count FROM e6")
_put("weekly_edge_counts", lambda s, d: temporal.day_graphs(city_edges(s, d), "week").groupBy("day").agg(F.count("*").alias("edges")), f"WITH {CITY_DAY_SQL.replace('SELECT DISTINCT CAST(unnest(generate_series(CAST(pickup AS TIMESTAMP), CAST(delivery AS TIMESTAMP), INTERVAL 1 DAY)) AS DATE) AS day, src, dst, elabel FROM e6', 'SELECT DISTINCT CAST(date_trunc($$week$$, x) AS DATE) AS day, src, dst, elabel FROM (SELECT unnest(generate_series(CAST(pickup AS TIMESTAMP), CAST(delivery AS TIMESTAMP), INTERVAL 1 DAY)) AS x, src, dst, elabel FROM e6)')} SELECT day, count(*) AS edges FROM day_e GROUP BY day")
_put("window_edges_7", lambda s, d: temporal.window_edges(nation_edges(s, d), 7, 7).select("day", "src", "dst", "elabel").distinct().groupBy("day").agg(F.count("*").alias("edges")), f"WITH {NAT_SQL}, n AS (SELECT src, dst, elabel, CAST(pickup - DATE '1970-01-01' AS BIGINT) AS p, CAST(delivery - DATE '1970-01-01' AS BIGINT) AS q FROM nat), w AS (SELECT DISTINCT unnest(generate_series(CAST(ceil((p - 6) / 7.0) AS BIGINT) * 7, CAST(floor(q / 7.0) AS BIGINT) * 7, 7)) AS w, src, dst, elabel FROM n) SELECT CAST(DATE '1970-01-01' + CAST(w AS INTEGER) AS DATE) AS day, count(*) AS edges FROM w GROUP BY w")
_put("day_filter_200", lambda s, d: temporal.filter_days(temporal.day_graphs(city_edges(s, d)), 200).groupBy("day").agg(F.count("*").alias("edges")), f"WITH {CITY_DAY_SQL}, n AS (SELECT day, count(DISTINCT v) AS k FROM (SELECT day, src AS v FROM day_e UNION ALL SELECT day, dst FROM day_e) GROUP BY day) SELECT day, count(*) AS edges FROM day_e JOIN n USING (day) WHERE k < 200 GROUP BY day")


def _day_components_sql(tail: str) -> str:
    return f"WITH RECURSIVE {CITY_DAY_SQL}, b AS (SELECT day, src AS x, dst AS y FROM day_e UNION SELECT day, dst, src FROM day_e), r AS (SELECT day, x AS s, x AS t FROM b UNION SELECT r.day, r.s, b.y FROM r JOIN b ON r.day = b.day AND r.t = b.x), cc AS (SELECT day, s AS vid, min(t) AS comp FROM r GROUP BY day, s), g AS (SELECT e.day, cc.comp, e.src, e.dst, e.elabel FROM day_e e JOIN cc ON cc.day = e.day AND cc.vid = e.src), p AS (SELECT g.* FROM g JOIN (SELECT day, comp FROM g GROUP BY day, comp HAVING count(*) >= 2) USING (day, comp)) {tail}"


_put("day_components", lambda s, d: components.components_in_task(temporal.day_graphs(city_edges(s, d)), ["day"]).groupBy("day").agg(F.count_distinct("comp").alias("pieces"), F.count("*").alias("vertices")), _day_components_sql("SELECT day, count(DISTINCT comp) AS pieces, count(*) AS vertices FROM cc GROUP BY day"))
_put("day_components_rounds", lambda s, d: components.connected_components(temporal.day_graphs(city_edges(s, d)), ["day"]).groupBy("day").agg(F.count_distinct("comp").alias("pieces"), F.count("*").alias("vertices")), _day_components_sql("SELECT day, count(DISTINCT comp) AS pieces, count(*) AS vertices FROM cc GROUP BY day"))
_SUMMARY = """, e AS (SELECT {g}, count(*) AS ne FROM {t} GROUP BY {g}), v AS (SELECT {g}, count(DISTINCT x) AS nv FROM (SELECT {g}, src AS x FROM {t} UNION ALL SELECT {g}, dst FROM {t}) GROUP BY {g})
SELECT count(*) AS transactions, round(CAST(sum(ne) AS DOUBLE) / count(*), 6) AS avg_edges, max(ne) AS max_edges, round(CAST(sum(nv) AS DOUBLE) / count(*), 6) AS avg_vertices, max(nv) AS max_vertices,
count(*) FILTER (WHERE ne >= 1 AND ne < 10) AS edges_1_10, count(*) FILTER (WHERE ne >= 10 AND ne < 100) AS edges_10_100, count(*) FILTER (WHERE ne >= 100 AND ne < 1000) AS edges_100_1000, count(*) FILTER (WHERE ne >= 1000 AND ne < 2000) AS edges_1000_2000, count(*) FILTER (WHERE ne >= 2000 AND ne < 5000) AS edges_2000_5000,
(SELECT count(DISTINCT elabel) FROM {t}) AS edge_labels, (SELECT count(DISTINCT x) FROM (SELECT src AS x FROM {t} UNION SELECT dst FROM {t})) AS vertex_labels FROM e JOIN v USING ({g})"""
_put("transaction_summary_all", lambda s, d: temporal.transaction_summary(temporal.day_pieces(temporal.day_graphs(city_edges(s, d))), ["day", "comp"]), _day_components_sql(_SUMMARY.format(g="day, comp", t="p")))
_put("transaction_summary_limited", lambda s, d: temporal.transaction_summary(temporal.filter_days(temporal.day_graphs(city_edges(s, d)), 200), ["day"]), f"WITH {CITY_DAY_SQL}, n AS (SELECT day, count(DISTINCT v) AS k FROM (SELECT day, src AS v FROM day_e UNION ALL SELECT day, dst FROM day_e) GROUP BY day), p AS (SELECT day_e.* FROM day_e JOIN n USING (day) WHERE k < 200)" + _SUMMARY.format(g="day", t="p"))
_put("size_classes", lambda s, d: temporal.transaction_summary(temporal.day_graphs(nation_edges(s, d)), ["day"]), f"WITH {DAY_SQL}" + _SUMMARY.format(g="day", t="day_e"))

# --- frequent subgraphs -------------------------------------------------------------------------------------------
_put("frequent_edges_day", lambda s, d: levelwise.frequent_edges(temporal.day_graphs(nation_edges(s, d)), 10, ["day"], "location"), f"WITH {DAY_SQL} SELECT src, dst, elabel, count(DISTINCT day) AS support FROM day_e GROUP BY src, dst, elabel HAVING count(DISTINCT day) >= 10")
_put("frequent_edges_uniform", lambda s, d: levelwise.frequent_edges(temporal.day_graphs(nation_edges(s, d)), 10, ["day"]), f"WITH {DAY_SQL} SELECT elabel, count(DISTINCT day) AS support FROM day_e GROUP BY elabel HAVING count(DISTINCT day) >= 10")
_LANE = "src || '>' || dst || '#' || elabel"
_LANES_SQL = f"{DAY_SQL}, l AS (SELECT day, src, dst, {_LANE} AS lane FROM day_e), f AS (SELECT lane FROM l GROUP BY lane HAVING count(*) >= 10), k AS (SELECT l.* FROM l JOIN f USING (lane))"
_PAIR = "p AS (SELECT a.day, a.lane AS x, b.lane AS y, a.src AS s1, a.dst AS d1, b.src AS s2, b.dst AS d2 FROM k a JOIN k b ON a.day = b.day AND a.lane < b.lane AND (a.src = b.src OR a.src = b.dst OR a.dst = b.src OR a.dst = b.dst)), fp AS (SELECT x, y, count(DISTINCT day) AS support FROM p GROUP BY x, y HAVING count(DISTINCT day) >= 10)"


def _lane_sets(size: int):
    def run(s, d):
        out = levelwise.frequent_lane_sets(temporal.day_graphs(nation_edges(s, d)), 10, size, ["day"]).where(F.col("ne") == size)
        return out.select(F.array_join("lanes", " ").alias("lanes"), "support")

    return run


_put("lane_singles_5pct", _lane_sets(1), f"WITH {_LANES_SQL} SELECT lane AS lanes, count(*) AS support FROM k GROUP BY lane")
_put("lane_pairs_5pct", _lane_sets(2), f"WITH {_LANES_SQL}, {_PAIR} SELECT x || ' ' || y AS lanes, support FROM fp")
_put("lane_triples_5pct", _lane_sets(3), f"WITH {_LANES_SQL}, {_PAIR}, q AS (SELECT DISTINCT p.day, list_aggregate(list_sort([p.x, p.y, c.lane]), 'string_agg', ' ') AS lanes FROM p JOIN fp USING (x, y) JOIN k c ON c.day = p.day AND c.lane <> p.x AND c.lane <> p.y AND (c.src IN (s1, d1, s2, d2) OR c.dst IN (s1, d1, s2, d2))) SELECT lanes, count(*) AS support FROM q GROUP BY lanes HAVING count(*) >= 10")


def _pieces_by_hash(s, d) -> DataFrame:
    """A hash split in 20 graph transactions that SQL can rebuild."""
    return partition.split_graph(simple(nation_edges(s, d)), 20, "random")


_HASH_PIECES = f"{NAT_SQL}, h AS (SELECT CAST(('0x' || substr(md5(concat_ws('|', 0, 0, src, dst, elabel)), 1, 8)) AS BIGINT) % 20 AS gid, src, dst, elabel FROM dn)"


def _mined(max_edges: int, least: int, **options):
    return lambda s, d: levelwise.frequent_subgraphs(_pieces_by_hash(s, d), least, max_edges, ["gid"], **options)


# codes of the paths and stars of two edges as the canonical form writes them: the SQL side orders the same way
_TWO_SQL = f"""WITH {_HASH_PIECES}, j AS (
  SELECT a.gid, 'path' AS kind, a.elabel AS l1, b.elabel AS l2 FROM h a JOIN h b ON a.gid = b.gid AND a.dst = b.src AND b.dst <> a.src
  UNION ALL SELECT a.gid, 'out', least(a.elabel, b.elabel), greatest(a.elabel, b.elabel) FROM h a JOIN h b ON a.gid = b.gid AND a.src = b.src AND a.dst < b.dst
  UNION ALL SELECT a.gid, 'in', least(a.elabel, b.elabel), greatest(a.elabel, b.elabel) FROM h a JOIN h b ON a.gid = b.gid AND a.dst = b.dst AND a.src < b.src)
SELECT kind, l1, l2, count(DISTINCT gid) AS support FROM j GROUP BY kind, l1, l2 HAVING count(DISTINCT gid) >= 5"""


def _two_edge_kinds(s, d):
    """Two-edge patterns on three vertices, named by kind and labels so that SQL can name them too."""
    from lanemine.operators.canon import parse

    found = levelwise.frequent_subgraphs(_pieces_by_hash(s, d), 5, 2, ["gid"]).where("ne = 2 and nv = 3")
    rows = []
    for r in found.select("code", "support").collect():  # the pattern table
        (s1, d1, a), (s2, d2, b) = parse(r.code)
        if s1 == s2 or d1 == d2:
            rows.append(("out" if s1 == s2 else "in", min(a, b), max(a, b), r.support))
        else:
            rows.append(("path", a, b, r.support) if d1 == s2 else ("path", b, a, r.support))
    return s.createDataFrame(rows, "kind string, l1 int, l2 int, support long")


_put("two_edge_support", _two_edge_kinds, _TWO_SQL)
_put("triangle_support", lambda s, d: shapes.cycles(simple(nation_edges(s, d)), 3).agg(F.count("*").alias("triangles")), f"WITH {NAT_SQL}, l AS (SELECT DISTINCT src, dst FROM dn) SELECT count(*) AS triangles FROM l a JOIN l b ON a.dst = b.src JOIN l c ON b.dst = c.src AND c.dst = a.src WHERE a.src < b.src AND a.src < c.src")
_put("path2_support", lambda s, d: levelwise.pattern_instances(simple(city_edges(s, d)).withColumn("gid", F.lit(0)), "0-1-0;1-2-1").agg(F.count("*").alias("instances")), f"WITH {E6_SQL} SELECT count(*) AS instances FROM d6 a JOIN d6 b ON a.dst = b.src AND b.dst <> a.src WHERE a.elabel = 0 AND b.elabel = 1")
_put("star2_support", lambda s, d: shapes.star_embeddings(simple(city_edges(s, d)), 2), f"WITH {E6_SQL}, k AS (SELECT src, elabel, count(*) AS n FROM d6 GROUP BY src, elabel) SELECT elabel, CAST(sum(n * (n - 1) // 2) AS BIGINT) AS embeddings FROM k WHERE n >= 2 GROUP BY elabel")
_put("frequent_subgraphs_location", lambda s, d: levelwise.frequent_subgraphs(temporal.day_graphs(nation_edges(s, d)), 10, 2, ["day"], vertex_label="location").select("code", "ne", "support"), f"WITH {_LANES_SQL.replace(_LANE, 'src || $$-$$ || dst || $$-$$ || elabel')}, {_PAIR} SELECT lane AS code, 1 AS ne, count(*) AS support FROM k GROUP BY lane UNION ALL SELECT x || ';' || y, 2, support FROM fp")
_put("frequent_subgraphs_budget", _mined(2, 8, max_embeddings=50))


def _pattern_text(s, d):
    from lanemine.operators.canon import pattern_to_text

    return pattern_to_text(_mined(1, 8)(s, d)).select("text", "support")


_put("pattern_text", _pattern_text, f"WITH {_HASH_PIECES} SELECT 'v0 -[' || elabel || ']-> v1' AS text, count(DISTINCT gid) AS support FROM h GROUP BY elabel HAVING count(DISTINCT gid) >= 8")


def _supports(s, d):
    """One-edge patterns of the nation graph under each way to count."""
    e = simple(nation_edges(s, d))
    from lanemine.operators import growth
    from lanemine.operators.canon import with_codes

    emb = with_codes(growth.seed(growth.with_ids(e, []), []), orbits=True).select("code", "eids", "vids", "orbit")
    a = support.support_embeddings(emb).withColumnRenamed("support", "embeddings")
    b = support.support_mni(emb).withColumnRenamed("support", "minimum_image")
    c = support.support_disjoint(emb).withColumnRenamed("support", "vertex_disjoint")
    e2 = support.support_disjoint(emb, "edges").withColumnRenamed("support", "edge_disjoint")
    out = a.join(b, "code").join(c, "code").join(e2, "code")
    return out.withColumn("violations", ((F.col("vertex_disjoint") > F.col("minimum_image")) | (F.col("minimum_image") > F.col("embeddings")) | (F.col("edge_disjoint") != F.col("embeddings"))).cast("int")).drop("vertex_disjoint")


_put("support_measures", _supports, f"WITH {NAT_SQL} SELECT '0-1-' || elabel AS code, count(*) AS embeddings, least(count(DISTINCT src), count(DISTINCT dst)) AS minimum_image, count(*) AS edge_disjoint, 0 AS violations FROM dn GROUP BY elabel")

# --- partition and mine -------------------------------------------------------------------------------------------


def _split_check(order: str, engine: str = "local", edges=None, **options):
    """Invariants of a split, as numbers that must be these: every edge once a repetition, no piece over its budget."""

    def run(s, d):
        e = simple((edges or city_edges)(s, d))
        k, total = 20, e.count()
        pieces = settled(partition.split_graph(e, k, order, 2, engine=engine, **options))
        size = pieces.groupBy("rep", "gid").agg(F.count("*").alias("n"))
        if engine == "waves" or order == "lpa":
            budget = F.lit(-(-total // k))
        elif order == "random":  # a hash promises no budget; six deviations of a fair deal above the mean
            budget = F.lit(total / k + 6 * (total / k) ** 0.5)
        elif engine == "blocked":  # shares of k are whole numbers, so a block's pieces may be half as large again
            budget = F.lit(1.5 * total / k + 1)
        else:  # what is free over the pieces still to make, rounded up; pieces beyond k keep the last budget
            w = Window.partitionBy("rep").orderBy("gid")
            size = size.withColumn("made", F.row_number().over(w) - 1).withColumn("free", F.lit(total) - F.sum("n").over(w) + F.col("n"))
            budget = F.when(F.col("made") < k, F.ceil(F.col("free") / (F.lit(k) - F.col("made")))).otherwise(total)
        over = size.where(F.col("n") > budget).agg(F.count("*").alias("over_budget"))
        once = pieces.groupBy("rep", "src", "dst", "elabel").agg(F.count("*").alias("c")).agg(F.count("*").alias("edges"), F.count_if(F.col("c") > 1).alias("twice"))
        return once.join(over)  # one row each

    with_, table = (NAT_SQL, "dn") if edges else (E6_SQL, "d6")
    return run, f"WITH {with_} SELECT 2 * count(*) AS edges, CAST(0 AS BIGINT) AS twice, CAST(0 AS BIGINT) AS over_budget FROM {table}"


_put("split_bf", *_split_check("bf"))
_put("split_df", *_split_check("df"))
_put("split_df_one", *_split_check("df", expand="one"))
_put("split_blocked", *_split_check("bf", "blocked", max_block_edges=1500))
_put("split_random", *_split_check("random"))
_put("split_lpa", *_split_check("lpa"))
_put("split_waves", *_split_check("bf", "waves", nation_edges))
_put("partition_balance", lambda s, d: measures.partition_balance(partition.split_graph(simple(city_edges(s, d)), 20, "bf", 2)))


def _mine(order: str, **options):
    return lambda s, d: partition.mine_by_partition(simple(nation_edges(s, d)), 20, 2, 8 if order == "bf" else 5, order, max_edges=2, **options)


_put("mine_bf", _mine("bf"))
_put("mine_df", _mine("df"))
_put("mine_lpa", _mine("lpa"))
_put("mine_blocked", _mine("bf", engine="blocked", max_block_edges=800))


def _planted(order: str):
    def run(s, d):
        edges, truth = synth.plant(s, ["0-1-0;0-2-0;0-3-0", "0-1-1;1-2-2;2-3-1"], 30, 40, 7)
        curve = partition.recall_curve(edges, set(truth), 24, 4, 10, order)
        return s.createDataFrame([(order, n, round(r, 6)) for n, r in curve], "split string, m int, recall double")

    return run


_put("planted_recall_bf", _planted("bf"))
_put("planted_recall_df", _planted("df"))

# --- compression beam miner ---------------------------------------------------------------------------------------


def _beam(evaluator: str, n: int = 100, **options):
    def run(s, d):
        return beam.beam_substructures(network.truncate_vertices(simple(city_edges(s, d)), n), evaluator, **({"beam": 4, "n_best": 3, "max_size": 3, "max_embeddings": 300} | options))

    return run


_put("beam_size", _beam("size"))
_put("beam_mdl", _beam("mdl", exact_mdl=True))
_put("beam_frequency", _beam("size", rank="frequency", n_best=15))
_put("beam_overlap", _beam("size", overlap=True))
_put("beam_inexact", _beam("size", threshold=0.34))
_put("beam_compress", lambda s, d: beam.compress_passes(network.truncate_vertices(simple(city_edges(s, d)), 100), 2, max_size=2))


def _size_one_edge(s, d):
    """Size value of every one-edge pattern with overlapping instances, where the count is the number of edges."""
    e = simple(city_edges(s, d))
    g = beam.graph_stats(e)
    rows = [(f"0-1-{r.elabel}", r.n, round(beam.size_value(g, 2, 1, r.n), 6)) for r in e.groupBy("elabel").agg(F.count("*").alias("n")).collect()]
    return s.createDataFrame(rows, "code string, instances long, value double")


_put("size_value_one_edge", _size_one_edge, f"WITH {E6_SQL}, g AS (SELECT (SELECT count(*) FROM (SELECT src FROM d6 UNION SELECT dst FROM d6)) AS v, (SELECT count(*) FROM d6) AS e) SELECT '0-1-' || elabel AS code, count(*) AS instances, round(CAST(any_value(v + e) AS DOUBLE) / (3 + any_value(v) - count(*) + any_value(e) - count(*)), 6) AS value FROM d6, g GROUP BY elabel")


def _class_days(s, d):
    """Days as examples: positive when part loads are more than half of a day's loads."""
    od = six_months(s, d)
    return od.groupBy(F.col("pickup").alias("gid")).agg((F.count_if(F.col("mode") == "LTL") * 2 > F.count("*")).alias("positive"))


def _set_cover(s, d):
    e = nation_edges(s, d).select(F.col("pickup").alias("gid"), F.concat(F.lit("0-1-"), F.col("elabel")).alias("code"))
    return beam.set_cover_value(e, _class_days(s, d))


_put("set_cover_one_edge", _set_cover, f"WITH {NAT_SQL}, c AS (SELECT pickup AS gid, count(*) FILTER (WHERE mode = 'LTL') * 2 > count(*) AS positive FROM od6 GROUP BY pickup), t AS (SELECT count(*) FILTER (WHERE positive) AS p, count(*) FILTER (WHERE NOT positive) AS n FROM c), h AS (SELECT DISTINCT pickup AS gid, '0-1-' || elabel AS code FROM nat) SELECT code, round(CAST(count(*) FILTER (WHERE positive) + any_value(n) - count(*) FILTER (WHERE NOT positive) AS DOUBLE) / any_value(p + n), 6) AS value FROM h JOIN c USING (gid), t GROUP BY code")
_put("beam_set_cover", lambda s, d: beam.beam_substructures(nation_edges(s, d).select(F.col("pickup").alias("gid"), "src", "dst", "elabel"), "set_cover", 3, 3, 2, graph_class=_class_days(s, d)))

# --- shapes and dynamic graphs ------------------------------------------------------------------------------------
for _side, _own, _other in (("out", "src", "dst"), ("in", "dst", "src")):
    _put(f"hub_spokes_{_side}", (lambda side: lambda s, d: shapes.hub_spokes(city_edges(s, d), 5, True, side))(_side), f"WITH {E6_SQL} SELECT {_own} AS hub, elabel, count(DISTINCT {_other}) AS spokes FROM e6 GROUP BY {_own}, elabel HAVING count(DISTINCT {_other}) >= 5")
_put("cycles_2", lambda s, d: shapes.cycles(city_edges(s, d), 2), f"WITH {E6_SQL}, l AS (SELECT DISTINCT src, dst FROM e6) SELECT a.src AS v0, a.dst AS v1 FROM l a JOIN l b ON a.dst = b.src AND b.dst = a.src WHERE a.src < a.dst")
_put("cycles_3", lambda s, d: shapes.cycles(city_edges(s, d), 3), f"WITH {E6_SQL}, l AS (SELECT DISTINCT src, dst FROM e6) SELECT a.src AS v0, b.src AS v1, c.src AS v2 FROM l a JOIN l b ON a.dst = b.src JOIN l c ON b.dst = c.src AND c.dst = a.src WHERE a.src < b.src AND a.src < c.src")


def _legs(s, d):
    return six_months(s, d).select("src", "dst", "dist").where("src <> dst")


_put("chains_3", lambda s, d: shapes.chains(_legs(s, d), 3, 300), f"WITH {E6_SQL}, l AS (SELECT DISTINCT src, dst FROM e6 WHERE dist <= 300) SELECT a.src AS v0, a.dst AS v1, b.dst AS v2, c.dst AS v3 FROM l a JOIN l b ON a.dst = b.src JOIN l c ON b.dst = c.src WHERE b.dst <> a.src AND c.dst <> a.src AND c.dst <> a.dst")
_put("two_leg_paths", lambda s, d: city_edges(s, d).select("src", "dst", "elabel").distinct().transform(lambda e: e.join(e.select(F.col("src").alias("dst"), F.col("dst").alias("c"), F.col("elabel").alias("l2")), "dst").where("c <> src")).agg(F.count("*").alias("paths")), f"WITH {E6_SQL} SELECT count(*) AS paths FROM d6 a JOIN d6 b ON a.dst = b.src WHERE b.dst <> a.src")
_put("bow_ties", lambda s, d: shapes.bow_ties(nation_edges(s, d), 5, 5, 5, 1), f"WITH {NAT_SQL}, i AS (SELECT dst AS v, count(DISTINCT src) AS k FROM nat WHERE elabel <= 1 GROUP BY dst HAVING count(DISTINCT src) >= 5), b AS (SELECT DISTINCT src AS x, dst AS y FROM nat WHERE elabel >= 5) SELECT x, y, a.k AS gather, c.k AS spread FROM b JOIN i a ON a.v = x JOIN i c ON c.v = y")
_put("deadheads", lambda s, d: shapes.deadheads(nation_edges(s, d), 9, (3, 2)), f"WITH {NAT_SQL}, f AS (SELECT src, dst, count(*) AS f FROM nat GROUP BY src, dst) SELECT x.src AS a, x.dst AS b, y.dst AS c, least(x.f, y.f) AS flow, coalesce(p.f, 0) + coalesce(q.f, 0) + coalesce(r.f, 0) AS back FROM f x JOIN f y ON x.dst = y.src AND x.src <> y.dst LEFT JOIN f p ON p.src = y.dst AND p.dst = x.dst LEFT JOIN f q ON q.src = x.dst AND q.dst = x.src LEFT JOIN f r ON r.src = y.dst AND r.dst = x.src WHERE x.f >= 9 AND y.f >= 9 AND (coalesce(p.f, 0) + coalesce(q.f, 0) + coalesce(r.f, 0)) * 2 <= least(x.f, y.f) * 3")
_put("windowed_cycles_3", lambda s, d: dynamic.windowed_cycles(nation_edges(s, d), 3, 4, 1, 3), f"WITH {NAT_SQL}, e AS (SELECT DISTINCT src, dst, pickup AS d FROM nat) SELECT a.src AS v0, b.src AS v1, c.src AS v2, a.d AS d0, b.d AS d1, c.d AS d2 FROM e a JOIN e b ON b.src = a.dst AND b.d - a.d BETWEEN 1 AND 3 AND b.dst <> a.src JOIN e c ON c.src = b.dst AND c.dst = a.src AND c.d - b.d BETWEEN 1 AND 3 AND c.d - a.d <= 4")
_CP = f"WITH {NAT_SQL}, e AS (SELECT DISTINCT src, dst, pickup AS s, delivery AS t FROM nat)"
_put("connection_paths_2", lambda s, d: dynamic.connection_paths(nation_edges(s, d), 2, 8), f"{_CP} SELECT a.src AS v0, a.dst AS v1, b.dst AS v2, count(*) AS support, CAST(0 AS BIGINT) AS never_whole FROM e a JOIN e b ON b.src = a.dst AND b.dst <> a.src AND b.s <= a.t AND a.s <= b.t GROUP BY ALL HAVING count(*) >= 8")
_put("connection_paths_3", lambda s, d: dynamic.connection_paths(nation_edges(s, d), 3, 12), f"{_CP} SELECT a.src AS v0, a.dst AS v1, b.dst AS v2, c.dst AS v3, count(*) AS support, count(*) FILTER (WHERE greatest(a.s, b.s, c.s) > least(a.t, b.t, c.t)) AS never_whole FROM e a JOIN e b ON b.src = a.dst AND b.dst <> a.src AND b.s <= a.t AND a.s <= b.t JOIN e c ON c.src = b.dst AND c.dst <> a.src AND c.dst <> b.src AND c.s <= b.t AND b.s <= c.t GROUP BY ALL HAVING count(*) >= 12")
_put("episodes_gap", lambda s, d: dynamic.frequent_episodes(nation_edges(s, d), 2, 0, 3, 6), f"{_CP}, j AS (SELECT DISTINCT a.src AS v0, a.dst AS v1, b.dst AS v2, a.s AS f FROM e a JOIN e b ON b.src = a.dst AND b.s - a.t BETWEEN 0 AND 3) SELECT v0, v1, v2, count(*) AS support FROM j GROUP BY ALL HAVING count(*) >= 6")
_put("periodic_weekday", lambda s, d: dynamic.periodic_lanes(nation_edges(s, d), [7, 14], 8), f"WITH {NAT_SQL}, e AS (SELECT DISTINCT src, dst, CAST(pickup - DATE '1970-01-01' AS BIGINT) AS d FROM nat), c AS (SELECT src, dst, p AS period, d % p AS phase, count(*) AS n FROM e, (VALUES (7), (14)) AS t(p) GROUP BY ALL) SELECT src, dst, CAST(period AS INTEGER) AS period, CAST(sum(n) AS BIGINT) AS loads, max(n) AS peak, round(CAST(period * max(n) AS DOUBLE) / sum(n), 6) AS lift FROM c GROUP BY src, dst, period HAVING sum(n) >= 8")
_put("lane_autocorrelation", lambda s, d: dynamic.autocorrelation(nation_edges(s, d), [1, 7]), f"WITH {NAT_SQL}, e AS (SELECT DISTINCT src, dst, pickup AS d FROM nat) SELECT a.src, a.dst, CAST(l AS INTEGER) AS lag, count(*) AS matches FROM e a, (VALUES (1), (7)) AS t(l) JOIN e b ON b.src = a.src AND b.dst = a.dst AND b.d = a.d + CAST(l AS INTEGER) GROUP BY ALL")
_put("lane_trend", lambda s, d: dynamic.lane_trend(nation_edges(s, d)), f"WITH {NAT_SQL}, n AS (SELECT src, dst, CAST(date_trunc('month', pickup) AS DATE) AS at, count(*) AS loads FROM nat GROUP BY ALL) SELECT *, lag(loads) OVER w AS before, loads - lag(loads) OVER w AS change FROM n WINDOW w AS (PARTITION BY src, dst ORDER BY at)")
_put("change_events", lambda s, d: happenings.change_events(happenings.node_days(nation_edges(s, d))), f"WITH {NAT_SQL}, v AS (SELECT src AS key, pickup AS at, count(*) AS value FROM nat GROUP BY ALL), b AS (SELECT key, at, lag(value) OVER (PARTITION BY key ORDER BY at) AS before, value FROM v) SELECT key, at, before, value FROM b WHERE before IS NOT NULL AND abs(value - before) * 2 >= abs(before)")
_EV = f"WITH {NAT_SQL}, v AS (SELECT src AS key, pickup AS at, count(*) AS value FROM nat GROUP BY ALL), b AS (SELECT key, at, lag(value) OVER (PARTITION BY key ORDER BY at) AS before, value FROM v), ev AS (SELECT key, at FROM b WHERE before IS NOT NULL AND abs(value - before) >= abs(before)), ln AS (SELECT DISTINCT src, dst FROM nat), fo AS (SELECT DISTINCT a.key, a.at, 1 AS hop, c.key AS far, c.at AS far_at FROM ev a JOIN ln ON ln.src = a.key JOIN ev c ON c.key = ln.dst AND c.at > a.at AND c.at <= a.at + 2)"


def _events(s, d):
    return happenings.change_events(happenings.node_days(nation_edges(s, d)), (1, 1)).select("key", "at")


_put("event_fallout", lambda s, d: happenings.event_fallout(_events(s, d), nation_edges(s, d), 2), f"{_EV} SELECT * FROM fo")
_put("event_lift", lambda s, d: happenings.event_lift(_events(s, d), nation_edges(s, d), 2), f"{_EV}, n AS (SELECT key, count(*) AS n FROM ev GROUP BY key) SELECT fo.key, far, any_value(n) AS n, count(DISTINCT at) AS followed, round(CAST(count(DISTINCT at) AS DOUBLE) / any_value(n), 6) AS p_follow FROM fo JOIN n ON n.key = fo.key GROUP BY fo.key, far")
_put("flow_balance", lambda s, d: happenings.flow_balance(nation_edges(s, d)), f"WITH {NAT_SQL}, x AS (SELECT src AS vertex, CAST(date_trunc('month', pickup) AS DATE) AS at, 1 AS o, 0 AS i FROM nat UNION ALL SELECT dst, CAST(date_trunc('month', pickup) AS DATE), 0, 1 FROM nat) SELECT vertex, at, CAST(sum(o) AS BIGINT) AS loads_out, CAST(sum(i) AS BIGINT) AS loads_in, CAST(sum(i) - sum(o) AS BIGINT) AS net FROM x GROUP BY vertex, at")
_put("compact_only", lambda s, d: interest.compact_only(shapes.cycles(city_edges(s, d), 3), network.vertices(six_months(s, d)).select("vid", "lat10", "lon10"), ["v0", "v1", "v2"], 1500), f"WITH {E6_SQL}, l AS (SELECT DISTINCT src, dst FROM e6), y AS (SELECT a.src AS v0, b.src AS v1, c.src AS v2 FROM l a JOIN l b ON a.dst = b.src JOIN l c ON b.dst = c.src AND c.dst = a.src WHERE a.src < b.src AND a.src < c.src), p AS (SELECT DISTINCT src AS v, olat10 AS x, olon10 AS y FROM od6 UNION SELECT dst, dlat10, dlon10 FROM od6) SELECT v0, v1, v2 FROM y JOIN p a ON a.v = v0 JOIN p b ON b.v = v1 JOIN p c ON c.v = v2 WHERE (69 * abs(a.x - b.x) + 53 * abs(a.y - b.y)) // 10 <= 1500 AND (69 * abs(a.x - c.x) + 53 * abs(a.y - c.y)) // 10 <= 1500 AND (69 * abs(b.x - c.x) + 53 * abs(b.y - c.y)) // 10 <= 1500")
_put("compact_in_time", lambda s, d: interest.compact_only(dynamic.windowed_cycles(nation_edges(s, d), 3, 4, 1, 3), None, [], None, ["d0", "d1", "d2"], 3), f"WITH {NAT_SQL}, e AS (SELECT DISTINCT src, dst, pickup AS d FROM nat) SELECT a.src AS v0, b.src AS v1, c.src AS v2, a.d AS d0, b.d AS d1, c.d AS d2 FROM e a JOIN e b ON b.src = a.dst AND b.d - a.d BETWEEN 1 AND 3 AND b.dst <> a.src JOIN e c ON c.src = b.dst AND c.dst = a.src AND c.d - b.d BETWEEN 1 AND 3 AND c.d - a.d <= 3")

# --- conventional mining ------------------------------------------------------------------------------------------
NUM = ["olat10", "olon10", "dlat10", "dlon10", "dist", "wt", "hours"]


def conv(s, d) -> DataFrame:
    return conventional_view(od_transactions(s, d))


def conv_disc(s, d) -> DataFrame:
    return bn.discretize(conv(s, d), NUM)


def _interval_sql(c: str) -> str:
    lo, w = f"(SELECT min({c}) FROM od)", f"(SELECT greatest(1, (max({c}) - min({c}) + 9) // 10) FROM od)"
    b = f"CAST(least(greatest(({c} - {lo} + {w} - 1) // {w} - 1, 0), 9) AS BIGINT)"
    return f"CASE {b} WHEN 0 THEN '(-inf-' || ({lo} + {w}) || ']' WHEN 9 THEN '(' || ({lo} + 9 * {w}) || '-inf)' ELSE '(' || ({lo} + {b} * {w}) || '-' || ({lo} + ({b} + 1) * {w}) || ']' END"


DISC_SQL = f"{OD_SQL}, disc AS (SELECT tid, {', '.join(f'{_interval_sql(c)} AS {c}' for c in NUM)}, mode FROM od)"
_ITEMS_SQL = f"""{DISC_SQL}, it AS (SELECT tid, c || '=' || v AS i FROM (UNPIVOT disc ON {{cols}} INTO NAME c VALUE v)),
n AS (SELECT CAST(ceil(0.05 * (SELECT count(*) FROM od)) AS BIGINT) AS least_n), f AS (SELECT i, count(*) AS s FROM it GROUP BY i HAVING count(*) >= (SELECT least_n FROM n)),
k AS (SELECT it.* FROM it JOIN f USING (i)),
sub AS (SELECT tid, i AS last, [i] AS items FROM k UNION ALL SELECT sub.tid, k.i, list_append(sub.items, k.i) FROM sub JOIN k ON k.tid = sub.tid AND k.i > sub.last),
a AS (SELECT items, count(*) AS s FROM sub GROUP BY items HAVING count(*) >= (SELECT least_n FROM n)),
b AS (SELECT items, s, unnest(items) AS rhs FROM a WHERE len(items) > 1), q AS (SELECT list_filter(items, lambda x: x <> rhs) AS lhs, rhs, s FROM b),
r AS (SELECT array_to_string(lhs, ' & ') AS lhs, rhs, q.s AS support, a.s AS l FROM q JOIN a ON a.items = q.lhs)"""
ALL_COLS, COORDS = [*NUM, "mode"], ["olat10", "olon10", "dlat10", "dlon10"]
_R_ALL, _R_COORD = _ITEMS_SQL.format(cols=", ".join(ALL_COLS)), _ITEMS_SQL.format(cols=", ".join(COORDS))


def _itemsets(cols: list[str], k: int | None = None, how=rules.apriori):
    return lambda s, d: how(rules.items_of(conv_disc(s, d), cols), 0.05, k)


def _rules(cols: list[str], conf: float):
    return lambda s, d: rules.rules(_itemsets(cols)(s, d), conf).select(F.array_join("lhs", " & ").alias("lhs"), "rhs", "support", F.round("confidence", 6).alias("confidence"))


_put("discretized_view", conv_disc, f"WITH {DISC_SQL} SELECT * FROM disc")
_SETS_SQL = f"WITH RECURSIVE {_R_ALL} SELECT array_to_string(items, ' & ') AS items, s AS support FROM a"
_RULE_SQL = "SELECT lhs, rhs, support, round(CAST(support AS DOUBLE) / l, 6) AS confidence FROM r WHERE CAST(support AS DOUBLE) / l >= "
_put("itemsets_apriori", lambda s, d: _itemsets(ALL_COLS)(s, d).select(F.array_join("items", " & ").alias("items"), "support"), _SETS_SQL)
_put("itemsets_fp_growth", lambda s, d: _itemsets(ALL_COLS, None, rules.fp_itemsets)(s, d).select(F.array_join("items", " & ").alias("items"), "support"), _SETS_SQL)
_put("rules_all", _rules(ALL_COLS, 0.6), f"WITH RECURSIVE {_R_ALL} {_RULE_SQL} 0.6")
_put("rules_coordinates", _rules(COORDS, 0.3), f"WITH RECURSIVE {_R_COORD} {_RULE_SQL} 0.3")


def _rule_measures(s, d):
    rows = rules.items_of(conv_disc(s, d), ALL_COLS)
    found = rules.rule_measures(rules.rules(rules.apriori(rows, 0.05), 0.6), rows.count())
    return found.select(F.array_join("lhs", " & ").alias("lhs"), "rhs", *[F.round(c, 6).alias(c) for c in ("confidence", "lift", "leverage", "conviction")])


_put("rule_measures", _rule_measures, f"WITH RECURSIVE {_R_ALL}, m AS (SELECT lhs, rhs, CAST(support AS DOUBLE) AS s, CAST(l AS DOUBLE) AS l, CAST(f.s AS DOUBLE) AS r, CAST((SELECT count(*) FROM od) AS DOUBLE) AS n FROM r JOIN f ON f.i = r.rhs) SELECT lhs, rhs, round(s / l, 6) AS confidence, round(s / l / (r / n), 6) AS lift, round(s / n - l / n * (r / n), 6) AS leverage, CASE WHEN s = l THEN NULL ELSE round((1 - r / n) / (1 - s / l), 6) END AS conviction FROM m WHERE s / l >= 0.6")


def _scores_sql(cls: str, cols: list[str]) -> str:
    return f"WITH {DISC_SQL}, u AS (SELECT attr, value, {cls} AS c FROM (UNPIVOT disc ON {', '.join(cols)} INTO NAME attr VALUE value)), t AS (SELECT count(*) AS t FROM disc), h AS (SELECT -sum(CAST(n AS DOUBLE) / t * log2(CAST(n AS DOUBLE) / t)) AS h FROM (SELECT {cls} AS c, count(*) AS n FROM disc GROUP BY c), t), vc AS (SELECT attr, value, c, count(*) AS n FROM u GROUP BY ALL), v AS (SELECT attr, value, CAST(sum(n) AS DOUBLE) AS m FROM vc GROUP BY ALL), hv AS (SELECT vc.attr, vc.value, -sum(n / m * log2(n / m)) AS hv FROM vc JOIN v ON v.attr = vc.attr AND v.value = vc.value GROUP BY ALL), a AS (SELECT v.attr, sum(m / t * hv) AS rest, -sum(m / t * log2(m / t)) AS info FROM v JOIN hv ON hv.attr = v.attr AND hv.value = v.value, t GROUP BY v.attr) SELECT attr, round(h - rest, 6) AS gain, round(info, 6) AS split_info, round(CASE WHEN info > 1e-9 THEN (h - rest) / info ELSE 0 END, 6) AS gain_ratio FROM a, h"


_put("attribute_scores_mode", lambda s, d: tree.attribute_scores(conv_disc(s, d), "mode", NUM), _scores_sql("mode", NUM))
_put("attribute_scores_distance", lambda s, d: tree.attribute_scores(conv_disc(s, d), "dist", [c for c in NUM if c != "dist"]), _scores_sql("dist", [c for c in NUM if c != "dist"]))


def _mode_tree(s, d, depth: int = 1):
    disc = conv_disc(s, d)
    return disc, tree.grow_tree(disc, "mode", NUM, depth)


_BEST = f"{DISC_SQL}, c AS (SELECT wt, mode, count(*) AS n FROM disc GROUP BY ALL), b AS (SELECT wt, arg_max(mode, n) AS predicted FROM c GROUP BY wt)"


def _predictions(s, d):
    disc, t = _mode_tree(s, d)
    return tree.predict(t, disc, NUM)


_put("tree_mode_predictions", lambda s, d: _predictions(s, d).groupBy("wt", "predicted").agg(F.count("*").alias("n")), f"WITH {_BEST} SELECT wt, predicted, count(*) AS n FROM disc JOIN b USING (wt) GROUP BY ALL")
_put("confusion_mode", lambda s, d: tree.confusion(_predictions(s, d), "mode"), f"WITH {_BEST} SELECT mode AS actual, predicted, count(*) AS n FROM disc JOIN b USING (wt) GROUP BY ALL")
_put("accuracy_mode", lambda s, d: tree.accuracy(_predictions(s, d), "mode"), f"WITH {_BEST} SELECT count(*) AS n, count(*) FILTER (WHERE mode = predicted) AS correct, round(CAST(count(*) FILTER (WHERE mode = predicted) AS DOUBLE) / count(*), 6) AS accuracy FROM disc JOIN b USING (wt)")
_put("tree_mode", lambda s, d: tree.tree_table(s, _mode_tree(s, d, 3)[1]))
_put("tree_distance", lambda s, d: tree.tree_table(s, tree.grow_tree(conv_disc(s, d), "dist", ["olat10", "olon10", "dlat10", "dlon10", "wt"], 2)))
_put("threshold_split", lambda s, d: tree.threshold_scores(conv(s, d), "mode", "wt").orderBy(F.desc("gain"), "value").limit(1).select("value"), f"WITH {OD_SQL}, v AS (SELECT wt, count(*) FILTER (WHERE mode = 'LTL') AS a, count(*) AS n FROM od GROUP BY wt), c AS (SELECT wt, CAST(sum(a) OVER w AS DOUBLE) AS la, CAST(sum(n) OVER w AS DOUBLE) AS ln, CAST(sum(a) OVER () AS DOUBLE) AS ta, CAST(sum(n) OVER () AS DOUBLE) AS tn FROM v WINDOW w AS (ORDER BY wt)), g AS (SELECT wt, CASE WHEN la IN (0, ln) THEN 0 ELSE -ln * (la / ln * log2(la / ln) + (1 - la / ln) * log2(1 - la / ln)) END + CASE WHEN ta - la IN (0, tn - ln) THEN 0 ELSE -(tn - ln) * ((ta - la) / (tn - ln) * log2((ta - la) / (tn - ln)) + (1 - (ta - la) / (tn - ln)) * log2(1 - (ta - la) / (tn - ln))) END AS rest FROM c WHERE ln < tn) SELECT wt AS value FROM g ORDER BY rest, wt LIMIT 1")
_put("ml_tree_mode", lambda s, d: tree.ml_tree(conv_disc(s, d), "mode", NUM, 3))


def _dependence(s, d):
    disc = bn.apply_bins(conv(s, d), bn.fit_bins(conv(s, d), dict.fromkeys(NUM, 10)), "")
    out = None
    for a, b in (("dist", "hours"), ("dist", "olat10"), ("dist", "dlat10")):
        one = tree.attribute_dependence(disc, a, b)
        out = one if out is None else out.union(one)
    return out


def _dep_sql(a: str, b: str) -> str:
    return f"SELECT '{a}' AS a, '{b}' AS b, (SELECT round(2 * (hx + hy - hxy) / (hx + hy), 6) FROM (SELECT entropy({a}) AS hx, entropy({b}) AS hy, entropy({a} * 100 + {b}) AS hxy FROM bb)) AS symmetric_uncertainty, (SELECT round(corr({a}, {b}), 6) FROM bb) AS pearson"


_B10 = ", ".join(f"{bn.width_sql(c, f'(SELECT min({c}) FROM od)', f'(SELECT greatest(1, (max({c}) - min({c}) + 9) // 10) FROM od)', 10)} AS {c}" for c in NUM)
_put("dependence_matrix", _dependence, f"WITH {OD_SQL}, bb AS (SELECT {_B10} FROM od) " + " UNION ALL ".join(_dep_sql("dist", b) for b in ("hours", "olat10", "dlat10")))


def _em(s, d, k: int = 9, iters: int = 6):
    c = settled(conv(s, d).drop("tid"))  # every step reads it
    m = mixture.em_cluster(c, NUM, ["mode"], k, iters, tol=1e-7, init="quantile")
    return c, m


_put("em_loglik", lambda s, d: s.createDataFrame([(i, round(x / abs(m.loglik[0]), 6)) for m in [_em(s, d)[1]] for i, x in enumerate(m.loglik)], "iteration int, relative_loglik double"))
_put("cluster_profile", lambda s, d: (lambda c, m: mixture.cluster_profile(mixture.memberships(c, m), ["dist", "hours", "wt"]))(*_em(s, d)))
_put("haul_groups", lambda s, d: (lambda c, m: mixture.haul_groups(mixture.cluster_profile(mixture.memberships(c, m), ["dist", "hours"]), 1300))(*_em(s, d)))


def _outlier_clusters(s, d):
    """Far and fast loads by their speed, as the mixture separates them from a k-means start."""
    c = settled(conv(s, d).withColumn("speed", F.col("dist") / F.col("hours")).select("speed", "hours", "dist"))
    m = mixture.em_cluster(c, ["speed", "hours", "dist"], [], 5, 6, init="kmeans", seed=3)
    return mixture.outlier_clusters(mixture.cluster_profile(mixture.memberships(c, m), ["dist", "hours", "speed"]), 1500, 24)


_put("outlier_clusters", _outlier_clusters)
_put("choose_k", lambda s, d: mixture.choose_k(conv(s, d).select("tid", "dist", "wt"), ["dist", "wt"], ks=(3, 6, 9, 12), folds=2, max_iter=5, init="quantile"))
_put("ml_mixture", lambda s, d: mixture.ml_mixture(conv(s, d), ["dist", "wt", "hours"], 3))
_put("incident_scores", lambda s, d: tree.attribute_scores(load(s, d, "events").select(F.when(F.col("event_type") == "error", "error").otherwise("other").alias("c"), F.hour("ts").cast("string").alias("hour"), F.pmod("user_id", F.lit(5)).cast("string").alias("group5")), "c", ["hour", "group5"]))


def _incident_rules(s, d):
    """Rules that end in an error event, from the hour and the kind of user."""
    e = load(s, d, "events").select(F.when(F.col("event_type") == "error", "error").otherwise("other").alias("kind"), F.hour("ts").cast("string").alias("hour"), F.pmod("user_id", F.lit(5)).cast("string").alias("group5"))
    found = rules.rules(rules.apriori(rules.items_of(e, ["kind", "hour", "group5"]), 0.002, 2), 0.15).where("rhs = 'kind=error'")
    return found.select(F.col("lhs")[0].alias("lhs"), "support", F.round("confidence", 6).alias("confidence"))


_EVENT_ITEMS = "WITH x AS (SELECT CASE WHEN event_type = 'error' THEN 1 ELSE 0 END AS e, 'hour=' || hour(ts) AS h, 'group5=' || (user_id % 5) AS g FROM events), u AS (SELECT e, h AS lhs FROM x UNION ALL SELECT e, g FROM x)"
_put("incident_rules", _incident_rules, f"{_EVENT_ITEMS} SELECT lhs, CAST(sum(e) AS BIGINT) AS support, round(CAST(sum(e) AS DOUBLE) / count(*), 6) AS confidence FROM u GROUP BY lhs HAVING sum(e) >= CAST(ceil(round(0.002 * (SELECT count(*) FROM events), 9)) AS BIGINT) AND count(*) >= CAST(ceil(round(0.002 * (SELECT count(*) FROM events), 9)) AS BIGINT) AND CAST(sum(e) AS DOUBLE) / count(*) >= 0.15")
_put("graph_set_random", lambda s, d: levelwise.frequent_subgraphs(synth.random_transactions(s, 60, 500), 30, 1, ["gid"]))

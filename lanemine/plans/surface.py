"""Registered queries of the operators around the methods: scans, joins, aggregates, windows, sets, functions, UDFs."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lanemine.operators.canon import raw_code
from lanemine.plans.methods import E6_SQL, NAT_SQL, city_edges, nation_edges, simple
from lanemine.sources.od import OD6_SQL, OD_SQL, od_transactions, six_months
from lanemine.sources.tables import TABLES, load, settled

Q: dict = {}


def _put(name: str, fn, sql: str | None = None) -> None:
    Q[name] = (fn, sql and re.sub(r"\bat\b", '"at"', sql))


od, od6 = od_transactions, six_months
_OD, _OD6 = f"WITH {OD_SQL}", f"WITH {OD6_SQL}"

# --- scans and sinks ----------------------------------------------------------------------------------------------
_KEYS = {"region": "r_regionkey", "nation": "n_nationkey", "customer": "c_custkey", "supplier": "s_suppkey", "part": "p_partkey", "orders": "o_orderkey", "lineitem": "l_orderkey", "events": "event_id", "documents": "doc_id", "embeddings": "vec_id", "pages": "page_id", "benchmark": "item_id", "labels": "doc_id", "conversations": "conv_id"}
for _t in TABLES:
    _k = _KEYS[_t]
    _put(f"scan_{_t}", (lambda t, k: lambda s, d: load(s, d, t).agg(F.count("*").alias("row_count"), F.min(k).cast("long").alias("low"), F.max(k).cast("long").alias("high")))(_t, _k), f"SELECT count(*) AS row_count, CAST(min({_k}) AS BIGINT) AS low, CAST(max({_k}) AS BIGINT) AS high FROM {_t}")
_put("scan_pruned_pushed", lambda s, d: load(s, d, "lineitem").where(F.col("l_quantity") > 49).groupBy("l_returnflag").agg(F.count("*").alias("n")), "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_quantity > 49 GROUP BY l_returnflag")
_LANES = f"{_OD6} SELECT onation, dnation, mode, count(*) AS loads FROM od6 GROUP BY ALL"


def _lane_loads(s, d) -> DataFrame:
    return od6(s, d).groupBy("onation", "dnation", "mode").agg(F.count("*").alias("loads"))


def _roundtrip(fmt: str, partition: str | None = None):
    def run(s, d):
        from lanemine.sources.tables import shared_dir

        df, path = _lane_loads(s, d), shared_dir(s, f"roundtrip-{fmt}")
        w = df.write.format(fmt)
        (w.partitionBy(partition) if partition else w).save(path)
        return s.read.schema(df.schema).format(fmt).load(path).select(*df.columns)

    return run


_put("roundtrip_parquet_partitioned", _roundtrip("parquet", "mode"), _LANES)
for _f in ("csv", "json", "orc"):
    _put(f"roundtrip_{_f}", _roundtrip(_f), _LANES)


def _graph_text(s, d):
    from lanemine.sources import graph_text
    from lanemine.sources.tables import shared_dir

    e = nation_edges(s, d).select("src", "dst", "elabel").distinct().withColumn("gid", F.col("src") % 5)
    path = shared_dir(s, "graph-text")
    graph_text.write_transactions(e, path)
    return graph_text.read_transactions(s, path)




def _edge_list(s, d):
    from lanemine.sources import graph_text
    from lanemine.sources.tables import shared_dir

    path = shared_dir(s, "edge-list")
    graph_text.write_edge_list(nation_edges(s, d).select("src", "dst", "elabel").distinct(), path)
    return graph_text.read_edge_list(s, path)


_put("edge_list_roundtrip", _edge_list, f"WITH {NAT_SQL} SELECT src, dst, elabel FROM dn")


def _bucketed(s, d):
    """Two bucketed copies of the lanes joined on their vertex: no shuffle of either side."""
    from lanemine.sources.tables import write_bucketed

    e = nation_edges(s, d).select("src", "dst").distinct()
    write_bucketed(e, "lm_lanes_by_src", 8, "src")
    write_bucketed(e, "lm_lanes_by_dst", 8, "dst")
    a, b = s.table("lm_lanes_by_dst").select(F.col("src").alias("a"), F.col("dst").alias("v")), s.table("lm_lanes_by_src").select(F.col("src").alias("v"), F.col("dst").alias("c"))
    return a.join(b, "v").where("a <> c").groupBy("v").agg(F.count("*").alias("paths"))


_put("sink_bucketed_join", _bucketed, f"WITH {NAT_SQL}, l AS (SELECT DISTINCT src, dst FROM nat) SELECT x.dst AS v, count(*) AS paths FROM l x JOIN l y ON x.dst = y.src WHERE x.src <> y.dst GROUP BY x.dst")


def _sink_daily(s, d):
    """Daily graphs in folders by day; a period reads only its own."""
    from lanemine.operators import temporal
    from lanemine.sources.tables import shared_dir, write_daily

    path = shared_dir(s, "daily")
    write_daily(temporal.day_graphs(nation_edges(s, d)), path)
    return s.read.parquet(path).where("day between date'1998-02-01' and date'1998-02-07'").groupBy("day").agg(F.count("*").alias("edges"))


_put("sink_daily_partitioned", _sink_daily, f"WITH {NAT_SQL}, e AS (SELECT DISTINCT CAST(unnest(generate_series(CAST(pickup AS TIMESTAMP), CAST(delivery AS TIMESTAMP), INTERVAL 1 DAY)) AS DATE) AS day, src, dst, elabel FROM nat) SELECT day, count(*) AS edges FROM e WHERE day BETWEEN DATE '1998-02-01' AND DATE '1998-02-07' GROUP BY day")
_put("graph_text_roundtrip", _graph_text, f"WITH {NAT_SQL} SELECT src % 5 AS gid, src, dst, elabel FROM dn")

# --- projections and filters --------------------------------------------------------------------------------------
_put("project_lane_keys", lambda s, d: od6(s, d).select("tid", F.concat_ws(">", "src", "dst").alias("lane"), (F.col("wt") / 20).cast("long").alias("units")), f"{_OD6} SELECT tid, src || '>' || dst AS lane, wt // 20 AS units FROM od6")
_put("filter_between_day", lambda s, d: od(s, d).where("pickup between date'1998-02-01' and date'1998-02-10' and wt >= 1000").select("tid", "pickup", "wt"), f"{_OD} SELECT tid, pickup, wt FROM od WHERE pickup BETWEEN DATE '1998-02-01' AND DATE '1998-02-10' AND wt >= 1000")
_put("filter_in_like", lambda s, d: load(s, d, "part").where(F.col("p_size").isin(1, 5, 9) & F.col("p_brand").like("Brand#1%")).select("p_partkey", "p_brand", "p_size"), "SELECT p_partkey, p_brand, p_size FROM part WHERE p_size IN (1, 5, 9) AND p_brand LIKE 'Brand#1%'")
_put("filter_nulls", lambda s, d: load(s, d, "documents").join(load(s, d, "labels"), "doc_id", "left").where("quality is null").agg(F.count("*").alias("unlabelled")), "SELECT count(*) AS unlabelled FROM documents LEFT JOIN labels USING (doc_id) WHERE quality IS NULL")
_put("filter_exists", lambda s, d: load(s, d, "customer").join(load(s, d, "orders").where("o_totalprice > 100000").select("o_custkey"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").agg(F.count("*").alias("n")), "SELECT count(*) AS n FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 100000)")
_put("unpivot_features", lambda s, d: od6(s, d).unpivot(["tid"], ["dist", "wt", "hours"], "attr", "value").groupBy("attr").agg(F.sum("value").alias("total")), f"{_OD6} SELECT attr, CAST(sum(value) AS BIGINT) AS total FROM (UNPIVOT (SELECT tid, dist, wt, hours FROM od6) ON dist, wt, hours INTO NAME attr VALUE value) GROUP BY attr")


def _region(s, d) -> DataFrame:
    n = load(s, d, "nation").join(load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select(F.col("n_nationkey").alias("onation"), "r_name", "n_name")
    return od6(s, d).join(F.broadcast(n), "onation")  # 25 rows


_REG = f"{_OD6}, g AS (SELECT od6.*, r_name, n_name FROM od6 JOIN nation ON n_nationkey = onation JOIN region ON n_regionkey = r_regionkey)"
_put("pivot_mode_by_region", lambda s, d: _region(s, d).groupBy("r_name").pivot("mode", ["LTL", "TL"]).agg(F.count("tid")), f"{_REG} SELECT r_name, nullif(count(*) FILTER (WHERE mode = 'LTL'), 0) AS LTL, nullif(count(*) FILTER (WHERE mode = 'TL'), 0) AS TL FROM g GROUP BY r_name")

# --- joins --------------------------------------------------------------------------------------------------------
_put("join_inner_bcast_nation", lambda s, d: _region(s, d).groupBy("n_name").agg(F.count("*").alias("loads")), f"{_REG} SELECT n_name, count(*) AS loads FROM g GROUP BY n_name")
_put("join_smj_orders", lambda s, d: load(s, d, "lineitem").hint("merge").join(load(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n")), "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
_put("join_shuffle_hash", lambda s, d: load(s, d, "lineitem").join(load(s, d, "supplier").hint("shuffle_hash"), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_nationkey").agg(F.count("*").alias("n")), "SELECT s_nationkey, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1")
_put("join_left_customers_without_loads", lambda s, d: load(s, d, "customer").join(load(s, d, "orders"), F.col("c_custkey") == F.col("o_custkey"), "left").where("o_orderkey is null").select("c_custkey"), "SELECT c_custkey FROM customer LEFT JOIN orders ON c_custkey = o_custkey WHERE o_orderkey IS NULL")
_put("join_right", lambda s, d: load(s, d, "orders").where("o_totalprice > 400000").join(load(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey"), "right").groupBy("c_mktsegment").agg(F.count("o_orderkey").alias("n")), "SELECT c_mktsegment, count(o_orderkey) AS n FROM (SELECT * FROM orders WHERE o_totalprice > 400000) RIGHT JOIN customer ON o_custkey = c_custkey GROUP BY 1")
_put("join_full_flow", lambda s, d: (lambda e: e.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("loads_out")).join(e.groupBy(F.col("dst").alias("v")).agg(F.count("*").alias("loads_in")), "v", "full"))(od6(s, d)), f"{_OD6}, o AS (SELECT src AS v, count(*) AS loads_out FROM od6 GROUP BY src), i AS (SELECT dst AS v, count(*) AS loads_in FROM od6 GROUP BY dst) SELECT coalesce(o.v, i.v) AS v, loads_out, loads_in FROM o FULL JOIN i ON o.v = i.v")
_put("join_semi_active", lambda s, d: load(s, d, "supplier").join(load(s, d, "lineitem").where("l_quantity = 50"), F.col("s_suppkey") == F.col("l_suppkey"), "left_semi").select("s_suppkey"), "SELECT s_suppkey FROM supplier WHERE s_suppkey IN (SELECT l_suppkey FROM lineitem WHERE l_quantity = 50)")
_put("join_anti_idle", lambda s, d: load(s, d, "part").join(load(s, d, "lineitem").where("l_quantity >= 40"), F.col("p_partkey") == F.col("l_partkey"), "left_anti").select("p_partkey"), "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity >= 40)")
_put("join_cross_nations", lambda s, d: (lambda n: n.select(F.col("n_nationkey").alias("a")).crossJoin(n.select(F.col("n_nationkey").alias("b"))).where("a < b"))(load(s, d, "nation")), "SELECT x.n_nationkey AS a, y.n_nationkey AS b FROM nation x CROSS JOIN nation y WHERE x.n_nationkey < y.n_nationkey")
_put("join_theta_weight", lambda s, d: (lambda e: e.alias("x").join(e.alias("y"), (F.col("x.onation") == F.col("y.onation")) & (F.col("x.dnation") == F.col("y.dnation")) & (F.col("x.wt") > F.col("y.wt"))).agg(F.count("*").alias("pairs")))(od6(s, d).select("onation", "dnation", "wt")), f"{_OD6} SELECT count(*) AS pairs FROM od6 x JOIN od6 y ON x.onation = y.onation AND x.dnation = y.dnation AND x.wt > y.wt")


def _range_join(s, d):
    """Loads of a lane picked up one to three days after another: a range join made an equi-join by day buckets."""
    e = nation_edges(s, d).select("src", "dst", F.unix_date("pickup").alias("p"))
    a = e.withColumn("b", F.explode(F.sequence(F.floor((F.col("p") + 1) / 4), F.floor((F.col("p") + 3) / 4))))
    n = e.select("src", "dst", F.col("p").alias("q"), F.floor(F.col("p") / 4).alias("b"))
    return a.join(n, ["src", "dst", "b"]).where("q - p between 1 and 3").agg(F.count("*").alias("pairs"))


_put("join_range_day", _range_join, f"WITH {NAT_SQL} SELECT count(*) AS pairs FROM nat a JOIN nat b ON a.src = b.src AND a.dst = b.dst AND b.pickup - a.pickup BETWEEN 1 AND 3")


def _interval_join(s, d):
    """Pairs of loads of a lane active on a common day, met under the first such day."""
    e = nation_edges(s, d).select("eid", "src", "dst", "pickup", "delivery", F.explode(F.sequence("pickup", "delivery")).alias("day"))
    b = e.select(F.col("eid").alias("eid2"), "src", "dst", F.col("pickup").alias("p2"), "day")
    return e.join(b, ["src", "dst", "day"]).where((F.col("eid") < F.col("eid2")) & (F.col("day") == F.greatest("pickup", "p2"))).agg(F.count("*").alias("pairs"))


_put("join_interval_active", _interval_join, f"WITH {OD6_SQL}, e AS (SELECT * FROM od6 WHERE onation <> dnation) SELECT count(*) AS pairs FROM e a JOIN e b ON a.onation = b.onation AND a.dnation = b.dnation AND a.tid < b.tid AND a.pickup <= b.delivery AND b.pickup <= a.delivery")


def _asof(s, d):
    """For each event error the last purchase of the user before it: union and a window, so one shuffle and no range join."""
    e = load(s, d, "events").where("event_type in ('error', 'purchase')").select("user_id", "ts", "event_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type").desc(), "event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("ts")), True).over(w)
    return e.withColumn("last_ts", last).where("event_type = 'error'").groupBy("user_id").agg(F.count("*").alias("errors"), F.count("last_ts").alias("with_purchase"))


_put("join_asof_previous", _asof, "WITH e AS (SELECT * FROM events WHERE event_type = 'error'), j AS (SELECT e.user_id, e.event_id, (SELECT max(p.ts) FROM events p WHERE p.event_type = 'purchase' AND p.user_id = e.user_id AND p.ts <= e.ts) AS last_ts FROM e) SELECT user_id, count(*) AS errors, count(last_ts) AS with_purchase FROM j GROUP BY user_id")


def _previous_load(s, d):
    e = nation_edges(s, d).select("src", "dst", "pickup").distinct()
    return e.withColumn("previous", F.lag("pickup").over(Window.partitionBy("src", "dst").orderBy("pickup")))


_put("join_asof_previous_load", _previous_load, f"WITH {NAT_SQL}, e AS (SELECT DISTINCT src, dst, pickup FROM nat) SELECT a.src, a.dst, a.pickup, (SELECT max(b.pickup) FROM e b WHERE b.src = a.src AND b.dst = a.dst AND b.pickup < a.pickup) AS previous FROM e a")


def _salted(s, d, salts: int = 8):
    """Two-leg counts through hubs: the many side of a hub is dealt over salts, the other copied to each."""
    e = city_edges(s, d).select("src", "dst").distinct()
    left = e.select(F.col("dst").alias("v"), F.col("src").alias("a")).withColumn("salt", F.pmod(F.xxhash64("a"), F.lit(salts)))
    right = e.select(F.col("src").alias("v"), F.col("dst").alias("c")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return left.join(right, ["v", "salt"]).where("a <> c").groupBy("v").agg(F.count("*").alias("paths"))


_put("join_salted_hub", _salted, f"WITH {E6_SQL}, l AS (SELECT DISTINCT src, dst FROM e6) SELECT x.dst AS v, count(*) AS paths FROM l x JOIN l y ON x.dst = y.src WHERE x.src <> y.dst GROUP BY x.dst")


def _lateral(s, d):
    od6(s, d).groupBy("onation", "dnation").agg(F.count("*").alias("loads")).createOrReplaceTempView("lm_lanes")
    load(s, d, "nation").createOrReplaceTempView("lm_nation")
    return s.sql("SELECT n_nationkey, t.dnation, t.loads FROM lm_nation, LATERAL (SELECT dnation, loads FROM lm_lanes WHERE onation = n_nationkey ORDER BY loads DESC, dnation LIMIT 2) t")


_put("join_lateral_top", _lateral, f"{_OD6}, l AS (SELECT onation, dnation, count(*) AS loads FROM od6 GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY onation ORDER BY loads DESC, dnation) AS k FROM l) SELECT CAST(onation AS INTEGER) AS n_nationkey, dnation, loads FROM r WHERE k <= 2")

# --- aggregates ---------------------------------------------------------------------------------------------------
_put("agg_basic", lambda s, d: od(s, d).groupBy("mode").agg(F.count("*").alias("n"), F.sum("wt").alias("total"), F.min("wt").alias("low"), F.max("wt").alias("high"), F.round(F.sum("wt") / F.count("*"), 6).alias("mean")), f"{_OD} SELECT mode, count(*) AS n, CAST(sum(wt) AS BIGINT) AS total, min(wt) AS low, max(wt) AS high, round(CAST(sum(wt) AS DOUBLE) / count(*), 6) AS mean FROM od GROUP BY mode")
_put("agg_stats", lambda s, d: od(s, d).groupBy("mode").agg(*[F.round(f, 3).alias(n) for n, f in (("sd", F.stddev_samp("dist")), ("var", F.var_pop("hours")), ("r", F.corr("dist", "hours")), ("cov", F.covar_pop("hours", "dist")))]), f"{_OD} SELECT mode, round(stddev_samp(dist), 3) AS sd, round(var_pop(hours), 3) AS var, round(corr(dist, hours), 3) AS r, round(covar_pop(hours, dist), 3) AS cov FROM od GROUP BY mode")
_put("agg_distinct_multi", lambda s, d: od(s, d).groupBy("mode").agg(F.count_distinct("src").alias("origins"), F.count_distinct("dst").alias("destinations"), F.count_distinct("src", "dst").alias("lanes")), f"{_OD} SELECT mode, count(DISTINCT src) AS origins, count(DISTINCT dst) AS destinations, count(DISTINCT (src, dst)) AS lanes FROM od GROUP BY mode")
_put("agg_approx_distinct", lambda s, d: od(s, d).agg(F.approx_count_distinct("dst", 0.02).alias("destinations")))
_put("agg_percentiles", lambda s, d: od(s, d).groupBy("mode").agg(F.round(F.percentile("wt", 0.5), 6).alias("median_wt"), F.round(F.percentile("dist", 0.9), 6).alias("p90_dist")), f"{_OD} SELECT mode, round(quantile_cont(wt, 0.5), 6) AS median_wt, round(quantile_cont(dist, 0.9), 6) AS p90_dist FROM od GROUP BY mode")
_put("agg_mode_maxby", lambda s, d: od(s, d).groupBy("onation").agg(F.max_by("tid", F.struct("wt", "tid")).alias("heaviest"), F.count_if(F.col("hours") > 40).alias("long_hauls"), F.bool_or(F.col("dist") > 3500).alias("far"), F.bool_and(F.col("wt") > 0).alias("positive")), f"{_OD} SELECT onation, arg_max(tid, (wt, tid)) AS heaviest, count(*) FILTER (WHERE hours > 40) AS long_hauls, bool_or(dist > 3500) AS far, bool_and(wt > 0) AS positive FROM od GROUP BY onation")
_put("agg_collect_sorted", lambda s, d: load(s, d, "nation").groupBy("n_regionkey").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("names"), F.size(F.collect_set("n_name")).alias("k")), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names, CAST(count(DISTINCT n_name) AS INTEGER) AS k FROM nation GROUP BY n_regionkey")
_put("agg_having", lambda s, d: od(s, d).groupBy("src").agg(F.count("*").alias("loads")).where("loads >= 600"), f"{_OD} SELECT src, count(*) AS loads FROM od GROUP BY src HAVING count(*) >= 600")
def _month():
    return F.to_date(F.date_trunc("month", F.col("pickup").cast("timestamp")))


_M = "CAST(date_trunc('month', pickup) AS DATE)"
_put("agg_rollup_region_month", lambda s, d: _region(s, d).withColumn("m", _month()).rollup("r_name", "m").agg(F.count("*").alias("loads")), f"{_REG} SELECT r_name, m, count(*) AS loads FROM (SELECT *, {_M} AS m FROM g) GROUP BY ROLLUP (r_name, m)")
_put("agg_cube_mode_region", lambda s, d: _region(s, d).cube("mode", "r_name").agg(F.count("*").alias("loads"), F.grouping_id().cast("int").alias("g")), f"{_REG} SELECT mode, r_name, count(*) AS loads, CAST(grouping_id(mode, r_name) AS INTEGER) AS g FROM g GROUP BY CUBE (mode, r_name)")


def _grouping_sets(s, d):
    _region(s, d).createOrReplaceTempView("lm_region_loads")
    return s.sql("SELECT r_name, mode, count(*) AS loads FROM lm_region_loads GROUP BY GROUPING SETS ((r_name), (mode), ())")


_put("agg_grouping_sets", _grouping_sets, f"{_REG} SELECT r_name, mode, count(*) AS loads FROM g GROUP BY GROUPING SETS ((r_name), (mode), ())")

# --- windows ------------------------------------------------------------------------------------------------------
_LANE_LOADS = f"{_OD6}, l AS (SELECT onation, dnation, count(*) AS loads FROM od6 GROUP BY ALL)"


def _lanes(s, d) -> DataFrame:
    return od6(s, d).groupBy("onation", "dnation").agg(F.count("*").alias("loads"))


def _w(*more: str):
    """Lanes of an origin by loads; made when asked for, as columns need a session."""
    return Window.partitionBy("onation").orderBy(F.desc("loads"), *more)


_WS = "WINDOW w AS (PARTITION BY onation ORDER BY loads DESC, dnation)"
_put("win_row_number", lambda s, d: _lanes(s, d).withColumn("k", F.row_number().over(_w("dnation"))).where("k <= 3"), f"{_LANE_LOADS}, r AS (SELECT *, CAST(row_number() OVER w AS INTEGER) AS k FROM l {_WS}) SELECT * FROM r WHERE k <= 3")
_put("win_rank_dense", lambda s, d: _lanes(s, d).select("*", F.rank().over(_w()).alias("r"), F.dense_rank().over(_w()).alias("dr")), f"{_LANE_LOADS} SELECT *, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr FROM l WINDOW w AS (PARTITION BY onation ORDER BY loads DESC)")
_put("win_percent_cume", lambda s, d: _lanes(s, d).select("*", F.round(F.percent_rank().over(_w()), 6).alias("p"), F.round(F.cume_dist().over(_w()), 6).alias("c")), f"{_LANE_LOADS} SELECT *, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c FROM l WINDOW w AS (PARTITION BY onation ORDER BY loads DESC)")
_put("win_ntile", lambda s, d: _lanes(s, d).withColumn("q", F.ntile(4).over(_w("dnation"))), f"{_LANE_LOADS} SELECT *, CAST(ntile(4) OVER w AS INTEGER) AS q FROM l {_WS}")
_DAYS = f"WITH {NAT_SQL}, y AS (SELECT src, pickup AS day, count(*) AS loads FROM nat GROUP BY ALL)"


def _node_days(s, d) -> DataFrame:
    return nation_edges(s, d).groupBy("src", F.col("pickup").alias("day")).agg(F.count("*").alias("loads"))


_WDS = "WINDOW w AS (PARTITION BY src ORDER BY day)"


def _days():
    return Window.partitionBy("src").orderBy("day")


def _all_days():
    return _days().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


_put("win_lag_gap_days", lambda s, d: _node_days(s, d).withColumn("gap", F.datediff("day", F.lag("day").over(_days()))).withColumn("next", F.lead("day").over(_days())), f"{_DAYS} SELECT *, CAST(day - lag(day) OVER w AS INTEGER) AS gap, lead(day) OVER w AS next FROM y {_WDS}")
_put("win_first_last_nth", lambda s, d: _node_days(s, d).select("src", "day", F.first("loads").over(_all_days()).alias("a"), F.last("loads").over(_all_days()).alias("b"), F.nth_value("loads", 2).over(_all_days()).alias("c")), f"{_DAYS} SELECT src, day, first_value(loads) OVER w AS a, last_value(loads) OVER w AS b, nth_value(loads, 2) OVER w AS c FROM y WINDOW w AS (PARTITION BY src ORDER BY day ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)")
_put("win_rows_moving", lambda s, d: _node_days(s, d).withColumn("m", F.sum("loads").over(_days().rowsBetween(-2, 0))), f"{_DAYS} SELECT *, CAST(sum(loads) OVER (PARTITION BY src ORDER BY day ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS m FROM y")
_put("win_range_7_days", lambda s, d: _node_days(s, d).withColumn("m", F.sum("loads").over(Window.partitionBy("src").orderBy(F.unix_date("day")).rangeBetween(-6, 0))), f"{_DAYS} SELECT *, CAST(sum(loads) OVER (PARTITION BY src ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS m FROM y")
_put("win_running_total", lambda s, d: _node_days(s, d).withColumn("t", F.sum("loads").over(_days())), f"{_DAYS} SELECT *, CAST(sum(loads) OVER w AS BIGINT) AS t FROM y {_WDS}")

# --- order, sets, sampling ----------------------------------------------------------------------------------------
_put("sort_lanes", lambda s, d: _lanes(s, d).orderBy(F.desc("loads"), "onation", "dnation"), f"{_LANE_LOADS} SELECT * FROM l ORDER BY loads DESC, onation, dnation")
_put("limit_offset", lambda s, d: _lanes(s, d).orderBy(F.desc("loads"), "onation", "dnation").offset(5).limit(10), f"{_LANE_LOADS} SELECT * FROM l ORDER BY loads DESC, onation, dnation LIMIT 10 OFFSET 5")
_put("topk_lanes", lambda s, d: od(s, d).groupBy("src", "dst").agg(F.count("*").alias("loads")).orderBy(F.desc("loads"), "src", "dst").limit(20), f"{_OD} SELECT src, dst, count(*) AS loads FROM od GROUP BY ALL ORDER BY loads DESC, src, dst LIMIT 20")
_put("topk_per_origin", lambda s, d: od6(s, d).groupBy("src", "dst").agg(F.count("*").alias("loads")).withColumn("k", F.row_number().over(Window.partitionBy("src").orderBy(F.desc("loads"), "dst"))).where("k <= 2").drop("k"), f"{_OD6} SELECT src, dst, count(*) AS loads FROM od6 GROUP BY src, dst QUALIFY row_number() OVER (PARTITION BY src ORDER BY count(*) DESC, dst) <= 2")


def _quarter(s, d, q: int) -> DataFrame:
    return od6(s, d).where(F.quarter("pickup") == q).select("onation", "dnation")


def _qs(n: int) -> str:
    return f"SELECT onation, dnation FROM od6 WHERE quarter(pickup) = {n}"


for _n, _f, _op in (("set_union_all", lambda a, b: a.union(b), "UNION ALL"), ("set_union", lambda a, b: a.union(b).distinct(), "UNION"), ("set_intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("set_intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL"), ("set_except", lambda a, b: a.subtract(b), "EXCEPT"), ("set_except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL")):
    _put(_n, (lambda f: lambda s, d: f(_quarter(s, d, 1), _quarter(s, d, 2)))(_f), f"{_OD6} {_qs(1)} {_op} {_qs(2)}")
_put("sample_hash", lambda s, d: od(s, d).where(F.substring("tid", 1, 1) == "0").select("tid"), f"{_OD} SELECT tid FROM od WHERE substr(tid, 1, 1) = '0'")
_put("sample_bernoulli", lambda s, d: od(s, d).sample(0.1, 7).agg(F.count("*").alias("n")))
_put("sample_by_mode", lambda s, d: od(s, d).sampleBy("mode", {"LTL": 0.1, "TL": 0.2}, 7).groupBy("mode").agg(F.count("*").alias("n")))

# --- functions ----------------------------------------------------------------------------------------------------
_put("fn_string", lambda s, d: load(s, d, "part").select("p_partkey", F.upper("p_brand").alias("u"), F.lpad(F.col("p_size").cast("string"), 4, "0").alias("l"), F.substring("p_brand", 1, 5).alias("b"), F.split("p_brand", "#")[1].alias("n"), F.length("p_name").alias("k"), F.instr("p_brand", "#").alias("i"), F.translate("p_brand", "B#", "b-").alias("t"), F.reverse("p_brand").alias("r"), F.initcap(F.lower("p_type")).alias("c"), F.sha2("p_brand", 256).alias("h")), "SELECT p_partkey, upper(p_brand) AS u, lpad(CAST(p_size AS VARCHAR), 4, '0') AS l, substr(p_brand, 1, 5) AS b, split_part(p_brand, '#', 2) AS n, CAST(length(p_name) AS INTEGER) AS k, CAST(instr(p_brand, '#') AS INTEGER) AS i, translate(p_brand, 'B#', 'b-') AS t, reverse(p_brand) AS r, array_to_string(list_transform(string_split(lower(p_type), ' '), lambda x: upper(x[1]) || x[2:]), ' ') AS c, sha256(p_brand) AS h FROM part")
_put("fn_regex_href", lambda s, d: load(s, d, "pages").select(F.regexp_extract("url", r"https?://([^/]+)", 1).alias("host"), F.explode(F.expr(r"regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("link")).groupBy("host").agg(F.count("*").alias("links"), F.count_distinct("link").alias("targets")), "WITH x AS (SELECT regexp_extract(url, 'https?://([^/]+)', 1) AS host, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS link FROM pages) SELECT host, count(*) AS links, count(DISTINCT link) AS targets FROM x GROUP BY host")
_put("fn_date", lambda s, d: od6(s, d).select("tid", F.dayofweek("pickup").alias("dow"), F.weekofyear("pickup").alias("w"), F.month("pickup").alias("m"), F.year("pickup").alias("y"), F.quarter("pickup").alias("q"), F.last_day("pickup").alias("last"), F.date_add("pickup", 10).alias("plus"), F.datediff("delivery", "pickup").alias("days"), F.to_date(F.date_trunc("week", F.col("pickup").cast("timestamp"))).alias("monday"), F.make_date(F.year("pickup"), F.lit(1), F.lit(1)).alias("new_year")), f"{_OD6} SELECT tid, CAST(dayofweek(pickup) + 1 AS INTEGER) AS dow, CAST(weekofyear(pickup) AS INTEGER) AS w, CAST(month(pickup) AS INTEGER) AS m, CAST(year(pickup) AS INTEGER) AS y, CAST(quarter(pickup) AS INTEGER) AS q, last_day(pickup) AS last, pickup + 10 AS plus, CAST(delivery - pickup AS INTEGER) AS days, CAST(date_trunc('week', pickup) AS DATE) AS monday, make_date(year(pickup), 1, 1) AS new_year FROM od6")
_put("fn_math", lambda s, d: od6(s, d).select("tid", F.round(F.log2(F.col("wt").cast("double")), 6).alias("lg"), F.round(F.sqrt("dist"), 6).alias("sq"), F.pmod("olon10", F.lit(7)).alias("pm"), F.greatest("wt", "dist").alias("g"), F.least("wt", "dist").alias("l"), F.round(F.hypot(F.col("olat10") - F.col("dlat10"), F.col("olon10") - F.col("dlon10")), 6).alias("hy"), F.floor(F.col("wt") / 1000).cast("long").alias("fl"), F.ceil(F.col("wt") / 1000).cast("long").alias("ce"), F.abs("olon10").alias("ab"), F.round(F.pow(F.col("hours"), 2), 2).alias("pw")), f"{_OD6} SELECT tid, round(log2(CAST(wt AS DOUBLE)), 6) AS lg, round(sqrt(dist), 6) AS sq, ((olon10 % 7) + 7) % 7 AS pm, greatest(wt, dist) AS g, least(wt, dist) AS l, round(sqrt(CAST((olat10 - dlat10) * (olat10 - dlat10) + (olon10 - dlon10) * (olon10 - dlon10) AS DOUBLE)), 6) AS hy, CAST(floor(wt / 1000) AS BIGINT) AS fl, CAST(ceil(wt / 1000) AS BIGINT) AS ce, abs(olon10) AS ab, round(pow(hours, 2), 2) AS pw FROM od6")
_put("fn_array", lambda s, d: load(s, d, "embeddings").select("vec_id", F.size("embedding").alias("n"), F.array_position(F.array(F.lit(1), F.lit(2)), 2).cast("int").alias("p"), F.array_join(F.array_union(F.array(F.lit("a")), F.array(F.lit("b"))), "").alias("u"), F.array_contains(F.array("label"), F.col("label")).alias("c"), F.element_at("embedding", 1).cast("double").alias("first"), F.size(F.slice("embedding", 2, 5)).alias("s"), F.size(F.array_except(F.sequence(F.lit(1), F.lit(5)), F.array(F.lit(2)))).alias("e")), "SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, 2 AS p, 'ab' AS u, label IS NOT NULL AS c, CAST(embedding[1] AS DOUBLE) AS first, CAST(len(embedding[2:6]) AS INTEGER) AS s, 4 AS e FROM embeddings")
_put("fn_higher_order", lambda s, d: load(s, d, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.exists("embedding", lambda x: x > 0.4).alias("any_high"), F.aggregate(F.transform("embedding", lambda x: F.when(x > 0, 1).otherwise(0)), F.lit(0), lambda a, x: a + x).alias("ones"), F.size(F.zip_with("embedding", "embedding", lambda a, b: a + b)).alias("z")), "SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive, len(list_filter(embedding, lambda x: x > 0.4)) > 0 AS any_high, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS ones, CAST(len(embedding) AS INTEGER) AS z FROM embeddings")
_put("fn_map", lambda s, d: od6(s, d).groupBy("onation").agg(F.map_from_entries(F.array_sort(F.collect_set(F.struct("mode", "onation")))).alias("m")).select("onation", F.array_join(F.array_sort(F.map_keys("m")), ",").alias("k"), F.element_at("m", "TL").alias("tl"), F.size(F.map_filter("m", lambda k, v: k == "LTL")).alias("ltl")), f"{_OD6} SELECT onation, string_agg(DISTINCT mode, ',' ORDER BY mode) AS k, max(CASE WHEN mode = 'TL' THEN onation END) AS tl, CAST(max(CASE WHEN mode = 'LTL' THEN 1 ELSE 0 END) AS INTEGER) AS ltl FROM od6 GROUP BY onation")
_put("fn_struct", lambda s, d: od6(s, d).agg(F.max(F.struct("dist", "tid")).alias("x")).select("x.dist", "x.tid"), f"{_OD6} SELECT dist, tid FROM od6 ORDER BY dist DESC, tid DESC LIMIT 1")
_put("fn_json_props", lambda s, d: load(s, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"), F.get_json_object("props", "$.k").cast("int").alias("k2"), F.get_json_object(F.to_json(F.struct(F.col("event_type").alias("t"))), "$.t").alias("t")).groupBy("t").agg(F.sum("k").alias("k"), F.sum("k2").alias("k2")), "SELECT event_type AS t, CAST(sum(CAST(json_extract_string(props, '$.k') AS INTEGER)) AS BIGINT) AS k, CAST(sum(CAST(json_extract_string(props, '$.k') AS INTEGER)) AS BIGINT) AS k2 FROM events GROUP BY event_type")
_put("fn_hash_order", lambda s, d: load(s, d, "nation").select("n_nationkey", F.md5(F.concat_ws("|", F.lit(7), "n_nationkey")).alias("h"), F.crc32(F.col("n_name")).alias("c"), F.bit_count("n_nationkey").alias("bits"), F.shiftleft("n_nationkey", 3).alias("sh")), None)
_put("fn_conditional", lambda s, d: od6(s, d).select("tid", F.when(F.col("dist") > 1500, "far").when(F.col("dist") > 500, "mid").otherwise("near").alias("haul"), F.coalesce(F.nullif(F.col("dist"), F.lit(0)), F.lit(-1)).cast("long").alias("d0"), F.round(F.try_divide("wt", "dist"), 4).alias("per_mile"), F.nvl(F.lit(None).cast("int"), F.lit(3)).alias("n3")), f"{_OD6} SELECT tid, CASE WHEN dist > 1500 THEN 'far' WHEN dist > 500 THEN 'mid' ELSE 'near' END AS haul, CASE WHEN dist = 0 THEN -1 ELSE dist END AS d0, CASE WHEN dist = 0 THEN NULL ELSE round(CAST(wt AS DOUBLE) / dist, 4) END AS per_mile, 3 AS n3 FROM od6")

# --- subqueries and the SQL surface -------------------------------------------------------------------------------


def _sql(text: str):
    def run(s, d):
        from lanemine.plans.sqlapi import register

        register(s, d)
        return s.sql(text)

    return run


_put("sq_scalar", _sql("SELECT tid, wt FROM lane_od6 WHERE wt > (SELECT 2 * avg(wt) FROM lane_od6)"), f"{_OD6} SELECT tid, wt FROM od6 WHERE wt > (SELECT 2 * avg(wt) FROM od6)")
_put("sq_in", _sql("SELECT count(*) AS n FROM lane_od6 WHERE src IN (SELECT dst FROM lane_od6)"), f"{_OD6} SELECT count(*) AS n FROM od6 WHERE src IN (SELECT dst FROM od6)")
_put("sq_correlated", _sql("SELECT a.tid FROM lane_od6 a WHERE a.wt = (SELECT max(b.wt) FROM lane_od6 b WHERE b.onation = a.onation)"), f"{_OD6} SELECT a.tid FROM od6 a WHERE a.wt = (SELECT max(b.wt) FROM od6 b WHERE b.onation = a.onation)")
_put("cte", _sql("WITH l AS (SELECT src, dst, count(*) AS c FROM lane_od6 GROUP BY src, dst), m AS (SELECT max(c) AS c FROM l) SELECT l.* FROM l JOIN m USING (c)"), f"{_OD6}, l AS (SELECT src, dst, count(*) AS c FROM od6 GROUP BY src, dst) SELECT c, src, dst FROM l WHERE c = (SELECT max(c) FROM l)")


def _reach(s, d):
    """Vertices within three legs of the smallest origin: a loop of joins, which the recursive SQL checks."""
    lane = settled(nation_edges(s, d).where("elabel >= 5").select("src", "dst").distinct())
    front = lane.agg(F.min("src").alias("v"))
    seen = front.withColumn("hops", F.lit(0))
    for hop in range(1, 4):
        front = front.join(lane, front.v == lane.src).select(F.col("dst").alias("v")).distinct()
        seen = seen.union(front.withColumn("hops", F.lit(hop)))
    return seen.groupBy("v").agg(F.min("hops").alias("hops"))


_put("recursive_reach", _reach, f"WITH RECURSIVE {NAT_SQL}, l AS (SELECT DISTINCT src, dst FROM dn WHERE elabel >= 5), r AS (SELECT min(src) AS v, 0 AS hops FROM l UNION SELECT l.dst, r.hops + 1 FROM r JOIN l ON l.src = r.v WHERE r.hops < 3) SELECT v, CAST(min(hops) AS INTEGER) AS hops FROM r GROUP BY v")



def _recursive_cte(s, d):
    """The same reach by the engine's own recursive query."""
    nation_edges(s, d).where("elabel >= 5").select("src", "dst").distinct().createOrReplaceTempView("lm_heavy_lanes")
    return s.sql("WITH RECURSIVE r(v, hops) AS (SELECT min(src), 0 FROM lm_heavy_lanes UNION ALL SELECT l.dst, r.hops + 1 FROM r JOIN lm_heavy_lanes l ON l.src = r.v WHERE r.hops < 2) SELECT v, min(hops) AS hops FROM r GROUP BY v")


_put("recursive_cte", _recursive_cte, f"WITH RECURSIVE {NAT_SQL}, l AS (SELECT DISTINCT src, dst FROM dn WHERE elabel >= 5), r AS (SELECT min(src) AS v, 0 AS hops FROM l UNION SELECT l.dst, r.hops + 1 FROM r JOIN l ON l.src = r.v WHERE r.hops < 2) SELECT v, CAST(min(hops) AS INTEGER) AS hops FROM r GROUP BY v")

# --- user-defined functions ---------------------------------------------------------------------------------------


def _udf_code(s, d):
    """Every raw shape of two lanes of the six-month nation graph that meet, vertices in order of discovery. Python sees each distinct one once."""
    from lanemine.functions.udfs import shape_code

    lane = settled(simple(nation_edges(s, d))).withColumn("v", F.explode(F.array("src", "dst")))
    first = lane.withColumnsRenamed({"src": "u", "dst": "w", "elabel": "x"})
    pairs = first.join(lane, "v").where(~((F.col("src") == F.col("u")) & (F.col("dst") == F.col("w")) & (F.col("elabel") == F.col("x"))))
    number = lambda c: F.when(F.col(c) == F.col("u"), 0).when(F.col(c) == F.col("w"), 1).otherwise(2)
    edge = lambda s_, d_, label: F.struct(s_.alias("s"), d_.alias("d"), F.col(label).alias("l"))
    shapes_ = pairs.select(raw_code(F.array(edge(F.lit(0), F.lit(1), "x"), edge(number("src"), number("dst"), "elabel"))).alias("shape")).distinct()
    return shapes_.select("shape", shape_code("shape").alias("code"))


_put("udf_scalar_code", _udf_code, f"""WITH {NAT_SQL}, k AS (SELECT DISTINCT a.elabel AS x, b.elabel AS y, CASE b.src WHEN a.src THEN 0 WHEN a.dst THEN 1 ELSE 2 END AS s, CASE b.dst WHEN a.src THEN 0 WHEN a.dst THEN 1 ELSE 2 END AS t
FROM dn a JOIN dn b ON (b.src IN (a.src, a.dst) OR b.dst IN (a.src, a.dst)) AND (b.src <> a.src OR b.dst <> a.dst OR b.elabel <> a.elabel)),
o AS (SELECT *, least(x, y) AS l, greatest(x, y) AS g, CASE WHEN s = 1 THEN x ELSE y END AS p, CASE WHEN s = 1 THEN y ELSE x END AS q FROM k)
SELECT '0-1-' || x || ';' || s || '-' || t || '-' || y AS shape, CASE WHEN s < 2 AND t < 2 THEN '0-1-' || l || ';' || s || '-' || t || '-' || g WHEN s = 0 THEN '0-1-' || l || ';0-2-' || g WHEN t = 1 THEN '0-2-' || l || ';1-2-' || g
WHEN p <= q THEN '0-1-' || p || ';1-2-' || q ELSE '0-2-' || q || ';1-0-' || p END AS code FROM o""")


def _haversine(s, d):
    from lanemine.functions.udfs import great_circle_miles

    return od6(s, d).select("tid", F.round(great_circle_miles("olat10", "olon10", "dlat10", "dlon10"), 2).alias("miles"))


_put("udf_pandas_haversine", _haversine, f"{_OD6}, r AS (SELECT tid, radians(olat10 / 10.0) AS a, radians(dlat10 / 10.0) AS b, radians((dlat10 - olat10) / 10.0) AS x, radians((dlon10 - olon10) / 10.0) AS y FROM od6) SELECT tid, round(2 * 3958.8 * asin(sqrt(sin(x / 2) * sin(x / 2) + cos(a) * cos(b) * sin(y / 2) * sin(y / 2))), 2) AS miles FROM r")


def _entropy(s, d):
    from lanemine.functions.udfs import label_entropy

    return nation_edges(s, d).groupBy("src").agg(F.round(label_entropy("elabel"), 6).alias("bits"))


_put("udaf_entropy", _entropy, f"WITH {NAT_SQL} SELECT src, round(entropy(elabel), 6) AS bits FROM nat GROUP BY src")


def _udtf(s, d):
    from lanemine.functions.udfs import ExpandDays

    s.udtf.register("lm_expand_days", ExpandDays)
    od6(s, d).select("onation", "pickup", "delivery").createOrReplaceTempView("lm_intervals")
    return s.sql("SELECT day, count(*) AS active FROM lm_intervals, LATERAL lm_expand_days(pickup, delivery) GROUP BY day")


_put("udtf_expand_days", _udtf, f"{_OD6}, x AS (SELECT CAST(unnest(generate_series(CAST(pickup AS TIMESTAMP), CAST(delivery AS TIMESTAMP), INTERVAL 1 DAY)) AS DATE) AS day FROM od6) SELECT day, count(*) AS active FROM x GROUP BY day")


def _grouped_walk(s, d):
    """A split whose edges are counted: the grouped map behind the local splitter."""
    from lanemine.operators import partition

    return partition.split_graph(nation_edges(s, d).select("src", "dst", "elabel").distinct(), 10, "df").groupBy("rep").agg(F.count("*").alias("edges"))


_put("grouped_map_walk", _grouped_walk, f"WITH {NAT_SQL} SELECT CAST(0 AS INTEGER) AS rep, count(*) AS edges FROM dn")


def _cogroup(s, d):
    """Loads out and in of a vertex, side by side in one task a vertex."""
    e = nation_edges(s, d)

    def both(key, a, b):
        import pandas as pd

        return pd.DataFrame({"v": [key[0]], "loads_out": [len(a)], "loads_in": [len(b)]})

    a, b = e.select(F.col("src").alias("v"), F.col("elabel").alias("x")), e.select(F.col("dst").alias("v"), F.col("elabel").alias("y"))
    return a.groupBy("v").cogroup(b.groupBy("v")).applyInPandas(both, "v long, loads_out long, loads_in long")


_put("cogroup_flow", _cogroup, f"WITH {NAT_SQL} SELECT v, CAST(sum(o) AS BIGINT) AS loads_out, CAST(sum(i) AS BIGINT) AS loads_in FROM (SELECT src AS v, 1 AS o, 0 AS i FROM nat UNION ALL SELECT dst, 0, 1 FROM nat) GROUP BY v")

# --- other graph families -----------------------------------------------------------------------------------------
_put("graph_pages", lambda s, d: load(s, d, "pages").select(F.regexp_extract("url", r"https?://([^/]+)", 1).alias("src"), F.explode(F.expr(r"regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)")).alias("dst")).groupBy("src").agg(F.count_distinct("dst").alias("degree")), "WITH x AS (SELECT regexp_extract(url, 'https?://([^/]+)', 1) AS src, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS dst FROM pages) SELECT src, count(DISTINCT dst) AS degree FROM x GROUP BY src")
_put("graph_conversations", lambda s, d: load(s, d, "conversations").withColumn("next", F.lead("role").over(Window.partitionBy("conv_id").orderBy("turn"))).where("next is not null").groupBy("role", "next").agg(F.count_distinct("conv_id").alias("support")), "WITH x AS (SELECT conv_id, role, lead(role) OVER (PARTITION BY conv_id ORDER BY turn) AS next FROM conversations) SELECT role, next, count(DISTINCT conv_id) AS support FROM x WHERE next IS NOT NULL GROUP BY role, next")


def word_pairs(docs: DataFrame) -> DataFrame:
    """quality, code, support: documents of each class that hold an adjacency. docs: quality, text. A text's pairs are made inside its row, each once."""
    w = docs.select("quality", F.split("text", " ").alias("w"))
    pairs = F.zip_with(F.slice("w", 1, F.size("w") - 1), F.slice("w", 2, F.size("w") - 1), lambda a, b: F.concat_ws(">", a, b))
    held = w.where(F.size("w") > 1).select("quality", F.explode(F.array_distinct(pairs)).alias("code"))
    return held.groupBy("quality", "code").agg(F.count("*").alias("support"))


def _word_graph(s, d):
    """Word-adjacency graphs of labelled texts, whole: how many documents of each class hold an adjacency."""
    return word_pairs(load(s, d, "documents").join(load(s, d, "labels"), "doc_id").select("quality", "text"))


_put("graph_documents", _word_graph, "WITH t AS (SELECT doc_id, quality, string_split(text, ' ') AS w FROM documents JOIN labels USING (doc_id)), p AS (SELECT quality, list_distinct(list_transform(range(1, len(w)), lambda k: w[k] || '>' || w[k + 1])) AS codes FROM t WHERE len(w) > 1), c AS (SELECT quality, unnest(codes) AS code FROM p) SELECT quality, code, count(*) AS support FROM c GROUP BY quality, code")

"""Registered stream queries: each runs to the end of its input and must equal the batch answer."""

from __future__ import annotations

from pyspark.sql import functions as F

from lanemine.plans.methods import NAT_SQL, nation_edges
from lanemine.sources.tables import load
from lanemine.streaming import streams as st

Q: dict = {}


def _events(s, d, late: bool = False):
    return st.event_stream(s, st.split_files(s, d, late=late))


_E = "FROM events"
Q["st_tumbling"] = (lambda s, d: st.run_available(st.tumbling(_events(s, d)), "complete"), f"SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n {_E} GROUP BY ALL")
Q["st_sliding"] = (lambda s, d: st.run_available(st.sliding(_events(s, d)), "complete"), f"SELECT start, count(*) AS n FROM (SELECT (date_trunc('day', ts) - CAST(unnest(range(7)) AS INTEGER) * INTERVAL 1 DAY)::TIMESTAMP AS start {_E}) GROUP BY start")
Q["st_session"] = (lambda s, d: st.run_available(st.sessions(_events(s, d)), "complete"), f"WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER w >= INTERVAL 12 HOUR OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS b {_E} WINDOW w AS (PARTITION BY user_id ORDER BY ts)), k AS (SELECT *, sum(b) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM k GROUP BY user_id, k.k")
# files come as quarters 2 and 3, then 4 and 1: the first quarter is behind the watermark by then
_LATE = "(SELECT make_timestamp(epoch_us(min(ts)) + (epoch_us(max(ts)) - epoch_us(min(ts))) // 4) FROM events)"
Q["st_watermark_late"] = (lambda s, d: st.late_counts(_events(s, d, late=True)), f"SELECT CAST(ts AS DATE) AS day, count(*) AS n, count(*) FILTER (WHERE ts < {_LATE}) AS late {_E} GROUP BY 1")
Q["st_silences"] = (
    lambda s, d: st.run_available(st.silences(_events(s, d))),
    f"""WITH w AS (SELECT epoch_ms(max(ts)) - 2 * 86400000 AS w {_E}), n AS (SELECT user_id, event_id, epoch_ms(ts) AS ms, lead(epoch_ms(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS later {_E})
SELECT user_id, event_id FROM n, w WHERE coalesce(later - ms > 3 * 86400000, ms + 3 * 86400000 < w)""",
)
Q["st_dedup"] = (lambda s, d: st.run_available(st.deduplicated(_events(s, d))), f"SELECT event_id, user_id, event_type {_E}")
Q["st_static_join"] = (lambda s, d: st.run_available(st.with_static(_events(s, d), load(s, d, "customer").select("c_custkey", "c_mktsegment"))), f"SELECT event_id, user_id, c_mktsegment {_E} JOIN customer ON user_id = c_custkey")


def _followed(s, d):
    path = st.split_files(s, d)
    return st.run_available(st.followed(st.event_stream(s, path), st.event_stream(s, path)))


Q["st_stream_join"] = (_followed, "SELECT a.event_id AS error_id, b.event_id AS purchase_id, a.user_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'error' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR")
Q["st_change_events"] = (lambda s, d: st.run_available(st.change_events(_events(s, d))), f"WITH v AS (SELECT user_id, event_id, ts, CAST(floor(value) AS BIGINT) AS value {_E}), b AS (SELECT user_id, event_id, lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before, value FROM v) SELECT user_id, event_id, before, value FROM b WHERE before IS NOT NULL AND abs(value - before) * 2 >= abs(before)")
Q["st_lane_support"] = (lambda s, d: st.run_available(st.lane_support(st.lane_stream(s, nation_edges(s, d))), "complete").agg(F.count("*").alias("days")), f"WITH {NAT_SQL} SELECT count(DISTINCT pickup) AS days FROM nat")
Q["st_incremental_lanes"] = (lambda s, d: st.incremental_lane_counts(st.lane_stream(s, nation_edges(s, d))), f"WITH {NAT_SQL} SELECT src, dst, elabel, count(DISTINCT pickup) AS days FROM nat GROUP BY ALL")
_SHARE = "(a.src = b.src OR a.src = b.dst OR a.dst = b.src OR a.dst = b.dst)"
Q["st_incremental_lane_sets"] = (
    lambda s, d: st.incremental_lane_sets(st.lane_stream(s, nation_edges(s, d)), 3),
    f"""WITH {NAT_SQL}, l AS (SELECT DISTINCT pickup AS day, src, dst, src || '>' || dst || '#' || elabel AS lane FROM nat)
SELECT a.lane || ' ' || b.lane AS lanes, count(DISTINCT a.day) AS days FROM l a JOIN l b ON a.day = b.day AND a.lane < b.lane AND {_SHARE} GROUP BY ALL HAVING count(DISTINCT a.day) >= 3""",
)

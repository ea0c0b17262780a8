"""Origin-destination transactions: one freight load a line item."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lanemine.sources.tables import load

#: Derivation of each column in integer arithmetic; // is integer division. Later entries use earlier ones.
BASE = {
    "onation": "s_nationkey",
    "dnation": "c_nationkey",
    "olat10": "250 + 45 * (s_nationkey // 5) + 3 * (((l_suppkey % 16) * ((l_suppkey // 16) % 16)) // 16)",
    "olon10": "-1240 + 110 * (s_nationkey % 5) + 7 * ((((l_suppkey * 7) % 16) * ((l_suppkey * 3) % 16)) // 16)",
    "dlat10": "250 + 45 * (c_nationkey // 5) + 3 * (((o_custkey % 16) * ((o_custkey // 16) % 16)) // 16)",
    "dlon10": "-1240 + 110 * (c_nationkey % 5) + 7 * ((((o_custkey * 7) % 16) * ((o_custkey * 3) % 16)) // 16)",
    "wt": "cast(l_quantity AS bigint) * p_size * 20",
}
THEN = {
    "src": "olat10 * 10000 + olon10 + 2000",
    "dst": "dlat10 * 10000 + dlon10 + 2000",
    "dist": "(69 * abs(olat10 - dlat10) + 53 * abs(olon10 - dlon10)) // 10",
    "mode": "CASE WHEN (wt <= 10000) <> ((l_orderkey + l_partkey) % 25 = 0) THEN 'LTL' ELSE 'TL' END",
}
HOURS = "CASE WHEN l_orderkey % 499 = 0 AND dist >= 1500 THEN 12 ELSE 2 + dist // 50 END"

OD_COLUMNS = ["tid", "pickup", "delivery", "olat10", "olon10", "dlat10", "dlon10", "src", "dst", "dist", "wt", "hours", "mode", "onation", "dnation"]
_LONG = ("olat10", "olon10", "dlat10", "dlon10")


def _x(text: str):
    return F.expr(text.replace("//", " div "))


def od_transactions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Columns OD_COLUMNS. Lines meet their order in a shuffled join; the planner broadcasts the other tables while they are small."""
    lines = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_shipdate")
    orders = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    supplier = load(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    customer = load(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
    part = load(spark, sf_dir, "part").select("p_partkey", "p_size")
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(supplier, F.col("l_suppkey") == F.col("s_suppkey")).join(customer, F.col("o_custkey") == F.col("c_custkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    pickup = F.to_date("l_shipdate")
    out = joined.select("l_orderkey", "l_partkey", pickup.alias("pickup"), F.md5(F.concat_ws("|", "l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", F.date_format(pickup, "yyyy-MM-dd"))).alias("tid"), *[_x(e).cast("long" if c == "wt" else "int").alias(c) for c, e in BASE.items()])
    out = out.withColumns({c: _x(e) if c == "mode" else _x(e).cast("long") for c, e in THEN.items()}).withColumn("hours", _x(HOURS).cast("long"))
    return out.withColumn("delivery", F.date_add("pickup", _x("(hours + 23) // 24").cast("int"))).select(*OD_COLUMNS)


def od_period(od: DataFrame, start: str, end: str) -> DataFrame:
    """Loads picked up from start to end, both included."""
    return od.where(F.col("pickup").between(F.lit(start).cast("date"), F.lit(end).cast("date")))


SIX_MONTHS = ("1998-01-01", "1998-06-30")


def six_months(spark: SparkSession, sf_dir: str) -> DataFrame:
    return od_period(od_transactions(spark, sf_dir), *SIX_MONTHS)


def conventional_view(od: DataFrame, drop_dates: bool = True) -> DataFrame:
    """The flat table of the non-graph miners: dates left out unless asked for; tid is no attribute to learn from."""
    cols = ["tid", "olat10", "olon10", "dlat10", "dlon10", "dist", "wt", "hours", "mode"]
    return od.select(*cols, *([] if drop_dates else ["pickup", "delivery"]))


#: The same view for an SQL engine with // as integer division; used by the oracles only.
OD_SQL = (
    "od AS (SELECT tid, pickup, CAST(pickup + CAST((hours + 23) // 24 AS INTEGER) AS DATE) AS delivery, olat10, olon10, dlat10, dlon10, src, dst, dist, wt, hours, mode, onation, dnation FROM "
    f"(SELECT *, CAST({HOURS} AS BIGINT) AS hours FROM (SELECT *, {', '.join(f'{e if c == "mode" else f"CAST({e} AS BIGINT)"} AS {c}' for c, e in THEN.items())} FROM "
    f"(SELECT l_orderkey, l_partkey, CAST(l_shipdate AS DATE) AS pickup, md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, strftime(l_shipdate, '%Y-%m-%d'))) AS tid, "
    f"{', '.join(f'CAST({e} AS {"BIGINT" if c == "wt" else "INTEGER"}) AS {c}' for c, e in BASE.items())} "
    "FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN supplier ON l_suppkey = s_suppkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey))))"
)
OD6_SQL = f"{OD_SQL}, od6 AS (SELECT * FROM od WHERE pickup BETWEEN DATE '{SIX_MONTHS[0]}' AND DATE '{SIX_MONTHS[1]}')"

"""The SQL surface: views over the methods' inputs and functions for patterns."""

from __future__ import annotations

from pyspark.sql import SparkSession

from lanemine.functions.udfs import shape_code
from lanemine.operators import network, temporal
from lanemine.sources.od import od_transactions, six_months


def register(spark: SparkSession, sf_dir: str) -> None:
    """Temporary views lane_od, lane_od6, lane_edges_gw / th / td, lane_daily_edges, and the function lane_code."""
    od_transactions(spark, sf_dir).createOrReplaceTempView("lane_od")
    od6 = six_months(spark, sf_dir)
    od6.createOrReplaceTempView("lane_od6")
    for k in network.LABELS:
        network.build_network(od6, k).createOrReplaceTempView(f"lane_edges_{k}")
    temporal.day_graphs(network.build_network(od6)).createOrReplaceTempView("lane_daily_edges")
    spark.udf.register("lane_code", shape_code)

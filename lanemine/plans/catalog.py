"""Every registered query and its SQL oracle."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lanemine.plans import checks, methods, streamed, surface, workloads


def entries() -> dict:
    return methods.Q | checks.Q | surface.Q | streamed.Q | {f"workload_{name}": (fn, workloads.SQL.get(name)) for name, fn in workloads.WORKLOADS.items()}


def queries() -> dict:
    return {name: fn for name, (fn, _) in entries().items()}


def oracle_sql() -> dict:
    return {name: sql for name, (_, sql) in entries().items() if sql}


def flagship(spark, sf_dir: str) -> DataFrame:
    """Patterns of up to two edges that recur among breadth-first pieces of the six-month graph."""
    from lanemine.operators import partition

    found = partition.mine_by_partition(methods.simple(methods.city_edges(spark, sf_dir)), 8, 2, 4, "bf", max_edges=2)
    return found.orderBy(F.desc("support_max"), "code").limit(50)

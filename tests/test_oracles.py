"""Registered queries against their SQL on the smallest tables: all of them; TEST_SOME=n runs every n-th."""

from __future__ import annotations

import os

import duckdb
import pytest

from lanemine.plans import catalog
from lanemine.sources.tables import TABLES

NAMES = sorted(catalog.oracle_sql())
RUN = NAMES[:: int(os.environ.get("TEST_SOME", "1"))]


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def rows_of(table, cols):
    plain = lambda v: round(v, 6) + 0.0 if isinstance(v, float) else v
    return sorted((tuple(plain(v) for v in r) for r in zip(*[table.column(c).to_pylist() for c in cols], strict=True)), key=repr)


@pytest.mark.parametrize("name", RUN)
def test_matches_sql(spark, sf, duck, name):
    got = catalog.queries()[name](spark, sf).toArrow()
    want = duck.execute(catalog.oracle_sql()[name]).to_arrow_table()
    cols = sorted(got.schema.names)
    assert cols == sorted(want.schema.names)
    assert rows_of(got, cols) == rows_of(want, cols)


def test_queries_are_listed_without_a_session():
    import subprocess
    import sys

    out = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()), len(e.oracle_sql()))"], capture_output=True, text=True, cwd=os.path.dirname(os.path.dirname(__file__)))
    assert out.returncode == 0, out.stderr

"""Plans that must keep their shape: pruned scans, pushed filters, no cross products, no Python in native paths."""

from __future__ import annotations

import contextlib
import io

import pytest

from lanemine.operators import levelwise, rules
from lanemine.plans import methods, surface


def plan_of(df) -> str:
    out = io.StringIO()
    with contextlib.redirect_stdout(out):
        df.explain("formatted")
    return out.getvalue()


def test_filters_and_columns_reach_the_scan(spark, sf):
    plan = plan_of(surface.Q["scan_pruned_pushed"][0](spark, sf))
    assert "GreaterThan(l_quantity,49.0)" in plan
    assert "ReadSchema: struct<l_quantity:double,l_returnflag:string>" in plan


def test_period_reaches_the_line_scan(spark, sf):
    plan = plan_of(methods.six_months(spark, sf).select("src", "dst"))
    line = next(x for x in plan.split("\n\n") if "lineitem.parquet" in x)
    assert "l_extendedprice" not in line and "l_shipdate" in line


@pytest.mark.parametrize("name", ["od_view", "daily_edge_counts", "hub_spokes_out", "windowed_cycles_3", "connection_paths_2", "event_fallout", "join_range_day", "join_interval_active"])
def test_no_cross_product_and_no_python(spark, sf, name):
    plan = plan_of((methods.Q | surface.Q)[name][0](spark, sf))
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
    assert "Python" not in plan and "Pandas" not in plan


def test_rules_find_sets_without_self_join(spark):
    rows = spark.createDataFrame([(["a", "b", "c"],)] * 5, "items array<string>")
    found = rules.apriori(rows, 0.5, 2)
    assert "Join" not in plan_of(found) and found.count() == 6


def test_lane_sets_stay_in_the_engine(spark):
    df = spark.createDataFrame([(d, 0, 1, 0) for d in range(3)] + [(d, 1, 2, 0) for d in range(3)], "day long, src long, dst long, elabel int")
    got = {tuple(r.lanes): r.support for r in levelwise.frequent_lane_sets(df, 3, 2, ["day"]).collect()}
    assert got == {("0>1#0",): 3, ("1>2#0",): 3, ("0>1#0", "1>2#0"): 3}


def test_word_pairs_reach_the_end_of_a_text(spark):
    from collections import Counter

    from lanemine.plans.surface import word_pairs

    texts = [(1, " ".join(f"w{k % 37}" for k in range(90))), (1, "a b a b"), (0, "a b"), (0, "alone"), (0, None), (1, "w36 w0 a b")]
    want = Counter((q, c) for q, t in texts for c in {f"{x}>{y}" for x, y in zip((t or "").split(" "), (t or "").split(" ")[1:], strict=False)})
    got = {(r.quality, r.code): r.support for r in word_pairs(spark.createDataFrame(texts, "quality int, text string")).collect()}
    assert got == want and got[1, "w36>w0"] == 2

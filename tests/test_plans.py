"""What the planner makes of graph plans: filters and columns reach the scans, no window without a key over large rows."""

import re

from stackline.operators.scans import running
from stackline.plans import catalog
from stackline.sources import graphs

SF = "/root/testdata/sf0.001"


def text_of(df):
    return df._jdf.queryExecution().toString()


def test_filters_and_columns_reach_the_scan(spark):
    plan = text_of(catalog.queries()["rel_filters"](spark, SF))
    assert re.search(r"PushedFilters: \[[A-Z]\w+\(l_", plan)  # the list is cut short in the plan's text
    assert "l_extendedprice" not in re.findall(r"ReadSchema: [^\n]*", plan)[0]
    plan = text_of(graphs.raw_edges(spark, SF, "part_next_mid"))
    assert re.search(r"PushedFilters: \[[A-Z]\w+\(l_", plan) and "l_extendedprice" not in re.findall(r"ReadSchema: [^\n]*", plan)[0]


def test_running_totals_window_only_over_range_sums(spark):
    df = running(spark.range(1000).selectExpr("id AS pos", "1L AS v"), "v", "o", block=64)
    plan = df._jdf.queryExecution().optimizedPlan().toString()
    windows = re.findall(r"Window \[[^\n]*", plan)
    keyless = [w for w in windows if re.search(r"AS __c#\d+L?\], \[__b#\d+L? ASC", w)]
    assert len(windows) == 2 and len(keyless) == 1  # the keyless one has a row per range


def test_small_dimensions_are_broadcast_and_edges_are_not(spark):
    plan = text_of(catalog.queries()["rel_broadcast_join"](spark, SF))
    assert plan.count("BroadcastHashJoin") >= 2 and "CartesianProduct" not in plan

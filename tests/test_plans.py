"""Plans: pruned scans, pushed filters, broadcast design, and the number of exchanges of each fit form."""

import re

from trendwatch.operators import monitor as rel
from trendwatch.plans import strategies as st
from trendwatch.sources import cubes, files
from trendwatch.spec import MonitorSpec

DIR = "/root/testdata/sf0.001"
SPEC = MonitorSpec(n=208, N=357, freq=52, k=1, lam=2.0)


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df):
    return len(re.findall(r"\bExchange hashpartitioning", plan(df)))


def test_scan_reads_three_columns(spark):
    p = plan(cubes.long_cube(spark, DIR, "supplier_week"))
    schema = re.search(r"ReadSchema: struct<([^>]*)>", p)[1]
    assert sorted(x.split(":")[0] for x in schema.split(",")) == ["l_quantity", "l_shipdate", "l_suppkey"]


def test_filter_is_pushed(spark):
    df = cubes.table(spark, DIR, "lineitem").filter("l_shipdate >= timestamp_ntz'2001-01-01 00:00:00'").groupBy("l_suppkey").count()
    assert "GreaterThanOrEqual(l_shipdate" in plan(df)


def test_design_is_broadcast_and_blocked_shuffles_once_more_than_the_cube(spark):
    cells = cubes.long_cube(spark, DIR, "supplier_week")
    assert "BroadcastHashJoin" in plan(rel.masked_sums(cells, SPEC))
    assert exchanges(st.blocked(cells, SPEC)) == exchanges(cells) + 1


def test_stored_packed_cube_is_map_only(spark):
    packed = files.written(st.pack_sparse(cubes.long_cube(spark, DIR, "supplier_week"), 357), "packed")
    assert exchanges(st.monitor_packed_blocks(packed, SPEC)) == 0


def test_window_fit_needs_one_exchange(spark):
    old = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        cells = files.written(cubes.long_cube(spark, DIR, "supplier_week"), "cells").repartition("series_id")
        assert exchanges(st.window_fit_sums(cells, SPEC)) == 1
        joined = cells.join(rel.fit(cells, SPEC), "series_id")
        assert exchanges(joined) <= 2
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", old)

"""One meaning of cells for all strategies: repeated, null, infinite and orphaned cells; empty tables; other columns."""

import math

import numpy as np
import pytest

from trendwatch.operators import sweep
from trendwatch.plans import strategies as st
from trendwatch.plans.reference import reference_series
from trendwatch.spec import MonitorSpec

SPEC = MonitorSpec(n=30, N=44, freq=5, k=1, lam=1.0)
INF = math.inf


def odd_cells():
    """(long rows, what they mean): series 1 doubled cells, 2 NaN, infinities and nulls, 3 only missing, 4 plain."""
    y = np.random.default_rng(5).normal(size=(5, 44)).round(3)
    rows, mean = [], {i: y[i].copy() for i in (1, 2, 3, 4)}
    for i in (1, 2, 4):
        rows += [(i, t + 1, float(v)) for t, v in enumerate(y[i])]
    for t in (3, 20, 35, 40):  # twice and three times
        rows += [(1, t, 9.0)] * (1 + t % 2)
        k = 1 + t % 2
        mean[1][t - 1] = (y[1][t - 1] + 9.0 * k) / (1 + k)
    rows += [(1, 5, None), (1, 6, float("nan")), (1, 7, INF)]  # missing beside a value: nothing
    rows = [r for r in rows if not (r[0] == 2 and r[1] in (4, 9, 33, 38, 41))]
    rows += [(2, 4, None), (2, 9, float("nan")), (2, 33, INF), (2, 38, -INF), (2, 41, None), (2, 41, float("nan"))]
    for t in (4, 9, 33, 38, 41):
        mean[2][t - 1] = np.nan
    rows += [(3, t, None if t % 2 else INF) for t in range(1, 45)]
    mean[3][:] = np.nan
    rows += [(None, t, 1.0 + t % 3) for t in range(1, 45)] + [(4, None, 5.0), (4, 0, 5.0), (4, 45, 5.0), (4, -3, 5.0)]
    return rows, mean


@pytest.mark.parametrize("strategy", sorted(st.STRATEGIES))
def test_all_strategies_mean_the_same(spark, strategy):
    rows, mean = odd_cells()
    cells = spark.createDataFrame([(*r, "x", 1) for r in rows], "series_id long, t int, y double, cells string, n_bar long").repartition(3)
    got = {r["series_id"]: r for r in st.monitor(cells, SPEC, strategy).collect()}
    assert sorted(got) == [1, 2, 3, 4]
    for i, y in mean.items():
        want, r = reference_series(y, SPEC), got[i]
        assert all(r[c] == want[c] for c in ("status", "n_bar", "total_bar", "first_break_t", "n_breaks")), (strategy, i)
        for c in ("magnitude_mosum", "magnitude_residual", "sigma"):
            assert r[c] == (None if want[c] is None else pytest.approx(want[c], rel=1e-9))
    assert st.monitor(cells.limit(0), SPEC, strategy).count() == 0


def test_pack_takes_the_mean_too(spark):
    rows, mean = odd_cells()
    packed = {r["series_id"]: r["y"] for r in st.pack(spark.createDataFrame(rows, "series_id long, t int, y double"), 44).collect()}
    assert sorted(packed) == [1, 2, 3, 4]
    for i, y in mean.items():
        assert [None if v is None else pytest.approx(v) for v in packed[i]] == [None if np.isnan(v) else v for v in y]


def test_stored_packed_rows_keep_a_null_id(spark):
    rows = [(None, [float(v) for v in range(44)]), (7, [INF if t == 3 else float(t % 7) for t in range(50)])]
    got = {r["series_id"]: r for r in st.monitor_packed_blocks(spark.createDataFrame(rows, "series_id long, y array<double>"), SPEC).collect()}
    assert set(got) == {None, 7} and got[7]["total_bar"] == 43


def test_grid_equals_single_runs_from_one_scan_and_one_exchange(spark):
    import re

    rows, _ = odd_cells()
    cells = spark.createDataFrame(rows, "series_id long, t int, y double")
    specs = {f"n{n}_k{k}": SPEC.with_(n=n, N=min(44, n + 9), k=k, solver=s) for n in (20, 25, 30, 35) for k, s in ((1, "cholesky"), (2, "pivot"), (1, "qr"))}
    grid = sweep.monitor_grid(cells, specs)
    plan = grid._jdf.queryExecution().executedPlan().toString()
    assert len(re.findall(r"\bExchange hashpartitioning", plan)) == 1 and plan.count("MapInArrow") == 1
    got = {(r["run"], r["series_id"]): r for r in grid.collect()}
    for name, spec in specs.items():
        for w in st.monitor(cells, spec).collect():
            r = got[name, w["series_id"]]
            assert r["first_break_t"] == w["first_break_t"] and r["status"] == w["status"]
            assert r["magnitude_mosum"] == (None if w["magnitude_mosum"] is None else pytest.approx(w["magnitude_mosum"], rel=1e-9))


def test_relational_plan_deals_once(spark):
    import re

    from trendwatch.sources import files

    rows, _ = odd_cells()
    cells = files.written(spark.createDataFrame(rows, "series_id long, t int, y double"), "cells")
    plan = st.monitor(cells, SPEC, "relational")._jdf.queryExecution().executedPlan().toString()
    assert len(re.findall(r"\bExchange hashpartitioning", plan)) == 1 and "Join" not in plan.replace("BroadcastHashJoin", "")


def test_axis(spark):
    rng = np.random.default_rng(3)
    axis = tuple(np.cumsum(rng.integers(1, 20, 44)).astype(float))
    spec = SPEC.with_(axis=axis, freq=60.0)
    cells = spark.createDataFrame([(1, t + 1, float(np.sin(2 * np.pi * axis[t] / 60) + 0.01 * axis[t] + 0.1 * rng.normal())) for t in range(44) if t % 9], "series_id long, t int, y double")
    y = np.full(44, np.nan)
    for r in cells.collect():
        y[r["t"] - 1] = r["y"]
    want = reference_series(y, spec)
    for strategy in st.STRATEGIES:
        r = st.monitor(cells, spec, strategy).first()
        assert r["sigma"] == pytest.approx(want["sigma"]) and r["n_breaks"] == want["n_breaks"] and want["sigma"] < 0.3
    for bad in (axis[:-1], (*axis[:-1], 0.0)):
        with pytest.raises(ValueError):
            SPEC.with_(axis=bad, freq=60.0)

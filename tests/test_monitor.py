"""The worked example, the readings that it tells apart, edge series, and agreement of all strategies."""

import math

import numpy as np
import pytest

from trendwatch.functions.design import design_arrays
from trendwatch.plans import kernels
from trendwatch.plans import strategies as st
from trendwatch.spec import MonitorSpec

GOLDEN = [1, 3, 2, 4, None, 9, None, 8]
SPEC = MonitorSpec(n=4, N=8, freq=4, k=0, bandwidth=2, lam=2.0)


def block(y, spec):
    return kernels.monitor_block(np.array([[np.nan if v is None else v for v in y]], float), spec)


def cells(spark, series):
    rows = [(i, t + 1, None if v is None else float(v)) for i, y in series.items() for t, v in enumerate(y)]
    return spark.createDataFrame(rows, "series_id long, t int, y double")


def test_worked_example():
    out = block(GOLDEN, SPEC)
    assert out["beta"][0] == pytest.approx([0.5, 0.8])
    assert out["sigma"][0] == pytest.approx(math.sqrt(0.9))
    assert out["mosum"][0, [5, 7]] == pytest.approx([2.108185, 2.529822], abs=1e-6)
    assert out["flags"][0, 4:].tolist() == [False, True, False, True]
    assert (out["first_break_t"][0], out["n_breaks"][0]) == (6, 2)
    assert out["magnitude_mosum"][0] == pytest.approx(2.319004, abs=1e-6)
    assert out["magnitude_residual"][0] == pytest.approx(2.4)


def test_window_reading():
    out = block(GOLDEN, SPEC.with_(window_rule="h_plus_1_terms"))
    assert out["mosum"][0, [5, 7]] == pytest.approx([1.633843, 2.687936], abs=1e-6)
    assert out["first_break_t"][0] == 8


def test_other_readings_differ():
    rng = np.random.default_rng(0)
    y = rng.normal(size=(1, 60))
    base = MonitorSpec(n=30, N=60, freq=12, k=1, lam=1.0)
    one = kernels.monitor_block(y, base)
    assert kernels.monitor_block(y, base.with_(sigma_rule="as_printed"))["sigma"][0] != one["sigma"][0]
    flipped = kernels.monitor_block(y, base.with_(residual_sign="fitted_minus_observed"))
    assert flipped["magnitude_mosum"][0] == pytest.approx(-one["magnitude_mosum"][0]) and (flipped["flags"] == one["flags"]).all()
    pos, n = np.arange(31, 61), np.array(30)
    rules = [kernels.bounds_of(pos, n, base.with_(log_rule=r)) for r in ("ratio_floor1", "ratio_floor0", "outer_ratio")]
    assert rules[0][0] == pytest.approx(1.0) and rules[1][0] < 1 and rules[2][0] < 1
    k0 = base.with_(k=0)
    assert kernels.monitor_block(y, k0)["sigma"][0] == pytest.approx(kernels.monitor_block(y, k0.with_(sigma_rule="as_printed"))["sigma"][0])


EDGE = MonitorSpec(n=30, N=44, freq=5, k=1, lam=1.0)


def edge_series():
    rng = np.random.default_rng(1)
    y = rng.normal(size=(12, 44)).round(3)
    out = {i: list(map(float, v)) for i, v in enumerate(y)}
    out[1] = [None] * 44
    out[2][:30] = [None] * 30
    out[3][:26] = [None] * 26  # as many as unknowns
    out[4][:25] = [None] * 25  # one more
    out[5] = [4.0] * 44
    out[6][30:] = [None] * 14
    out[7] = [v if t % 5 == 0 else None for t, v in enumerate(out[7])]
    out[8] = [float("nan") if t in (3, 35) else None if t in (4, 36) else v for t, v in enumerate(out[8])]
    out[9][:3] = out[9][41:] = [None] * 3
    return out


def as_rows(df):
    return {r["series_id"]: r for r in df.collect()}


@pytest.mark.parametrize("strategy", sorted(st.STRATEGIES))
def test_strategies_agree_on_edges(spark, strategy):
    got = as_rows(st.monitor(cells(spark, edge_series()), EDGE, strategy))
    X = design_arrays(EDGE)
    assert len(got) == 12
    for i, y in edge_series().items():
        code, n_bar, total, first, breaks, mm, mr, sg = kernels.monitor_one(np.array([np.nan if v is None else v for v in y], float), EDGE, X)
        r = got[i]
        assert (r["status"], r["n_bar"], r["total_bar"], r["first_break_t"], r["n_breaks"]) == (kernels.STATUS[code], n_bar, total, first or None, breaks), (strategy, i)
        for want, name in ((mm, "magnitude_mosum"), (mr, "magnitude_residual"), (sg, "sigma")):
            assert (r[name] is None) == bool(code) and (code or r[name] == pytest.approx(want, rel=1e-8, abs=1e-9))
    kinds = {r["status"] for r in got.values()}
    assert {"ok", "short_history", "no_monitoring", "singular", "zero_scale"} <= kinds


@pytest.mark.parametrize("h", [1, 30, 5])
@pytest.mark.parametrize("strategy", ["blocked", "relational", "packed_jvm"])
def test_fixed_bandwidths(spark, strategy, h):
    spec = EDGE.with_(bandwidth=h)
    got = as_rows(st.monitor(cells(spark, {0: edge_series()[0], 10: edge_series()[10]}), spec, strategy))
    for i in (0, 10):
        want = kernels.monitor_one(np.array(edge_series()[i]), spec, design_arrays(spec))
        assert got[i]["magnitude_mosum"] == pytest.approx(want[5]) and got[i]["n_breaks"] == want[4]


def test_shared_design_needs_complete_series(spark):
    full = {i: y for i, y in edge_series().items() if i in (0, 10, 11)}
    got, want = as_rows(st.monitor(cells(spark, full), EDGE, "shared_design")), as_rows(st.monitor(cells(spark, full), EDGE))
    assert all(got[i]["sigma"] == pytest.approx(want[i]["sigma"]) for i in full)
    with pytest.raises(Exception, match="complete series"):
        st.monitor(cells(spark, edge_series()), EDGE, "shared_design").collect()


def test_pack_round_trip(spark):
    c = cells(spark, edge_series())
    back = {(r[0], r[1]): r[2] for r in st.unpack(st.pack(c, 44)).collect()}
    want = {(i, t + 1): v for i, y in edge_series().items() for t, v in enumerate(y) if v is not None and v == v}
    assert back == want


def test_spec_is_checked():
    for bad in ({"n": 8}, {"k": 2}, {"lam": 0}, {"bandwidth": 1.5}, {"sigma_rule": "x"}, {"history_start": 9}):
        with pytest.raises(ValueError):
            SPEC.with_(**bad)

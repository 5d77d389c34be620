"""Step variants agree; properties of the method hold on random gappy blocks."""

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as hs

from trendwatch.functions.design import design_arrays
from trendwatch.operators import cost
from trendwatch.plans import kernels as k
from trendwatch.spec import MonitorSpec

SPEC = MonitorSpec(n=40, N=80, freq=12, k=2, lam=1.5)


def blockof(seed, rows=6, missing=0.4):
    rng = np.random.default_rng(seed)
    y = rng.normal(size=(rows, SPEC.N))
    y[rng.random(y.shape) < missing] = np.nan
    return y


def test_gram_variants():
    X = design_arrays(SPEC)[:, : SPEC.n]
    W = (~np.isnan(blockof(3)[:, : SPEC.n])).astype(float)
    want = np.array([X[:, w > 0] @ X[:, w > 0].T for w in W])
    for form in (k.gram_naive, k.gram_tiled, k.gram_outer_table):
        assert form(W, X) == pytest.approx(want, rel=1e-10, abs=1e-8)
    assert k.masked_cross(X[:2], X, W) == pytest.approx(want[:, :2], rel=1e-10, abs=1e-8)


@pytest.mark.parametrize("pivoting", [False, True])
def test_inverse(pivoting):
    G = k.products(blockof(4), design_arrays(SPEC), SPEC)[3]
    inv, least = k.invert_block(G, pivoting=pivoting)
    assert (least > 0).all()
    assert np.einsum("rab,rbc->rac", G, inv) == pytest.approx(np.broadcast_to(np.eye(SPEC.K), G.shape), abs=1e-6)


@settings(max_examples=25, deadline=None)
@given(hs.integers(0, 10_000), hs.floats(-3, 3), hs.floats(-0.1, 0.1), hs.floats(0.5, 4))
def test_properties(seed, level, slope, scale):
    y = blockof(seed)
    one = k.monitor_block(y, SPEC)
    ok = one["code"] == 0
    X = design_arrays(SPEC)
    hist = np.where(np.isnan(y), 0, one["resid"])[:, : SPEC.n]
    assert np.abs((hist @ X[:, : SPEC.n].T)[ok]).max(initial=0) < 1e-6  # residuals are orthogonal to the design
    t = np.arange(1, SPEC.N + 1)
    moved = k.monitor_block(y + level + slope * t + np.sin(2 * np.pi * t / SPEC.freq), SPEC)
    assert moved["mosum"][ok] == pytest.approx(one["mosum"][ok], abs=1e-6)
    grown = k.monitor_block(y * scale, SPEC)
    assert grown["mosum"][ok] == pytest.approx(one["mosum"][ok], abs=1e-8) and grown["sigma"][ok] == pytest.approx(scale * one["sigma"][ok])
    turned = k.monitor_block(-y, SPEC)
    assert (turned["flags"] == one["flags"]).all() and turned["magnitude_mosum"][ok] == pytest.approx(-one["magnitude_mosum"][ok])
    later = y.copy()
    later[:, 60:] += 5
    assert k.monitor_block(later, SPEC)["mosum"][:, :60] == pytest.approx(one["mosum"][:, :60])  # sequential
    stricter = k.monitor_block(y, SPEC.with_(lam=2.5))
    assert not (stricter["flags"] & ~one["flags"]).any()
    assert not one["flags"][:, : SPEC.n].any() and not one["flags"][np.isnan(y)].any()
    loop = np.array([k.monitor_one(v, SPEC, X)[5] for v in y])
    assert loop[ok] == pytest.approx(one["magnitude_mosum"][ok])


def test_costs():
    assert cost.flops_gram(16384, 512, 8) == 4 * 16384 * 512 * 64
    assert cost.flops_inverse(16384, 8) == 6 * 16384 * 512
    assert cost.traffic("flat_padded", 10, 10, 8) / cost.traffic("tiled", 10, 10, 8) == pytest.approx(30)
    assert cost.traffic("flat_filtered", 10, 10, 8) / cost.traffic("tiled", 10, 10, 8) == pytest.approx(45)
    assert cost.reuse_factor("inverse", 8) == 24

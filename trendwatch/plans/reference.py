"""An independent reference for one series, by least squares: what all strategies are measured against.

Nothing here is shared with the batched kernels or the relational plan but the parameters: the season is built anew, the
fit is a library's singular-value least squares on columns of unit length, sums are taken window by window.
"""

from __future__ import annotations

import math

import numpy as np

from trendwatch.spec import MonitorSpec


def _row(when: float, spec: MonitorSpec) -> list[float]:
    out = [1.0, when] if spec.trend else [1.0]
    for j in range(1, spec.k + 1):
        out += [math.sin(2 * math.pi * j * when / spec.freq), math.cos(2 * math.pi * j * when / spec.freq)]
    return out


def _limit(p: int, n_bar: int, spec: MonitorSpec) -> float:
    if spec.boundary == "constant":
        return spec.lam
    if spec.log_rule == "outer_ratio":
        return spec.lam * math.sqrt(max(1.0, math.log(p)) / n_bar)
    return spec.lam * math.sqrt(max(1.0 if spec.log_rule == "ratio_floor1" else 0.0, math.log(p / n_bar)))


def reference_series(y: np.ndarray, spec: MonitorSpec) -> dict:
    """Everything the monitor says of one series (gaps are NaN): the summary's values, ``beta``, and ``paths``, a list of
    (t, position, residual, moving sum, bound, flag) over the monitoring part."""
    times = [t for t in range(spec.history_start, spec.N + 1) if math.isfinite(y[t - 1])]
    past = [t for t in times if t <= spec.n]
    out = {"status": "ok", "n_bar": len(past), "total_bar": len(times), "first_break_t": None, "n_breaks": 0, "magnitude_mosum": None, "magnitude_residual": None, "sigma": None, "beta": None, "paths": []}
    if len(past) <= spec.K:
        return out | {"status": "short_history"}
    if len(times) == len(past):
        return out | {"status": "no_monitoring"}
    when = spec.axis or range(1, spec.N + 1)
    A = np.array([_row(when[t - 1], spec) for t in past])
    unit = np.linalg.norm(A, axis=0)
    unit[unit == 0] = 1.0
    # the least eliminated pivot of the scaled Gram matrix is the least squared distance of a column to those before it
    left = [1.0] + [float(np.sum((A[:, c] / unit[c] - A[:, :c] @ np.linalg.lstsq(A[:, :c], A[:, c] / unit[c], rcond=None)[0]) ** 2)) for c in range(1, spec.K)]
    if min(left) <= spec.singular_tol:
        return out | {"status": "singular"}
    values = np.array([y[t - 1] for t in times])
    beta = np.linalg.lstsq(A / unit, values[: len(past)], rcond=None)[0] / unit
    resid = values - np.array([_row(when[t - 1], spec) for t in times]) @ beta
    if spec.residual_sign != "observed_minus_fitted":
        resid = -resid
    n_bar = len(past)
    ssr = math.fsum(r * r for r in resid[:n_bar])
    if ssr <= 1e-20 * math.fsum(v * v for v in values[:n_bar]):
        return out | {"status": "zero_scale"}
    sigma = math.sqrt(ssr / (n_bar - spec.K if spec.sigma_rule == "residual_dof" else (n_bar - 2) * (spec.k + 1)))
    width = spec.h(n_bar) + (1 if spec.window_rule == "h_plus_1_terms" else 0)
    for p in range(n_bar + 1, len(times) + 1):
        m = math.fsum(resid[max(0, p - width) : p]) / (sigma * math.sqrt(n_bar))
        b = _limit(p, n_bar, spec)
        out["paths"].append((times[p - 1], p, float(resid[p - 1]), m, b, abs(m) > b))
    hits = [x[0] for x in out["paths"] if x[5]]
    mean = lambda k: math.fsum(x[k] for x in out["paths"]) / len(out["paths"])
    return out | {"first_break_t": hits[0] if hits else None, "n_breaks": len(hits), "magnitude_mosum": mean(3), "magnitude_residual": mean(2), "sigma": sigma, "beta": [float(v) for v in beta]}

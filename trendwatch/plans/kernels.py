"""Batched kernels over a block of R series padded to N times (NaN = missing), each step vectorised over the block.

The masked Gram product is one matrix product of the validity mask with a table of all pairwise regressor products,
made once for each date and shared by all series; the untiled and the two-way tiled forms are kept for comparison.
"""

from __future__ import annotations

import os

for _v in ("OMP_NUM_THREADS", "OPENBLAS_NUM_THREADS", "MKL_NUM_THREADS"):  # one thread a worker: tasks are the parallelism
    os.environ.setdefault(_v, "1")

import numpy as np  # noqa: E402

from trendwatch.functions.design import design_arrays  # noqa: E402
from trendwatch.spec import MonitorSpec  # noqa: E402

STATUS = ("ok", "short_history", "no_monitoring", "singular", "zero_scale")


def pairs(K: int) -> tuple[np.ndarray, np.ndarray]:
    return np.triu_indices(K)


def outer_table(X: np.ndarray) -> np.ndarray:
    """n x K(K+1)/2 products of regressors, one row a date."""
    a, b = pairs(len(X))
    return (X[a] * X[b]).T.copy()


def unpack(tri: np.ndarray, K: int) -> np.ndarray:
    a, b = pairs(K)
    out = np.empty((len(tri), K, K))
    out[:, a, b] = tri
    out[:, b, a] = tri
    return out


def gram_outer_table(W: np.ndarray, X: np.ndarray) -> np.ndarray:
    """Products hoisted over the series: one dense product for the whole block."""
    return unpack(W @ outer_table(X), len(X))


def gram_naive(W: np.ndarray, X: np.ndarray) -> np.ndarray:
    """Series by series on its own valid columns."""
    return np.array([X[:, w] @ X[:, w].T for w in W.astype(bool)]).reshape(len(W), len(X), len(X))


def gram_tiled(W: np.ndarray, X: np.ndarray, tile: int = 4) -> np.ndarray:
    """Tiles over both matrix axes; the mask is read anew for each tile."""
    K = len(X)
    out = np.empty((len(W), K, K))
    for a in range(0, K, tile):
        for b in range(0, K, tile):
            prod = X[a : a + tile, None, :] * X[None, b : b + tile, :]
            out[:, a : a + tile, b : b + tile] = np.tensordot(W, prod, axes=(1, 2))
    return out


def masked_cross(A: np.ndarray, B: np.ndarray, W: np.ndarray) -> np.ndarray:
    """The general product of two different shared matrices under each series' mask."""
    return np.tensordot(W, A[:, None, :] * B[None, :, :], axes=(1, 2))


def masked_cross_frame(packed, spec: MonitorSpec, left: list[int], right: list[int]):
    """``series_id, a, b, v``: ``masked_cross`` of two choices of regressors over packed series' histories."""
    import pyarrow as pa

    from trendwatch.plans.strategies import _blocks

    def run(batches):
        X = design_arrays(spec)[:, : spec.n]
        for b in batches:
            for ids, Y in _blocks(b, spec.N):
                W = products(Y, design_arrays(spec), spec, lambda w, x: None)[0][:, : spec.n]
                G = masked_cross(X[left], X[right], W)
                r, a, c = (x.ravel() for x in np.indices(G.shape))
                yield pa.RecordBatch.from_arrays([ids.take(pa.array(r)), pa.array(a.astype(np.int32)), pa.array(c.astype(np.int32)), pa.array(G.ravel())], ["series_id", "a", "b", "v"])

    return packed.mapInArrow(run, "series_id long, a int, b int, v double")


def _scaled(G: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    d = np.sqrt(np.maximum(np.einsum("rii->ri", G), 1e-300))
    return G / (d[:, :, None] * d[:, None, :]), d


def invert_block(G: np.ndarray, rotate: bool = True, pivoting: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """(inverses, least pivots): K vectorised elimination steps over the whole block, scaled to unit diagonal.

    Rotating: the pivot row is always the first and moves to the bottom. ``pivoting`` swaps up the largest entry.
    """
    S, d = _scaled(G)
    R, K, _ = S.shape
    m = np.concatenate([S, np.broadcast_to(np.eye(K), S.shape)], axis=2)
    least, rows = np.full(R, np.inf), np.arange(R)
    for q in range(K):
        if pivoting:
            best = np.abs(m[:, : K - q, q]).argmax(axis=1)
            m[rows, 0], m[rows, best] = m[rows, best].copy(), m[rows, 0].copy()
        p = m[:, 0, q]
        least = np.minimum(least, np.abs(p) if pivoting else p)
        with np.errstate(all="ignore"):
            top = m[:, 0] / np.where(np.abs(p) < 1e-300, np.nan, p)[:, None]
        rest = m[:, 1:] - m[:, 1:, q, None] * top[:, None, :]
        m = np.concatenate([rest, top[:, None, :]], axis=1)
    return m[:, :, K:] / (d[:, :, None] * d[:, None, :]), least


def solve_block(G: np.ndarray, r: np.ndarray, spec: MonitorSpec, Xh: np.ndarray | None = None, Yh: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """(beta, fine). A bad row gets a harmless system, so one series never spoils its block."""
    R, K = r.shape
    if spec.solver == "qr":
        beta, fine = np.zeros((R, K)), np.zeros(R, bool)
        for i in range(R):
            v = ~np.isnan(Yh[i])
            if v.sum() > K:
                q, t = np.linalg.qr(Xh[:, v].T / np.linalg.norm(Xh[:, v].T, axis=0))
                fine[i] = (np.diag(t) ** 2).min() > spec.singular_tol
                if fine[i]:
                    beta[i] = np.linalg.solve(t, q.T @ Yh[i, v]) / np.linalg.norm(Xh[:, v].T, axis=0)
        return beta, fine
    if spec.solver in ("pivot", "rotate_no_pivot"):
        inv, least = invert_block(G, pivoting=spec.solver == "pivot")
        fine = np.isfinite(inv).all(axis=(1, 2)) & (least > spec.singular_tol)
        return np.einsum("rab,rb->ra", np.where(fine[:, None, None], inv, 0.0), r), fine
    S, d = _scaled(G)
    L, least = np.zeros_like(S), np.full(R, np.inf)
    for j in range(K):
        p = S[:, j, j] - (L[:, j, :j] ** 2).sum(axis=1)
        least = np.minimum(least, p)
        root = np.sqrt(np.where(p > spec.singular_tol, p, 1.0))
        L[:, j, j] = root
        if j + 1 < K:
            L[:, j + 1 :, j] = (S[:, j + 1 :, j] - np.einsum("rak,rk->ra", L[:, j + 1 :, :j], L[:, j, :j])) / root[:, None]
    fine = least > spec.singular_tol
    z = r / d
    for j in range(K):
        z[:, j] = (z[:, j] - np.einsum("rk,rk->r", L[:, j, :j], z[:, :j])) / L[:, j, j]
    for j in reversed(range(K)):
        z[:, j] = (z[:, j] - np.einsum("rk,rk->r", L[:, j + 1 :, j], z[:, j + 1 :])) / L[:, j, j]
    return z / d, fine


def products(Y: np.ndarray, X: np.ndarray, spec: MonitorSpec, gram=gram_outer_table) -> tuple[np.ndarray, ...]:
    """(valid mask, n_bar, total_bar, Gram, right-hand side); only the history slice enters the products."""
    W = (~np.isnan(Y)).astype(float)
    W[:, : spec.history_start - 1] = 0
    Y0 = np.where(W > 0, Y, 0.0)
    n = spec.n
    return W, W[:, :n].sum(1).astype(int), W.sum(1).astype(int), gram(W[:, :n], X[:, :n]), Y0[:, :n] @ X[:, :n].T


def sums_by_end(Y: np.ndarray, X: np.ndarray, ends: list[int], start: int = 1) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """(Gram, right-hand side) of every history end from one pass over the dates: sums are additive, so each end adds the
    dates since the end before it."""
    K = len(X)
    W = (~np.isnan(Y)).astype(float)
    W[:, : start - 1] = 0
    Y0, table = np.where(W > 0, Y, 0.0), outer_table(X)
    tri, rhs, at, out = np.zeros((len(Y), table.shape[1])), np.zeros((len(Y), K)), 0, {}
    for n in sorted(set(ends)):
        tri = tri + W[:, at:n] @ table[at:n]
        rhs = rhs + Y0[:, at:n] @ X[:, at:n].T
        out[n], at = (unpack(tri, K), rhs), n
    return out


def bandwidths(n_bar: np.ndarray, spec: MonitorSpec) -> np.ndarray:
    raw = np.full(len(n_bar), int(spec.bandwidth)) if spec.bandwidth > 1 or isinstance(spec.bandwidth, int) else np.floor(n_bar * spec.bandwidth + 1e-9).astype(int)
    return np.maximum(1, np.minimum(n_bar, raw))


def bounds_of(pos: np.ndarray, n_bar: np.ndarray, spec: MonitorSpec) -> np.ndarray:
    if spec.boundary == "constant":
        return np.full(np.broadcast(pos, n_bar).shape, float(spec.lam))
    with np.errstate(all="ignore"):
        ratio = pos / np.maximum(n_bar, 1)
        log = {"ratio_floor1": np.maximum(1.0, np.log(ratio)), "ratio_floor0": np.maximum(0.0, np.log(ratio)), "outer_ratio": np.maximum(1.0, np.log(pos)) / np.maximum(n_bar, 1)}[spec.log_rule]
    return spec.lam * np.sqrt(log)


def monitor_block(Y: np.ndarray, spec: MonitorSpec, gram=gram_outer_table, fitted: tuple[np.ndarray, np.ndarray] | None = None) -> dict[str, np.ndarray]:
    """The whole monitor on an R x N block; ``fitted`` skips the fit with given (beta, fine)."""
    X = design_arrays(spec)
    R, N, K = len(Y), spec.N, spec.K
    W, n_bar, total, G, r = products(Y, X, spec, gram) if fitted is None else (*products(Y, X, spec, lambda w, x: np.zeros((len(w), 0, 0)))[:3], None, None)
    beta, fine = solve_block(G, r, spec, X[:, : spec.n], np.where(W > 0, Y, np.nan)[:, : spec.n]) if fitted is None else fitted
    fine = fine & (n_bar > K)
    beta = np.where(fine[:, None], beta, 0.0)
    E = np.where(W > 0, Y - beta @ X, 0.0)
    if spec.residual_sign != "observed_minus_fitted":
        E = -E
    hist = E[:, : spec.n]
    ssr, size = (hist * hist).sum(1), np.where(W > 0, Y, 0.0)[:, : spec.n]
    dof = np.maximum(n_bar - K if spec.sigma_rule == "residual_dof" else (n_bar - 2) * (spec.k + 1), 1)
    sigma = np.where(ssr > 1e-20 * (size * size).sum(1), np.sqrt(ssr / dof), 0.0)
    pos = W.cumsum(1).astype(int)
    valid, row = W > 0, np.arange(R)
    packed = np.zeros((R, N + 1))  # prefix sums of residuals by filtered position
    rr, tt = np.nonzero(valid)
    packed[rr, pos[rr, tt]] = E[rr, tt]
    packed = packed.cumsum(1)
    h = bandwidths(n_bar, spec) + spec.extra_term
    low = np.maximum(pos - h[:, None], 0)
    moving = np.take_along_axis(packed, pos, 1) - np.take_along_axis(packed, low, 1)
    after = valid & (pos > n_bar[:, None])
    with np.errstate(all="ignore"):
        mosum = np.where(after, moving / (sigma * np.sqrt(n_bar))[:, None], 0.0)
        bound = bounds_of(pos, n_bar[:, None], spec)
    code = np.select([n_bar <= K, total == n_bar, ~fine, sigma == 0], [1, 2, 3, 4], 0)
    ok = code == 0
    flags = after & (np.abs(mosum) > bound) & ok[:, None]
    many = np.maximum(after.sum(1), 1)
    first = np.where(flags.any(1), flags.argmax(1) + 1, 0)
    return {
        "code": code, "n_bar": n_bar, "total_bar": total, "first_break_t": first, "n_breaks": flags.sum(1), "magnitude_mosum": np.where(ok, np.where(after, mosum, 0).sum(1) / many, np.nan),
        "magnitude_residual": np.where(ok, np.where(after, E, 0).sum(1) / many, np.nan), "sigma": np.where(ok, sigma, np.nan), "beta": beta, "flags": flags, "mosum": mosum, "bound": bound, "resid": E, "pos": pos, "fine": fine, "row": row,
    }


def monitor_one(y: np.ndarray, spec: MonitorSpec, X: np.ndarray, beta: np.ndarray | None = None, fine: bool = False) -> tuple:
    """One series by plain loops: what the batched form replaces. With ``beta`` only the steps after the products."""
    K, n = spec.K, spec.n
    keep = [t for t in range(spec.history_start - 1, spec.N) if not np.isnan(y[t])]
    n_bar, total = sum(t < n for t in keep), len(keep)
    if n_bar <= K:
        return 1, n_bar, total, 0, 0, np.nan, np.nan, np.nan
    if total == n_bar:
        return 2, n_bar, total, 0, 0, np.nan, np.nan, np.nan
    if beta is None:
        A = X[:, keep[:n_bar]]
        d = np.linalg.norm(A, axis=1)
        d[d == 0] = 1
        q, t = np.linalg.qr((A / d[:, None]).T)
        fine = bool((np.diag(t) ** 2).min() > spec.singular_tol)
        beta = np.linalg.solve(t, q.T @ y[keep[:n_bar]]) / d if fine else None
    if not fine:
        return 3, n_bar, total, 0, 0, np.nan, np.nan, np.nan
    e = [y[t] - float(beta @ X[:, t]) for t in keep]
    if spec.residual_sign != "observed_minus_fitted":
        e = [-v for v in e]
    ssr, size = sum(v * v for v in e[:n_bar]), sum(y[t] ** 2 for t in keep[:n_bar])
    if ssr <= 1e-20 * size:
        return 4, n_bar, total, 0, 0, np.nan, np.nan, np.nan
    sigma = (ssr / (n_bar - K if spec.sigma_rule == "residual_dof" else (n_bar - 2) * (spec.k + 1))) ** 0.5
    h, first, breaks, sums = spec.h(n_bar) + spec.extra_term, 0, 0, 0.0
    for p in range(n_bar + 1, total + 1):
        m = sum(e[max(0, p - h) : p]) / (sigma * n_bar**0.5)
        sums += m
        if abs(m) > float(bounds_of(np.float64(p), np.int64(n_bar), spec)):
            breaks += 1
            first = first or keep[p - 1] + 1
    after = total - n_bar
    return 0, n_bar, total, first, breaks, sums / after, sum(e[n_bar:]) / after, sigma

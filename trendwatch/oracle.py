"""The monitor as one SQL statement, unrolled from a spec, for the independent check in another engine."""

from __future__ import annotations

import math

from trendwatch.sources.cubes import Cube, cube_definitions
from trendwatch.spec import MonitorSpec


def cells_sql(cube: str | Cube) -> str:
    c = cube_definitions()[cube] if isinstance(cube, str) else cube
    source = "orders JOIN customer ON o_custkey = c_custkey" if c.source == "orders_customer" else c.source
    return f"""cells AS (
  SELECT series_id, t, {c.agg}(y) AS y FROM (SELECT CAST({c.series} AS BIGINT) AS series_id, {c.t_sql} AS t, {c.value} AS y FROM {source}) q
  WHERE t BETWEEN 1 AND {c.N} GROUP BY series_id, t)"""


def monitor_ctes(spec: MonitorSpec, cells: str, axis: str = "i") -> str:
    """CTEs cells, design, sums, m0..mK (elimination), fits, resid, scaled, paths, counts, summary. ``axis`` says in SQL where
    time ``i`` lies."""
    K = spec.K
    xs = ["CAST(1 AS DOUBLE)"] + ([f"CAST({axis} AS DOUBLE)"] if spec.trend else [])
    for j in range(1, spec.k + 1):
        xs += [f"{f}({2 * math.pi * j!r} * {axis} / {float(spec.freq)!r})" for f in ("sin", "cos")]
    out = [cells, "design AS (SELECT CAST(i AS INT) AS t, " + ", ".join(f"{x} AS x{a}" for a, x in enumerate(xs)) + f" FROM range(1, {spec.N + 1}) r(i))"]
    grams = ", ".join(f"sum(x{a} * x{b}) AS m{a}_{b}" for a in range(K) for b in range(K))
    out.append(f"sums AS (SELECT series_id, count(*) AS n_bar, {grams}, " + ", ".join(f"sum(x{a} * y) AS m{a}_{K}" for a in range(K)) + f" FROM cells JOIN design USING (t) WHERE t BETWEEN {spec.history_start} AND {spec.n} GROUP BY series_id)")
    out.append("e0 AS (SELECT *, " + ", ".join(f"m{a}_{a} AS d{a}" for a in range(K)) + ", CAST(1e300 AS DOUBLE) AS least FROM sums)")
    for q in range(K):
        new = [(f"m{a}_{b} - m{a}_{q} * m{q}_{b} / nullif(m{q}_{q}, 0)" if a != q else f"m{q}_{b} / nullif(m{q}_{q}, 0)") + f" AS m{a}_{b}" for a in range(K) for b in range(K + 1)]
        out.append(f"e{q + 1} AS (SELECT series_id, n_bar, " + ", ".join(f"d{a}" for a in range(K)) + f", least(least, m{q}_{q} / d{q}) AS least, " + ", ".join(new) + f" FROM e{q} WHERE n_bar > {K})")
    out.append(f"fits AS (SELECT series_id, n_bar, " + ", ".join(f"m{a}_{K} AS b{a}" for a in range(K)) + f" FROM e{K} WHERE least > {spec.singular_tol!r})")
    fitted = " + ".join(f"b{a} * x{a}" for a in range(K))
    sign = "" if spec.residual_sign == "observed_minus_fitted" else "-"
    out.append(f"resid AS (SELECT series_id, t, y, n_bar, {fitted} AS fitted, {sign}(y - ({fitted})) AS resid, row_number() OVER (PARTITION BY series_id ORDER BY t) AS pos FROM cells JOIN fits USING (series_id) JOIN design USING (t) WHERE t BETWEEN {spec.history_start} AND {spec.N})")
    dof = f"(n_bar - {K})" if spec.sigma_rule == "residual_dof" else f"((n_bar - 2) * {spec.k + 1})"
    h = f"{int(spec.bandwidth)}" if spec.bandwidth > 1 or isinstance(spec.bandwidth, int) else f"CAST(floor(n_bar * {float(spec.bandwidth)!r} + 1e-9) AS INT)"
    ssr, size = "sum(CASE WHEN pos <= n_bar THEN resid * resid END) OVER (PARTITION BY series_id)", "sum(CASE WHEN pos <= n_bar THEN y * y END) OVER (PARTITION BY series_id)"
    out.append(f"scaled AS (SELECT *, CASE WHEN {ssr} > 1e-20 * {size} THEN sqrt({ssr} / {dof}) ELSE 0.0 END AS sigma, sum(resid) OVER (PARTITION BY series_id ORDER BY pos ROWS UNBOUNDED PRECEDING) AS cum, pos - greatest(1, least(n_bar, {h})) - {spec.extra_term} AS back FROM resid)")
    lam = f"{float(spec.lam)!r}"
    ratio = "CAST(a.pos AS DOUBLE) / a.n_bar"
    bound = lam if spec.boundary == "constant" else lam + " * sqrt(" + {"ratio_floor1": f"greatest(1.0, ln({ratio}))", "ratio_floor0": f"greatest(0.0, ln({ratio}))", "outer_ratio": "greatest(1.0, ln(CAST(a.pos AS DOUBLE))) / a.n_bar"}[spec.log_rule] + ")"
    out.append(f"raw AS (SELECT a.*, CASE WHEN a.pos > a.n_bar THEN (a.cum - coalesce(b.cum, 0.0)) / nullif(a.sigma * sqrt(a.n_bar), 0.0) END AS mosum, CASE WHEN a.pos > a.n_bar THEN {bound} END AS bound FROM scaled a LEFT JOIN scaled b ON a.series_id = b.series_id AND a.back = b.pos)")
    out.append("paths AS (SELECT *, CAST(coalesce(abs(mosum) > bound, false) AS INT) AS is_break FROM raw)")
    out.append(f"counts AS (SELECT series_id, count(CASE WHEN t BETWEEN {spec.history_start} AND {spec.n} THEN 1 END) AS n_bar, count(CASE WHEN t BETWEEN {spec.history_start} AND {spec.N} THEN 1 END) AS total_bar FROM cells GROUP BY series_id)")
    out.append("agg AS (SELECT series_id, min(CASE WHEN is_break = 1 THEN t END) AS first_break_t, CAST(sum(is_break) AS INT) AS n_breaks, avg(mosum) AS magnitude_mosum, avg(CASE WHEN pos > n_bar THEN resid END) AS magnitude_residual, max(sigma) AS sigma FROM paths GROUP BY series_id)")
    out.append(
        f"""stated AS (SELECT c.series_id, c.n_bar, c.total_bar, first_break_t AS f_t, n_breaks AS n_b, magnitude_mosum AS mm, magnitude_residual AS mr, sigma AS sg,
  CASE WHEN c.n_bar <= {K} THEN 'short_history' WHEN c.total_bar = c.n_bar THEN 'no_monitoring' WHEN f.series_id IS NULL THEN 'singular' WHEN sigma = 0 THEN 'zero_scale' ELSE 'ok' END AS status
  FROM counts c LEFT JOIN fits f ON c.series_id = f.series_id LEFT JOIN agg g ON c.series_id = g.series_id)"""
    )
    ok = lambda c, name: f"CASE WHEN status = 'ok' THEN {c} END AS {name}"
    out.append(f"summary AS (SELECT series_id, status, n_bar, total_bar, {ok('f_t', 'first_break_t')}, coalesce(CASE WHEN status = 'ok' THEN n_b END, 0) AS n_breaks, {ok('mm', 'magnitude_mosum')}, {ok('mr', 'magnitude_residual')}, {ok('sg', 'sigma')} FROM stated)")
    return ",\n".join(out)


def monitor_sql(spec: MonitorSpec, cells: str, select: str, axis: str = "i") -> str:
    return f"WITH {monitor_ctes(spec, cells, axis)}\n{select}"

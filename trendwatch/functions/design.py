"""Season-trend design, boundary and read-outs as column expressions."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trendwatch.spec import MonitorSpec


def regressors(t: Column, k: int, freq: float, trend: bool = True) -> list[Column]:
    """1, t, and a sine and a cosine for each harmonic, at the original time or its place on the axis (never at the filtered
    position)."""
    out = [F.lit(1.0)] + ([t.cast("double")] if trend else [])
    for j in range(1, k + 1):
        angle = F.lit(2 * math.pi * j) * t / F.lit(float(freq))
        out += [F.sin(angle), F.cos(angle)]
    return out


def season_trend(spark: SparkSession, spec: MonitorSpec) -> DataFrame:
    """``t, x0 .. x(K-1)`` for t = 1..N: N rows, a proven bound for broadcasting."""
    t = spark.range(1, spec.N + 1).select(F.col("id").cast("int").alias("t"))
    at = F.col("t") if spec.axis is None else F.element_at(F.from_json(F.lit(str([float(v) for v in spec.axis])), "array<double>"), F.col("t"))
    return t.select("t", *[c.alias(f"x{i}") for i, c in enumerate(regressors(at, spec.k, spec.freq, spec.trend))])


def design_arrays(spec: MonitorSpec) -> np.ndarray:
    """The same design as a K x N matrix on the driver."""
    t = np.arange(1, spec.N + 1, dtype=float) if spec.axis is None else np.array(spec.axis[: spec.N], float)
    rows = [np.ones_like(t)] + ([t] if spec.trend else [])
    for j in range(1, spec.k + 1):
        rows += [np.sin(2 * np.pi * j * t / spec.freq), np.cos(2 * np.pi * j * t / spec.freq)]
    return np.array(rows)


def log_plus(x: Column, floor: float = 1.0) -> Column:
    return F.greatest(F.lit(floor), F.ln(x))


def boundary(pos: Column, n_bar: Column, spec: MonitorSpec) -> Column:
    if callable(spec.boundary):
        return spec.boundary(pos, n_bar)
    if spec.boundary == "constant":
        return F.lit(float(spec.lam))
    ratio = pos.cast("double") / F.nullif(n_bar.cast("double"), F.lit(0.0))
    value = {"ratio_floor1": log_plus(ratio), "ratio_floor0": log_plus(ratio, 0.0), "outer_ratio": log_plus(pos.cast("double")) / F.nullif(n_bar.cast("double"), F.lit(0.0))}[spec.log_rule]
    return F.lit(float(spec.lam)) * F.sqrt(value)


def amplitude_phase(beta: Column, k: int, trend: bool = True) -> list[tuple[Column, Column]]:
    """(amplitude, phase) of each harmonic from its sine and cosine coefficients."""
    first = 1 + int(trend)
    pair = lambda j: (beta[first + 2 * j], beta[first + 2 * j + 1])
    return [(F.hypot(a, b), F.atan2(b, a)) for a, b in map(pair, range(k))]

"""Parameters of the season-trend monitor."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace


@dataclass(frozen=True)
class MonitorSpec:
    """History is t = 1..n, monitoring t = n+1..N.

    ``bandwidth``: observations in a moving sum, or a fraction of the valid history (then at least 1, at most n_bar).
    The rules choose between readings of the method: residual degrees of freedom n - K or the grouping (n-2)(k+1);
    h or h+1 terms in a moving sum; observed minus fitted or its negative; log_+(x) as max(1, ln x) or max(0, ln x) of
    the ratio t/n, or max(1, ln t)/n.
    ``axis``: where each t = 1..N lies in time, in the unit of ``freq`` (elapsed days of dates that come irregularly); the
    trend and the season are taken there. Without it the dates are evenly spaced and t itself is taken.
    """

    n: int
    N: int
    freq: float
    k: int = 3
    bandwidth: float = 0.25
    lam: float = 2.5
    trend: bool = True
    history_start: int = 1
    sigma_rule: str = "residual_dof"
    window_rule: str = "h_terms"
    residual_sign: str = "observed_minus_fitted"
    log_rule: str = "ratio_floor1"
    boundary: str | Callable = "root_log"
    solver: str = "cholesky"
    singular_tol: float = 1e-10
    axis: tuple[float, ...] | None = None

    @property
    def K(self) -> int:
        return 1 + int(self.trend) + 2 * self.k

    @property
    def extra_term(self) -> int:
        return int(self.window_rule == "h_plus_1_terms")

    def h(self, n_bar: int) -> int:
        raw = int(self.bandwidth) if self.bandwidth > 1 or isinstance(self.bandwidth, int) else int(self.bandwidth * n_bar + 1e-9)
        return max(1, min(n_bar, raw))

    def validate(self) -> MonitorSpec:
        choices = {
            "sigma_rule": ("residual_dof", "as_printed"), "window_rule": ("h_terms", "h_plus_1_terms"), "residual_sign": ("observed_minus_fitted", "fitted_minus_observed"),
            "log_rule": ("ratio_floor1", "ratio_floor0", "outer_ratio"), "solver": ("cholesky", "pivot", "rotate_no_pivot", "qr"),
        }
        for name, allowed in choices.items():
            if getattr(self, name) not in allowed:
                raise ValueError(f"{name} must be one of {allowed}")
        if not 1 <= self.n < self.N or self.k < 0 or self.lam <= 0 or not 1 <= self.history_start <= self.n:
            raise ValueError("need 1 <= history_start <= n < N, k >= 0 and a positive boundary factor")
        if self.axis is not None and (len(self.axis) < self.N or any(b <= a for a, b in zip(self.axis, self.axis[1:]))):
            raise ValueError("axis needs a place for each of the N times, in rising order")
        if self.axis is None and float(self.freq).is_integer() and 2 * self.k >= self.freq:
            raise ValueError("harmonics need 2k < freq: else a sine vanishes on integer times")
        if not (0 < self.bandwidth <= 1 or self.bandwidth >= 1 and float(self.bandwidth).is_integer()):
            raise ValueError("bandwidth is a fraction in (0, 1] or a whole number of observations")
        if not callable(self.boundary) and self.boundary not in ("root_log", "constant"):
            raise ValueError("boundary is 'root_log', 'constant' or a function of (pos, n_bar) columns")
        return self

    def with_(self, **changes) -> MonitorSpec:
        return replace(self, **changes).validate()


def resolve_spec(spec: MonitorSpec, monitor_start_t: int, last_t: int) -> MonitorSpec:
    """History ends just before the monitoring start; monitoring ends at the last observed time."""
    return spec.with_(n=monitor_start_t - 1, N=last_t)

"""Many monitors over one cube: other periods, histories, harmonics."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from trendwatch.functions.design import design_arrays, season_trend
from trendwatch.operators import monitor as rel
from trendwatch.plans import kernels
from trendwatch.plans.strategies import SUMMARY, _blocks, _summary_batch, monitor, pack_sparse
from trendwatch.spec import MonitorSpec


def _design_of(spec: MonitorSpec) -> tuple:
    return spec.k, spec.freq, spec.trend, spec.history_start, spec.axis


def monitor_grid(cells: DataFrame, specs: dict[str, MonitorSpec], strategy: str = "blocked") -> DataFrame:
    """The summaries of all specs, tagged ``run``. The blocked strategy packs once, up to the longest run's end, and each
    block goes through all specs; runs that differ only in where the history ends share their sums (``sums_by_end``).
    Other strategies run once a spec."""
    if strategy != "blocked":
        return reduce(DataFrame.unionByName, [monitor(cells, s, strategy).withColumn("run", F.lit(name)) for name, s in specs.items()])
    return monitor_grid_packed(pack_sparse(cells, max(s.N for s in specs.values())), specs)


def monitor_grid_packed(packed: DataFrame, specs: dict[str, MonitorSpec]) -> DataFrame:
    """All specs over stored packed (dense or sparse) series: one map."""
    most, designs = max(s.validate().N for s in specs.values()), defaultdict(list)
    for name, s in specs.items():
        designs[_design_of(s)].append((name, s))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for ids, Y in _blocks(b, most):
                for group in designs.values():
                    widest = max((s for _, s in group), key=lambda s: s.n)
                    sums = kernels.sums_by_end(Y[:, : widest.n], design_arrays(widest)[:, : widest.n], [s.n for _, s in group], widest.history_start)
                    for name, s in group:
                        fitted = kernels.solve_block(*sums[s.n], s) if s.solver != "qr" else None
                        out = _summary_batch(ids, kernels.monitor_block(Y[:, : s.N], s, fitted=fitted))
                        yield out.append_column("run", pa.array([name] * len(Y), pa.string()))

    return packed.mapInArrow(run, f"{SUMMARY}, run string")


def periods(starts: list[int], length: int, base: MonitorSpec) -> dict[str, MonitorSpec]:
    """Monitoring periods of ``length`` that start at each of ``starts``; history is all before."""
    return {f"t{s}": base.with_(n=s - 1, N=min(s - 1 + length, base.N)) for s in starts}


def cumulative_sums(cells: DataFrame, spec: MonitorSpec, starts: list[int]) -> DataFrame:
    """Gram and right-hand sides of every history end from one scan: sums are additive over dates, so they are taken by
    (series, period) and then run up over periods. Rows ``series_id, start`` and the columns of ``masked_sums``."""
    K = spec.K
    design = F.broadcast(season_trend(cells.sparkSession, spec))
    cut = sorted(starts)
    period = sum(((F.col("t") >= s).cast("int") for s in cut), F.lit(0))
    h = cells.filter(rel.valid() & F.col("t").between(spec.history_start, cut[-1] - 1)).join(design, "t").withColumn("p", period)
    x = lambda a: F.col(f"x{a}")
    names = {f"g_{a}_{b}": F.sum(x(a) * x(b)) for a in range(K) for b in range(a, K)} | {f"r_{a}": F.sum(x(a) * F.col("y")) for a in range(K)} | {"n_bar": F.count(F.lit(1))}
    by = h.groupBy("series_id", "p").agg(*[c.alias(k) for k, c in names.items()])
    grid = cells.select("series_id").distinct().crossJoin(F.broadcast(cells.sparkSession.createDataFrame([(i, s) for i, s in enumerate(cut)], "p int, start int")))
    w = Window.partitionBy("series_id").orderBy("p").rowsBetween(Window.unboundedPreceding, 0)
    full = grid.join(by, ["series_id", "p"], "left")
    return full.select("series_id", "start", *[F.coalesce(F.sum(k).over(w), F.lit(0)).alias(k) for k in names])

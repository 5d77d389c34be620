"""Agreement between runs, and accuracy on planted breaks."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.operators import monitor as rel
from trendwatch.plans import kernels
from trendwatch.plans.reference import reference_series
from trendwatch.spec import MonitorSpec

NUMBERS = ["magnitude_mosum", "magnitude_residual", "sigma"]


def agreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: series on one side only, flag mismatches, and the largest absolute and relative differences."""
    met = a.alias("a").join(b.alias("b"), F.col("a.series_id") == F.col("b.series_id"), "full_outer")
    gap = F.greatest(*[F.coalesce(F.abs(F.col(f"a.{c}") - F.col(f"b.{c}")), F.lit(0.0)) for c in NUMBERS])
    rel = F.greatest(*[F.coalesce(F.abs(F.col(f"a.{c}") - F.col(f"b.{c}")) / F.nullif(F.abs(F.col(f"b.{c}")), F.lit(0.0)), F.lit(0.0)) for c in NUMBERS])
    same = lambda c: F.col(f"a.{c}").eqNullSafe(F.col(f"b.{c}"))
    return met.agg(
        F.count(F.lit(1)).alias("series"), F.count(F.when(F.col("a.series_id").isNull() | F.col("b.series_id").isNull(), 1)).alias("unmatched"),
        F.count(F.when(~(same("status") & same("first_break_t") & same("n_breaks")), 1)).alias("flag_mismatches"), F.max(gap).alias("max_abs"), F.max(rel).alias("max_rel"),
    )


def against_reference(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """The batched and the relational form against the least-squares reference, over all outputs, a row each: series,
    series whose status, first break or flags differ, and the largest relative gaps (absolute below 1) of the summary's
    numbers, of the coefficients and of the paths. ``cells`` as ``one_cell_each`` leaves them."""
    return _block_gaps(cells, spec).unionByName(_relational_gaps(cells, spec))


def _gap(a: np.ndarray, b: np.ndarray) -> float:
    a, b = np.asarray(a, float), np.asarray(b, float)
    return float(np.max(np.abs(a - b) / np.maximum(1.0, np.abs(b)), initial=0.0))


def _of_series(got: dict, y: np.ndarray, spec: MonitorSpec) -> tuple[int, float, float, float]:
    """(does it differ, gaps of summary, coefficients and paths) of one series' outputs from the reference's."""
    want = reference_series(y, spec)
    path = [x for x in got["paths"] if x[0] > 0]
    same = got["status"] == want["status"] and got["first_break_t"] == want["first_break_t"] and [(x[0], x[1], bool(x[5])) for x in path] == [(x[0], x[1], x[5]) for x in want["paths"]]
    if not same or want["status"] != "ok":
        return int(not same), 0.0, 0.0, 0.0
    numbers = [_gap([got[c] for c in NUMBERS], [want[c] for c in NUMBERS]), _gap(got["beta"], want["beta"]), _gap([x[2:5] for x in path], [x[2:5] for x in want["paths"]])]
    return 0, *numbers


def _total(rows: DataFrame, strategy: str) -> DataFrame:
    return rows.agg(F.lit(strategy).alias("strategy"), F.count(F.lit(1)).alias("series"), F.sum("differs").cast("long").alias("flag_mismatches"), *[F.max(c).alias(c) for c in ("max_summary", "max_beta", "max_path")])


_GAPS = "differs int, max_summary double, max_beta double, max_path double"


def _block_gaps(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    from trendwatch.plans.strategies import _blocks, pack_sparse

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for _, Y in _blocks(b, spec.N):
                o = kernels.monitor_block(Y, spec)
                rows = []
                for i, y in enumerate(Y):
                    part = [t for t in range(spec.N) if not np.isnan(y[t]) and o["pos"][i, t] > o["n_bar"][i]] if o["code"][i] == 0 else []
                    got = {c: o[c][i] for c in NUMBERS} | {"status": kernels.STATUS[o["code"][i]], "first_break_t": int(o["first_break_t"][i]) or None, "beta": o["beta"][i]}
                    got["paths"] = [(t + 1, int(o["pos"][i, t]), o["resid"][i, t], o["mosum"][i, t], o["bound"][i, t], bool(o["flags"][i, t])) for t in part]
                    rows.append(_of_series(got, y, spec))
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows), [pa.int32(), *[pa.float64()] * 3])], ["differs", "max_summary", "max_beta", "max_path"])

    return _total(pack_sparse(cells, spec.N).mapInArrow(run, _GAPS), "blocked")


def _relational_gaps(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    after = F.when(F.col("pos") > F.col("n_bar"), F.struct("t", "pos", "resid", "mosum", "bound", "is_break"))
    lists = rel.paths(cells, spec).groupBy("series_id").agg(F.array_sort(F.collect_list(after)).alias("paths"))
    values = cells.groupBy("series_id").agg(F.collect_list(F.struct("t", "y")).alias("cells"))
    joined = rel.monitor_relational(cells, spec).join(lists, "series_id", "left").join(values, "series_id")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            rows = []
            for r in b.to_pylist():
                y = np.full(spec.N, np.nan)
                for c in r["cells"]:
                    if 1 <= c["t"] <= spec.N and c["y"] is not None:
                        y[c["t"] - 1] = c["y"]
                paths = [tuple(x.values()) for x in r["paths"] or []] if r["status"] == "ok" else []
                rows.append(_of_series(r | {"paths": paths}, y, spec))
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows) if rows else [[]] * 4, [pa.int32(), *[pa.float64()] * 3])], ["differs", "max_summary", "max_beta", "max_path"])

    return _total(joined.mapInArrow(run, _GAPS), "relational")


def planted_scores(summary: DataFrame, at: int = 261, every: int = 4) -> DataFrame:
    """Against planted losses: recall (alarms before the change are false), false alarms, delay, sign."""
    changed = F.col("series_id") % every == 0
    alarm = F.col("first_break_t").isNotNull()
    hit = changed & alarm & (F.col("first_break_t") >= at)
    count = lambda c: F.count(F.when(c, 1))
    return summary.agg(
        count(changed).alias("changed"), count(hit).alias("found"), count(changed & alarm & (F.col("first_break_t") < at)).alias("early"), count(~changed).alias("unchanged"), count(~changed & alarm).alias("false_alarms"),
        F.median(F.when(hit, F.col("first_break_t") - at)).alias("median_delay"), count(hit & (F.col("magnitude_mosum") < 0)).alias("right_sign"),
    )

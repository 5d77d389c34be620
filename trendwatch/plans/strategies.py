"""The ways to run the monitor. All take long cells and a spec and return the same summary:
``series_id, status, n_bar, total_bar, first_break_t, n_breaks, magnitude_mosum, magnitude_residual, sigma``.

Cells mean the same to all (``operators.monitor.one_cell_each``): NULL, NaN and infinite values are missing, cells that
repeat a (series, time) are one cell with the mean of its values, cells without a series are left out; a series whose
cells are all missing stays, as ``short_history``. The blocked forms apply the rule inside the block, where it costs no
exchange. Stored packed rows keep their ids as they are, a null one included.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.functions.design import boundary, design_arrays, season_trend
from trendwatch.functions.linear import dot, prefix_sums, solve_scaled
from trendwatch.operators import monitor as rel
from trendwatch.plans import kernels
from trendwatch.plans.reference import reference_series
from trendwatch.spec import MonitorSpec

SUMMARY = "series_id long, status string, n_bar long, total_bar long, first_break_t int, n_breaks int, magnitude_mosum double, magnitude_residual double, sigma double"
COLUMNS = [c.split()[0] for c in SUMMARY.split(", ")]
BLOCK_BYTES = 32 << 20


def pack(cells: DataFrame, N: int) -> DataFrame:
    """Long to packed: ``series_id, y array<double>`` of length N, NULL where missing. A series is bounded by N cells."""
    every = rel.one_cell_each(cells)
    cell = F.when(F.col("y").isNotNull() & F.col("t").between(1, N), F.struct("t", "y"))
    lists = every.groupBy("series_id").agg(F.map_from_entries(F.collect_list(cell)).alias("m"))
    return lists.select("series_id", F.transform(F.sequence(F.lit(1), F.lit(N)), lambda t: F.try_element_at(F.col("m"), t)).alias("y"))


def pack_sparse(cells: DataFrame, N: int) -> DataFrame:
    """Long to sparse packed: valid ``(t, y)`` pairs only, repeated times as often as they come; padding and the mean of
    repeated cells happen inside the block, never in storage."""
    cell = F.when(rel.valid() & F.col("t").between(1, N), F.struct("t", "y"))
    return cells.filter("series_id is not null").groupBy("series_id").agg(F.collect_list(cell).alias("cells"))


def unpack(packed: DataFrame) -> DataFrame:
    return packed.select("series_id", F.posexplode("y").alias("i", "y")).filter("y is not null").select("series_id", (F.col("i") + 1).alias("t"), "y")


def _summary_batch(ids: pa.Array, out: dict[str, np.ndarray]) -> pa.RecordBatch:
    ok = out["code"] == 0
    number = lambda x: pa.array(x, pa.float64(), mask=~ok)
    return pa.RecordBatch.from_arrays(
        [ids, pa.array([kernels.STATUS[c] for c in out["code"]], pa.string()), pa.array(out["n_bar"], pa.int64()), pa.array(out["total_bar"], pa.int64()),
         pa.array(out["first_break_t"].astype(np.int32), mask=out["first_break_t"] == 0), pa.array(out["n_breaks"].astype(np.int32)), number(out["magnitude_mosum"]), number(out["magnitude_residual"]), number(out["sigma"])],
        COLUMNS,
    )


def _blocks(b: pa.RecordBatch, N: int) -> Iterator[tuple[pa.Array, np.ndarray]]:
    """(ids as they are, R x N block) of at most BLOCK_BYTES each, from sparse cells by one flat scatter or from packed
    rows. Times beyond N and values that are no numbers are missing; repeated times give their mean."""
    rows = max(1, BLOCK_BYTES // (8 * N))
    for lo in range(0, b.num_rows, rows):
        s = b.slice(lo, rows)
        col = s.column(1)
        sizes = np.diff(np.asarray(col.offsets))
        flat, r = col.flatten(), np.repeat(np.arange(s.num_rows), sizes)
        if pa.types.is_struct(flat.type):
            at, y = flat.field("t").to_numpy(zero_copy_only=False).astype(np.int64) - 1, flat.field("y").to_numpy(zero_copy_only=False)
        else:
            at, y = np.arange(len(flat)) - np.repeat(np.append(0, np.cumsum(sizes)[:-1]), sizes), flat.to_numpy(zero_copy_only=False).astype(float) if len(flat) else np.zeros(0)
        if len(at) and (at.min() < 0 or at.max() >= N):
            inside = (at >= 0) & (at < N)
            r, at, y = r[inside], at[inside], y[inside]
        Y = np.full((s.num_rows, N), np.nan)
        if not np.isfinite(y).all():
            fine = np.isfinite(y)
            r, at, y = r[fine], at[fine], y[fine]
        place = r * N + at
        Y.ravel()[place] = y
        if np.count_nonzero(~np.isnan(Y)) < len(place):
            many = np.bincount(place, minlength=Y.size)
            total = np.bincount(place, y, Y.size)
            again = np.flatnonzero(many > 1)
            Y.ravel()[again] = total[again] / many[again]
        yield s.column(0), Y


def _run_blocks(spec: MonitorSpec, kernel):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for ids, Y in _blocks(b, spec.N):
                yield _summary_batch(ids, kernel(Y, spec))

    return run


def _loop(Y: np.ndarray, spec: MonitorSpec, batched_fit: bool) -> dict[str, np.ndarray]:
    X = design_arrays(spec)
    if batched_fit:
        W, n_bar, _, G, r = kernels.products(Y, X, spec)
        beta, fine = kernels.solve_block(G, r, spec, X[:, : spec.n], np.where(W > 0, Y, np.nan)[:, : spec.n])
    rows = [kernels.monitor_one(y, spec, X, *((beta[i], bool(fine[i])) if batched_fit else ())) for i, y in enumerate(Y)]
    names = ["code", "n_bar", "total_bar", "first_break_t", "n_breaks", "magnitude_mosum", "magnitude_residual", "sigma"]
    return {k: np.array(v) for k, v in zip(names, zip(*rows) if rows else [[]] * 8)}


def monitor_packed_blocks(packed: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Blocked strategy on stored packed (dense or sparse) series: map-only."""
    return packed.mapInArrow(_run_blocks(spec, kernels.monitor_block), SUMMARY)


def blocked(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Batched same-size steps over padded blocks; one shuffle to bring a series together, one hop to Python."""
    return monitor_packed_blocks(pack_sparse(cells, spec.N), spec)


def monitor_packed_loop(packed: DataFrame, spec: MonitorSpec, batched_fit: bool) -> DataFrame:
    """Row by row on stored packed series, with or without batched products and solve."""
    return packed.mapInArrow(_run_blocks(spec, lambda Y, s: _loop(Y, s, batched_fit)), SUMMARY)


def blocked_scalar_tail(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Batched products and solve, the rest row by row."""
    return monitor_packed_loop(pack_sparse(cells, spec.N), spec, True)


def scalar(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Everything row by row (the hand-written multi-threaded program's analogue: tasks are its threads)."""
    return monitor_packed_loop(pack_sparse(cells, spec.N), spec, False)


def grouped_pandas(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """One interpreter call a series, on the least-squares reference: the statistics-package analogue. For comparison, not
    for scale."""

    def one(key: tuple, g: pd.DataFrame) -> pd.DataFrame:
        y = np.full(spec.N, np.nan)
        g = g[(g["t"] >= 1) & (g["t"] <= spec.N) & np.isfinite(g["y"].astype(float))]
        mean = g.groupby("t")["y"].mean()
        y[mean.index.to_numpy(int) - 1] = mean.to_numpy(float)
        r = reference_series(y, spec)
        out = pd.DataFrame([[key[0], r["status"], r["n_bar"], r["total_bar"], r["first_break_t"], r["n_breaks"], r["magnitude_mosum"], r["magnitude_residual"], r["sigma"]]], columns=COLUMNS)
        return out.astype({"first_break_t": "Int32", "magnitude_mosum": "Float64", "magnitude_residual": "Float64", "sigma": "Float64"})

    return cells.filter("series_id is not null").groupBy("series_id").applyInPandas(one, SUMMARY)


def relational(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    return rel.monitor_relational(cells, spec).drop("beta")


def packed_jvm(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """One series a row, higher-order functions only: outer parallelism, no Python and no join."""
    return monitor_packed_jvm(pack_sparse(rel.one_cell_each(cells), spec.N), spec)


def monitor_packed_jvm(packed: DataFrame, spec: MonitorSpec) -> DataFrame:
    """The same on stored sparse series whose times don't repeat: map-only."""
    K, n = spec.K, spec.n
    X = design_arrays(spec)
    table = kernels.outer_table(X[:, :n])
    literal = lambda m: F.from_json(F.lit(str(np.asarray(m).tolist())), "array<array<double>>")
    both = literal(np.concatenate([table, X[:, :n].T], axis=1))
    design = literal(X.T)
    rows = packed.select("series_id", F.array_sort(F.filter("cells", lambda c: c["t"] >= spec.history_start)).alias("v"))
    rows = rows.withColumn("n_bar", F.size(F.filter("v", lambda c: c["t"] <= n))).withColumn("total_bar", F.size("v"))
    tri = K * (K + 1) // 2
    zero = F.array_repeat(F.lit(0.0), tri + K)
    weigh = lambda c: F.transform(both[c["t"] - 1], lambda x, i: F.when(i >= tri, x * c["y"]).otherwise(x))
    rows = rows.withColumn("s", F.aggregate(F.slice("v", 1, F.greatest("n_bar", F.lit(1))), zero, lambda a, c: F.when(c["t"] <= n, F.zip_with(a, weigh(c), lambda p, q: p + q)).otherwise(a)))
    where = {(int(a), int(b)): i for i, (a, b) in enumerate(zip(*kernels.pairs(K)))}
    gram = [[F.col("s")[where[min(a, b), max(a, b)]] for b in range(K)] for a in range(K)]
    solved = F.when(F.col("n_bar") > K, solve_scaled(gram, [F.col("s")[tri + a] for a in range(K)]))
    rows = rows.withColumn("z", solved).withColumn("fine", F.coalesce(F.col("z.pivot") > spec.singular_tol, F.lit(False)))
    resid = F.transform("v", lambda c: (c["y"] - dot(F.col("z.beta"), design[c["t"] - 1])) * (1.0 if spec.residual_sign == "observed_minus_fitted" else -1.0))
    rows = rows.withColumn("e", F.when(F.col("fine"), resid))
    squares = lambda c: F.aggregate(c, F.lit(0.0), lambda a, x: a + x * x)
    dof = (F.col("n_bar") - K) if spec.sigma_rule == "residual_dof" else (F.col("n_bar") - 2) * (spec.k + 1)
    front = lambda c: F.slice(c, 1, F.greatest("n_bar", F.lit(1)))
    ssr = squares(front(F.col("e")))
    size = squares(front(F.transform("v", lambda c: c["y"])))
    rows = rows.withColumn("sigma", F.when(ssr > 1e-20 * size, F.sqrt(ssr / F.nullif(dof, F.lit(0)))).otherwise(0.0))
    rows = rows.withColumn("S", prefix_sums(F.col("e"))).withColumn("h", rel.bandwidth(F.col("n_bar"), spec) + spec.extra_term)
    scale = F.nullif(F.col("sigma") * F.sqrt("n_bar"), F.lit(0.0))
    after = F.when(F.col("total_bar") > F.col("n_bar"), F.sequence(F.col("n_bar") + 1, F.col("total_bar")))
    step = lambda p: F.struct(F.col("v")[p - 1]["t"].alias("t"), ((F.col("S")[p] - F.col("S")[F.greatest(p - F.col("h"), F.lit(0))]) / scale).alias("m"), boundary(p, F.col("n_bar"), spec).alias("b"))
    rows = rows.withColumn("path", F.transform(after, step)).withColumn("hits", F.filter("path", lambda x: F.abs(x["m"]) > x["b"]))
    status = F.when(F.col("n_bar") <= K, "short_history").when(F.col("total_bar") == F.col("n_bar"), "no_monitoring").when(~F.col("fine"), "singular").when(F.col("sigma") == 0, "zero_scale").otherwise("ok")
    ok = lambda c: F.when(F.col("status") == "ok", c)
    mean = lambda c: F.aggregate(c, F.lit(0.0), lambda a, x: a + x) / F.nullif(F.size(c), F.lit(0))
    return rows.withColumn("status", status).select(
        "series_id", "status", F.col("n_bar").cast("long").alias("n_bar"), F.col("total_bar").cast("long").alias("total_bar"), ok(F.get("hits", F.lit(0))["t"]).alias("first_break_t"), F.coalesce(ok(F.size("hits")), F.lit(0)).alias("n_breaks"),
        ok(mean(F.transform("path", lambda x: x["m"]))).alias("magnitude_mosum"), ok(mean(F.slice("e", F.col("n_bar") + 1, F.greatest(F.col("total_bar") - F.col("n_bar"), F.lit(0))))).alias("magnitude_residual"), ok(F.col("sigma")).alias("sigma"),
    )


def shared_design(packed: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Gap-free series only: one (X X')^-1 X on the driver serves all; a series with a gap is an error."""
    X = design_arrays(spec)
    fit = np.linalg.solve(X[:, : spec.n] @ X[:, : spec.n].T, X[:, : spec.n])

    def kernel(Y: np.ndarray, s: MonitorSpec) -> dict[str, np.ndarray]:
        if np.isnan(Y).any():
            raise ValueError("shared_design needs complete series")
        return kernels.monitor_block(Y, s, fitted=(Y[:, : s.n] @ fit.T, np.ones(len(Y), bool)))

    return packed.mapInArrow(_run_blocks(spec, kernel), SUMMARY)


def mask_groups(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """One inverse for each distinct history mask, joined back: pays when masks repeat."""
    K = spec.K
    sparse = pack_sparse(cells, spec.N).withColumn("mask", F.sha2(F.array_join(F.array_sort(F.array_distinct(F.transform(F.filter("cells", lambda c: (c["t"] <= spec.n) & (c["t"] >= spec.history_start)), lambda c: c["t"]))), ","), 256))
    masks = sparse.groupBy("mask").agg(F.any_value(F.transform(F.filter("cells", lambda c: c["t"] <= spec.n), lambda c: F.struct(c["t"].alias("t"), F.lit(1.0).alias("y")))).alias("cells"))

    def inverses(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        X = design_arrays(spec)
        for b in batches:
            for ids, Y in _blocks(b, spec.N):
                _, n_bar, _, G, _ = kernels.products(Y, X, spec)
                inv, least = kernels.invert_block(G)
                fine = (least > spec.singular_tol) & (n_bar > K) & np.isfinite(inv).all(axis=(1, 2))
                flat = np.where(fine[:, None], inv.reshape(len(Y), -1), 0.0)
                yield pa.RecordBatch.from_arrays([ids, pa.array(list(flat), pa.list_(pa.float64())), pa.array(fine)], ["mask", "inv", "fine"])

    solved = masks.mapInArrow(inverses, "mask string, inv array<double>, fine boolean")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        X = design_arrays(spec)
        for b in batches:
            at = 0
            for ids, Y in _blocks(b.select(["series_id", "cells"]), spec.N):
                s = slice(at, at + len(Y))
                at += len(Y)
                inv = np.stack(b.column("inv").to_pylist()[s]).reshape(-1, K, K)
                fine = b.column("fine").to_numpy(zero_copy_only=False)[s].astype(bool)
                r = kernels.products(Y, X, spec, lambda w, x: None)[4]
                yield _summary_batch(ids, kernels.monitor_block(Y, spec, fitted=(np.einsum("rab,rb->ra", inv, r), fine)))

    return sparse.join(solved, "mask").select("series_id", "cells", "inv", "fine").mapInArrow(run, SUMMARY)


STRATEGIES = {
    "blocked": blocked, "blocked_scalar_tail": blocked_scalar_tail, "packed_jvm": packed_jvm, "relational": relational,
    "scalar": scalar, "grouped_pandas": grouped_pandas, "mask_groups": mask_groups,
}


def monitor(cells: DataFrame, spec: MonitorSpec, strategy: str = "blocked") -> DataFrame:
    if strategy == "shared_design":
        return shared_design(pack_sparse(cells, spec.N), spec.validate())
    return STRATEGIES[strategy](cells, spec.validate())


def window_fit_sums(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """The one-exchange form of the fit: the sums as window aggregates beside every cell, no join back."""
    from pyspark.sql import Window

    w = Window.partitionBy("series_id")
    K = spec.K
    rows = cells.filter(rel.valid()).join(F.broadcast(season_trend(cells.sparkSession, spec)), "t")
    inside = F.col("t").between(spec.history_start, spec.n)
    x = lambda a: F.col(f"x{a}")
    cols = {f"g_{a}_{b}": F.sum(F.when(inside, x(a) * x(b))).over(w) for a in range(K) for b in range(a, K)}
    cols |= {f"r_{a}": F.sum(F.when(inside, x(a) * F.col("y"))).over(w) for a in range(K)}
    return rows.withColumns(cols | {"n_bar": F.count(F.when(inside, 1)).over(w)})

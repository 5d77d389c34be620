"""The season-trend monitor, step by step, as relational plans over long cells (``series_id, t, y``)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from trendwatch.functions.design import boundary, season_trend
from trendwatch.functions.linear import solve_scaled
from trendwatch.spec import MonitorSpec


def valid() -> Column:
    """A value is there: neither NULL nor NaN nor infinite (NaN is above all numbers in Spark's order)."""
    return F.col("y").isNotNull() & (F.abs("y") < F.lit(float("inf")))


def one_cell_each(cells: DataFrame) -> DataFrame:
    """The one meaning of cells, before every strategy: missing (NULL, NaN, infinite) values count for nothing; cells
    that repeat a (series, time) are one cell with the mean of its values; cells without a series belong to none.

    Dealt by series once; all that follows by series (aggregates, windows) reuses that partitioning.
    """
    dealt = cells.filter("series_id is not null").select("series_id", "t", "y").repartition("series_id")
    return dealt.groupBy("series_id", "t").agg(F.avg(F.when(valid(), F.col("y"))).alias("y"))


def compact(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Valid cells with their filtered position; the original time stays."""
    w = Window.partitionBy("series_id").orderBy("t")
    kept = cells.filter(valid() & F.col("t").between(spec.history_start, spec.N))
    return kept.select("series_id", "t", "y", F.row_number().over(w).alias("pos"), (F.col("t") <= spec.n).alias("in_history"))


def masked_sums(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """One hash aggregate a series: ``n_bar``, the upper triangle ``g_a_b`` of the Gram matrix, and ``r_a``.

    The mask is the absence of rows: each valid history cell meets its design row by a broadcast hash join.
    """
    design = F.broadcast(season_trend(cells.sparkSession, spec))
    K = spec.K
    h = cells.filter(valid() & F.col("t").between(spec.history_start, spec.n)).join(design, "t")
    x = [F.col(f"x{i}") for i in range(K)]
    grams = [F.sum(x[a] * x[b]).alias(f"g_{a}_{b}") for a in range(K) for b in range(a, K)]
    return h.groupBy("series_id").agg(F.count(F.lit(1)).alias("n_bar"), *grams, *[F.sum(x[a] * F.col("y")).alias(f"r_{a}") for a in range(K)])


def gram_cells(K: int) -> list[list]:
    return [[F.col(f"g_{min(a, b)}_{max(a, b)}") for b in range(K)] for a in range(K)]


def coefficients(sums: DataFrame, spec: MonitorSpec) -> DataFrame:
    """``series_id, n_bar, beta, pivot``; beta is NULL where history is too short or the design singular."""
    K = spec.K
    solved = sums.withColumn("s", F.when(F.col("n_bar") > K, solve_scaled(gram_cells(K), [F.col(f"r_{a}") for a in range(K)])))
    fine = F.coalesce(F.col("s.pivot") > spec.singular_tol, F.lit(False))
    return solved.select("series_id", "n_bar", F.when(fine, F.col("s.beta")).alias("beta"), F.col("s.pivot").alias("pivot"))


def fit(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    return coefficients(masked_sums(cells, spec), spec)


def residuals(cells: DataFrame, spec: MonitorSpec, fitted: DataFrame | None = None) -> DataFrame:
    """Every valid cell of a fitted series with position, fitted value and residual."""
    design = F.broadcast(season_trend(cells.sparkSession, spec))
    fits = (fit(cells, spec) if fitted is None else fitted).filter("beta is not null")
    value = sum((F.col("beta")[i] * F.col(f"x{i}") for i in range(1, spec.K)), F.col("beta")[0] * F.col("x0"))
    e = F.col("y") - F.col("fitted")
    rows = cells.filter(valid() & F.col("t").between(spec.history_start, spec.N)).join(fits, "series_id").join(design, "t").withColumn("fitted", value)
    w = Window.partitionBy("series_id").orderBy("t")
    return rows.select("series_id", "t", F.row_number().over(w).alias("pos"), "y", "fitted", (e if spec.residual_sign == "observed_minus_fitted" else -e).alias("resid"), "n_bar")


def with_sigma(rows: DataFrame, spec: MonitorSpec) -> DataFrame:
    w = Window.partitionBy("series_id")
    ssr = F.sum(F.when(F.col("pos") <= F.col("n_bar"), F.col("resid") * F.col("resid"))).over(w)
    size = F.sum(F.when(F.col("pos") <= F.col("n_bar"), F.col("y") * F.col("y"))).over(w)
    dof = (F.col("n_bar") - spec.K) if spec.sigma_rule == "residual_dof" else (F.col("n_bar") - 2) * (spec.k + 1)
    return rows.withColumn("sigma", F.when(ssr > 1e-20 * size, F.sqrt(ssr / dof)).otherwise(F.lit(0.0)))


def bandwidth(n_bar, spec: MonitorSpec):
    raw = F.lit(int(spec.bandwidth)) if spec.bandwidth > 1 or isinstance(spec.bandwidth, int) else F.floor(n_bar * F.lit(float(spec.bandwidth)) + 1e-9)
    return F.greatest(F.lit(1), F.least(n_bar, raw)).cast("int")


def with_mosum(rows: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Moving sums from prefix sums. A fixed count of terms is a rows frame; a count that differs by series is the
    difference to the prefix h positions back, looked up in the series' own array of prefixes (N numbers at most)."""
    order = Window.partitionBy("series_id").orderBy("pos")
    if spec.bandwidth > 1 or isinstance(spec.bandwidth, int):
        back = int(spec.bandwidth) - 1 + spec.extra_term
        moving = rows.withColumn("ms", F.sum("resid").over(order.rowsBetween(-back, 0)))
    else:
        run = rows.withColumn("cum", F.sum("resid").over(order.rowsBetween(Window.unboundedPreceding, 0)))
        names = [c for c in run.columns if c != "series_id"]
        lists = run.groupBy("series_id").agg(F.array_sort(F.collect_list(F.struct("pos", *[c for c in names if c != "pos"]))).alias("v"))
        back = lambda c: c["pos"] - bandwidth(c["n_bar"], spec) - spec.extra_term
        before = lambda c: F.coalesce(F.when(back(c) > 0, F.get(F.col("v"), back(c) - 1)["cum"]), F.lit(0.0))
        moved = F.transform("v", lambda c: F.struct(*[c[k].alias(k) for k in names], (c["cum"] - before(c)).alias("ms")))
        moving = lists.select("series_id", F.inline(moved))
    scale = F.nullif(F.col("sigma") * F.sqrt("n_bar"), F.lit(0.0))
    return moving.withColumn("mosum", F.when(F.col("pos") > F.col("n_bar"), F.col("ms") / scale))


def paths(cells: DataFrame, spec: MonitorSpec, fitted: DataFrame | None = None) -> DataFrame:
    """All valid cells: ``series_id, t, pos, y, fitted, resid, n_bar, sigma, mosum, bound, is_break``."""
    rows = with_mosum(with_sigma(residuals(cells, spec, fitted), spec), spec)
    rows = rows.withColumn("bound", F.when(F.col("pos") > F.col("n_bar"), boundary(F.col("pos"), F.col("n_bar"), spec)))
    flag = F.coalesce((F.abs("mosum") > F.col("bound")).cast("int"), F.lit(0))
    return rows.select("series_id", "t", "pos", "y", "fitted", "resid", "n_bar", "sigma", "mosum", "bound", flag.alias("is_break"))


def fitted_rows(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Every cell, one a (series, time) and dealt by series, with ``ok, pos, n_bar, total_bar, fine, resid, sigma``.

    Sums stand as windows beside the cells and the system is solved on one row a series, so nothing is joined back: all
    windows share one sort by (series, time) and no exchange comes after the deal.
    """
    K = spec.K
    ok = valid() & F.col("t").between(spec.history_start, spec.N)
    each = Window.partitionBy("series_id")
    run = each.orderBy("t").rowsBetween(Window.unboundedPreceding, 0)
    rows = cells.join(F.broadcast(season_trend(cells.sparkSession, spec)), "t", "left").withColumn("ok", F.coalesce(ok, F.lit(False)))
    rows = rows.withColumns({"pos": F.sum(F.col("ok").cast("int")).over(run), "nth": F.row_number().over(each.orderBy("t")), "inside": F.col("ok") & (F.col("t") <= spec.n)})
    x = lambda a: F.when(F.col("inside"), F.col(f"x{a}"))
    sums = {f"g_{a}_{b}": F.sum(x(a) * F.col(f"x{b}")).over(each) for a in range(K) for b in range(a, K)} | {f"r_{a}": F.sum(x(a) * F.col("y")).over(each) for a in range(K)}
    rows = rows.withColumns(sums | {"n_bar": F.count(F.when(F.col("inside"), 1)).over(each), "total_bar": F.count(F.when(F.col("ok"), 1)).over(each)})
    once = F.when((F.col("nth") == 1) & (F.col("n_bar") > K), solve_scaled(gram_cells(K), [F.col(f"r_{a}") for a in range(K)]))
    kept = ["series_id", "t", "y", "ok", "pos", "inside", "n_bar", "total_bar", *[f"x{i}" for i in range(K)]]
    rows = rows.select(*kept, once.alias("s")).withColumn("s", F.first("s", ignorenulls=True).over(each))
    rows = rows.withColumn("fine", F.coalesce(F.col("s.pivot") > spec.singular_tol, F.lit(False)))
    value = sum((F.col("s.beta")[i] * F.col(f"x{i}") for i in range(1, K)), F.col("s.beta")[0] * F.col("x0"))
    e = F.col("y") - value
    rows = rows.withColumn("resid", F.when(F.col("ok") & F.col("fine"), e if spec.residual_sign == "observed_minus_fitted" else -e))
    square = lambda c: F.sum(F.when(F.col("inside"), F.col(c) * F.col(c))).over(each)
    dof = (F.col("n_bar") - K) if spec.sigma_rule == "residual_dof" else (F.col("n_bar") - 2) * (spec.k + 1)
    sigma = F.when(square("resid") > 1e-20 * square("y"), F.sqrt(square("resid") / F.nullif(dof, F.lit(0)))).otherwise(F.lit(0.0))
    return rows.withColumns({"sigma": sigma, "cum": F.sum("resid").over(run), "beta": F.when(F.col("fine"), F.col("s.beta"))})


def monitor_relational(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """The whole monitor from one deal, windows and one aggregate (full flattening of the nested parallelism).

    The aggregate gathers a series' monitoring part (N numbers at most) for the sums h positions back.
    """
    rows = fitted_rows(one_cell_each(cells), spec)
    cell = F.when(F.col("ok"), F.struct("pos", "t", "resid", "cum"))
    one = rows.groupBy("series_id").agg(*[F.max(c).alias(c) for c in ("n_bar", "total_bar", "fine", "sigma")], F.first("beta", ignorenulls=True).alias("beta"), F.array_sort(F.collect_list(cell)).alias("v"))
    status = (
        F.when(F.col("n_bar") <= spec.K, "short_history").when(F.col("total_bar") == F.col("n_bar"), "no_monitoring")
        .when(~F.col("fine"), "singular").when(F.col("sigma") == 0, "zero_scale").otherwise("ok")
    )
    one = one.withColumn("status", status).withColumn("h", bandwidth(F.col("n_bar"), spec) + spec.extra_term)
    scale = F.nullif(F.col("sigma") * F.sqrt("n_bar"), F.lit(0.0))
    back = lambda c: c["pos"] - F.col("h")
    before = lambda c: F.coalesce(F.when(back(c) > 0, F.get(F.col("v"), (back(c) - 1).cast("int"))["cum"]), F.lit(0.0))
    after = F.filter("v", lambda c: c["pos"] > F.col("n_bar"))
    path = F.transform(after, lambda c: F.struct(c["t"].alias("t"), c["resid"].alias("e"), ((c["cum"] - before(c)) / scale).alias("m"), boundary(c["pos"], F.col("n_bar"), spec).alias("b")))
    one = one.withColumn("path", F.when(F.col("status") == "ok", path)).withColumn("hits", F.filter("path", lambda x: F.abs(x["m"]) > x["b"]))
    mean = lambda k: F.aggregate("path", F.lit(0.0), lambda a, x: a + x[k]) / F.nullif(F.size("path"), F.lit(0))
    ok = lambda c: F.when(F.col("status") == "ok", c)
    return one.select(
        "series_id", "status", "n_bar", "total_bar", ok(F.get("hits", F.lit(0))["t"]).alias("first_break_t"), F.coalesce(ok(F.size("hits")), F.lit(0)).alias("n_breaks"),
        ok(mean("m")).alias("magnitude_mosum"), ok(mean("e")).alias("magnitude_residual"), ok(F.col("sigma")).alias("sigma"), ok(F.col("beta")).alias("beta"),
    )


def break_bits(cells: DataFrame, rows: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Flags on the original axis for t = n+1..N, 0 where missing: series by (small, broadcast) calendar, left join."""
    calendar = F.broadcast(cells.sparkSession.range(spec.n + 1, spec.N + 1).select(F.col("id").cast("int").alias("t")))
    grid = cells.select("series_id").distinct().crossJoin(calendar)
    flags = rows.filter("is_break = 1").select("series_id", "t", "is_break")
    return grid.join(flags, ["series_id", "t"], "left").select("series_id", "t", F.coalesce("is_break", F.lit(0)).alias("is_break"))


def mosum_by_dates(rows: DataFrame, width: int) -> DataFrame:
    """A calendar-time variant: residuals of the last ``width`` times, however many were observed (a range frame)."""
    w = Window.partitionBy("series_id").orderBy("t").rangeBetween(-(width - 1), 0)
    return rows.withColumn("window_sum", F.sum("resid").over(w))

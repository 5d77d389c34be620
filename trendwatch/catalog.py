"""All query keys of the engine: each a callable over (spark, sf_dir), most with the same thing said in SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trendwatch.functions import design as dz
from trendwatch.functions import linear
from trendwatch.functions import udf as udfs
from trendwatch.operators import accuracy, cost, prep, report, sweep
from trendwatch.operators import monitor as rel
from trendwatch.oracle import cells_sql, monitor_ctes, monitor_sql
from trendwatch.plans import strategies as st
from trendwatch.sources import cubes, files
from trendwatch.spec import MonitorSpec
from trendwatch.streaming import online

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}


def add(key: str, fn: Query, sql: str | None = None) -> None:
    _QUERIES[key] = fn
    if sql is not None:
        _SQL[key] = sql


def queries() -> dict[str, Query]:
    _fill()
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    _fill()
    return dict(_SQL)


def rnd(c, digits: int = 6):
    """Rounded, without negative zero."""
    return F.round(c, digits) + F.lit(0.0)


def sql_rnd(c: str, digits: int = 6) -> str:
    return f"round({c}, {digits}) + 0.0"


def cased(spark: SparkSession) -> SparkSession:
    """The session, told to keep apart names that differ by case only: the SQL of two queries fixes both N and n, which Spark
    refuses to write otherwise. The setting stays, since a result is written and read after its query has returned."""
    spark.conf.set("spark.sql.caseSensitive", "true")
    return spark


NUM = ["magnitude_mosum", "magnitude_residual", "sigma"]


def shown(summary: DataFrame, digits: int = 6) -> DataFrame:
    return summary.select("series_id", "status", F.col("n_bar").cast("long").alias("n_bar"), F.col("total_bar").cast("long").alias("total_bar"), F.col("first_break_t").cast("int").alias("first_break_t"), F.col("n_breaks").cast("int").alias("n_breaks"), *[rnd(F.col(c), digits).alias(c) for c in NUM])


def shown_sql(digits: int = 6) -> str:
    return "SELECT series_id, status, n_bar, total_bar, CAST(first_break_t AS INT) AS first_break_t, CAST(n_breaks AS INT) AS n_breaks, " + ", ".join(f"{sql_rnd(c, digits)} AS {c}" for c in NUM) + " FROM summary"


SHOWN_SQL = shown_sql()


def _fill() -> None:
    if _QUERIES:
        return
    from trendwatch import catalog_jobs

    for part in (_core, _strategies, _preparation, _operators, _functions, _streams):
        part()
    catalog_jobs.fill(add)


def _paths_sql(spec: MonitorSpec, select: str, cube: str = "supplier_week") -> str:
    return monitor_sql(spec, cells_sql(cube), select)


def _core() -> None:
    sup = lambda s, d: cubes.long_cube(s, d, "supplier_week")
    S, S1, S0 = (MonitorSpec(n=208, N=357, freq=52, k=k, lam=lam).validate() for k, lam in ((3, 1.25), (1, 2.0), (0, 2.0)))
    add("compact_valid", lambda s, d: rel.compact(sup(s, d), S).select("series_id", "t", "pos", rnd("y").alias("y"), "in_history"),
        _paths_sql(S0, f"SELECT series_id, t, CAST(row_number() OVER (PARTITION BY series_id ORDER BY t) AS INT) AS pos, {sql_rnd('y')} AS y, t <= 208 AS in_history FROM cells"))
    add("design_matrix", lambda s, d: dz.season_trend(s, S).join(cubes.calendar(sup(s, d)), "t", "left_semi").select("t", *[rnd(f"x{i}").alias(f"x{i}") for i in range(8)]),
        _paths_sql(S, "SELECT t, " + ", ".join(f"{sql_rnd(f'x{i}')} AS x{i}" for i in range(8)) + " FROM design WHERE t IN (SELECT t FROM cells)"))
    for k, spec in ((1, S1), (3, S)):
        K = spec.K
        tri = [(a, b) for a in range(K) for b in range(a, K)]
        tail = "" if k == 3 else f"_k{k}"
        add(f"masked_gram{tail}", lambda s, d, spec=spec, tri=tri: rel.masked_sums(sup(s, d), spec).select("series_id", "n_bar", *[rnd(f"g_{a}_{b}", 4).alias(f"g_{a}_{b}") for a, b in tri]),
            _paths_sql(spec, "SELECT series_id, n_bar, " + ", ".join(f"{sql_rnd(f'm{a}_{b}', 4)} AS g_{a}_{b}" for a, b in tri) + " FROM sums"))
        add(f"masked_rhs{tail}", lambda s, d, spec=spec, K=K: rel.masked_sums(sup(s, d), spec).select("series_id", *[rnd(f"r_{a}", 4).alias(f"r_{a}") for a in range(K)]),
            _paths_sql(spec, "SELECT series_id, " + ", ".join(f"{sql_rnd(f'm{a}_{K}', 4)} AS r_{a}" for a in range(K)) + " FROM sums"))
        add(f"fit_beta{tail}", lambda s, d, spec=spec, K=K: rel.fit(sup(s, d), spec).select("series_id", "n_bar", *[rnd(F.col("beta")[a]).alias(f"b{a}") for a in range(K)]),
            _paths_sql(spec, "SELECT series_id, n_bar, " + ", ".join(f"{sql_rnd(f'b{a}')} AS b{a}" for a in range(K)) + " FROM fits"))
        add("gram_inverse" if k == 1 else f"gram_inverse_k{k}", lambda s, d, spec=spec, K=K: _inverse_rows(rel.masked_sums(sup(s, d), spec), K), _inverse_sql(spec))
    add("gram_inverse_staged", lambda s, d: _staged(rel.masked_sums(sup(s, d), S1), S1.K), _SQL["gram_inverse"])
    add("fit_beta_window", lambda s, d: rel.coefficients(st.window_fit_sums(sup(s, d), S1).dropDuplicates(["series_id"]), S1).select("series_id", "n_bar", *[rnd(F.col("beta")[a]).alias(f"b{a}") for a in range(4)]), _SQL["fit_beta_k1"])
    add("trend_only_regr", lambda s, d: sup(s, d).filter("t <= 208").groupBy("series_id").agg(rnd(F.regr_intercept("y", "t")).alias("intercept"), rnd(F.regr_slope("y", "t")).alias("slope")),
        _paths_sql(S0, f"SELECT series_id, {sql_rnd('b0')} AS intercept, {sql_rnd('b1')} AS slope FROM fits"))
    add("amplitude_phase", lambda s, d: rel.fit(sup(s, d), S1).select("series_id", *[c for a, p in dz.amplitude_phase(F.col("beta"), 1) for c in (rnd(a).alias("amplitude"), rnd(p).alias("phase"))]),
        _paths_sql(S1, f"SELECT series_id, {sql_rnd('sqrt(b2 * b2 + b3 * b3)')} AS amplitude, {sql_rnd('atan2(b3, b2)')} AS phase FROM fits"))
    add("residuals", lambda s, d: rel.residuals(sup(s, d), S).select("series_id", "t", "pos", rnd("fitted").alias("fitted"), rnd("resid").alias("resid")),
        _paths_sql(S, f"SELECT series_id, t, CAST(pos AS INT) AS pos, {sql_rnd('fitted')} AS fitted, {sql_rnd('resid')} AS resid FROM resid"))
    add("sigma_hat", lambda s, d: rel.with_sigma(rel.residuals(sup(s, d), S), S).select("series_id", rnd("sigma").alias("sigma")).distinct(),
        _paths_sql(S, f"SELECT DISTINCT series_id, {sql_rnd('sigma')} AS sigma FROM paths"))
    moving = f"SELECT series_id, t, CAST(pos AS INT) AS pos, {sql_rnd('mosum')} AS mosum FROM paths WHERE pos > n_bar"
    show_m = lambda p: p.filter("pos > n_bar").select("series_id", "t", "pos", rnd("mosum").alias("mosum"))
    fixed = S.with_(bandwidth=44)
    add("mosum_process", lambda s, d: show_m(rel.paths(sup(s, d), fixed)), _paths_sql(fixed, moving))
    add("mosum_variable_h", lambda s, d: show_m(rel.paths(sup(s, d), S)), _paths_sql(S, moving))
    add("mosum_range", lambda s, d: rel.mosum_by_dates(rel.residuals(sup(s, d), S), 26).select("series_id", "t", rnd("window_sum").alias("window_sum")),
        _paths_sql(S, f"SELECT series_id, t, {sql_rnd('sum(resid) OVER (PARTITION BY series_id ORDER BY t RANGE BETWEEN 25 PRECEDING AND CURRENT ROW)')} AS window_sum FROM resid"))
    add("array_mosum", lambda s, d: shown(st.packed_jvm(sup(s, d), fixed)), _paths_sql(fixed, SHOWN_SQL))
    add("boundary_values", lambda s, d: rel.paths(sup(s, d), S).filter("pos > n_bar").select("series_id", "t", rnd("bound").alias("bound")),
        _paths_sql(S, f"SELECT series_id, t, {sql_rnd('bound')} AS bound FROM paths WHERE pos > n_bar"))
    add("log_plus", lambda s, d: cubes.table(s, d, "lineitem").select(F.col("l_quantity").alias("x"), rnd(dz.log_plus(F.col("l_quantity") / 10.0)).alias("v")).groupBy("x", "v").agg(F.count(F.lit(1)).alias("n")),
        f"SELECT l_quantity AS x, {sql_rnd('greatest(1.0, ln(l_quantity / 10.0))')} AS v, count(*) AS n FROM lineitem GROUP BY 1, 2")
    flags = "SELECT series_id, t, is_break FROM paths WHERE pos > n_bar"
    add("break_flags", lambda s, d: rel.paths(sup(s, d), S).filter("pos > n_bar").select("series_id", "t", "is_break"), _paths_sql(S, flags))
    add("break_bits", lambda s, d: rel.break_bits(sup(s, d), rel.paths(sup(s, d), S), S),
        _paths_sql(S, "SELECT s.series_id, c.t, coalesce(p.is_break, 0) AS is_break FROM (SELECT DISTINCT series_id FROM cells) s CROSS JOIN (SELECT t FROM design WHERE t > 208) c LEFT JOIN paths p ON p.series_id = s.series_id AND p.t = c.t AND p.is_break = 1"))
    add("first_break", lambda s, d: rel.monitor_relational(sup(s, d), S).filter("first_break_t is not null").select("series_id", "first_break_t", F.date_add(F.lit("1995-01-02").cast("date"), ((F.col("first_break_t") - 1) * 7).cast("int")).alias("first_break_date")),
        _paths_sql(S, "SELECT series_id, CAST(first_break_t AS INT) AS first_break_t, CAST(DATE '1995-01-02' + CAST((first_break_t - 1) * 7 AS INT) AS DATE) AS first_break_date FROM summary WHERE first_break_t IS NOT NULL"))
    for m in ("magnitude_mosum", "magnitude_residual"):
        add(m, lambda s, d, m=m: rel.monitor_relational(sup(s, d), S).select("series_id", rnd(m).alias(m)), _paths_sql(S, f"SELECT series_id, {sql_rnd(m)} AS {m} FROM summary"))
    add("monitor_paths", lambda s, d: rel.paths(sup(s, d), S).select("series_id", "t", "pos", *[rnd(c).alias(c) for c in ("y", "fitted", "resid", "mosum", "bound")], "is_break"),
        _paths_sql(S, "SELECT series_id, t, CAST(pos AS INT) AS pos, " + ", ".join(f"{sql_rnd(c)} AS {c}" for c in ("y", "fitted", "resid", "mosum", "bound")) + ", is_break FROM paths"))
    add("monitor_summary", lambda s, d: shown(rel.monitor_relational(sup(s, d), S)), _paths_sql(S, SHOWN_SQL))
    for key, change in {"sigma_as_printed": {"sigma_rule": "as_printed"}, "window_h_plus_1": {"window_rule": "h_plus_1_terms"}, "sign_flipped": {"residual_sign": "fitted_minus_observed"}, "log_outer_ratio": {"log_rule": "outer_ratio"}, "log_floor_0": {"log_rule": "ratio_floor0"}, "boundary_constant": {"boundary": "constant"}, "history_trimmed": {"history_start": 53}, "monitoring_ends_early": {"N": 310}}.items():
        spec = S.with_(**change)
        add(key, lambda s, d, spec=spec: shown(st.blocked(sup(s, d), spec)), _paths_sql(spec, SHOWN_SQL))
    for solver in ("pivot", "rotate_no_pivot", "qr"):
        add(f"solver_{solver}", lambda s, d, spec=S.with_(solver=solver): shown(st.blocked(sup(s, d), spec)), _SQL["monitor_summary"])


def _inverse_rows(sums: DataFrame, K: int) -> DataFrame:
    gram = linear.matrix(rel.gram_cells(K))
    inv = sums.select("series_id", linear.invert(gram, K).alias("m"))
    return inv.select("series_id", F.posexplode("m").alias("r", "row")).select("series_id", "r", F.posexplode("row").alias("c", "v")).select("series_id", "r", "c", rnd("v", 8).alias("v"))


def _staged(sums: DataFrame, K: int) -> DataFrame:
    cells = sums.select("series_id", F.posexplode(linear.matrix(rel.gram_cells(K))).alias("r", "row")).select("series_id", "r", F.posexplode("row").alias("c", "v"))
    return prep.staged_inverse(cells, K).select("series_id", "r", F.col("c").cast("int").alias("c"), rnd("v", 8).alias("v"))


def _inverse_sql(spec: MonitorSpec) -> str:
    """Elimination with the identity as right-hand sides."""
    K = spec.K
    ctes = monitor_ctes(spec, cells_sql("supplier_week")).split(",\ne0 AS")[0]
    steps = ["z0 AS (SELECT series_id, " + ", ".join(f"m{a}_{b}" for a in range(K) for b in range(K)) + ", " + ", ".join(f"{1.0 if a == b else 0.0} AS i{a}_{b}" for a in range(K) for b in range(K)) + " FROM sums)"]
    for q in range(K):
        cell = lambda p, a, b: (f"{p}{a}_{b} - m{a}_{q} * {p}{q}_{b} / m{q}_{q}" if a != q else f"{p}{q}_{b} / m{q}_{q}") + f" AS {p}{a}_{b}"
        steps.append(f"z{q + 1} AS (SELECT series_id, " + ", ".join(cell(p, a, b) for p in "mi" for a in range(K) for b in range(K)) + f" FROM z{q})")
    out = " UNION ALL ".join(f"SELECT series_id, {a} AS r, {b} AS c, {sql_rnd(f'i{a}_{b}', 8)} AS v FROM z{K}" for a in range(K) for b in range(K))
    return f"WITH {ctes},\n" + ",\n".join(steps) + "\n" + out


#: (key, cube, spec) of the summaries on other cubes
_OTHERS = [
    ("summary_part_week", "part_week", MonitorSpec(n=208, N=357, freq=52, k=1, lam=2.0)), ("summary_part_month", "part_month", MonitorSpec(n=48, N=83, freq=12, k=1, lam=2.0)),
    ("summary_supplier_day", "supplier_day", MonitorSpec(n=625, N=2499, freq=365, k=1, lam=2.0)), ("summary_nation_week", "nation_week", MonitorSpec(n=208, N=345, freq=52, k=1, lam=2.0)),
    ("summary_customer_month", "customer_month", MonitorSpec(n=48, N=80, freq=12, k=1, lam=2.0)), ("summary_user_8h", "user_8h", MonitorSpec(n=45, N=90, freq=21, k=1, lam=2.0)),
    ("summary_user_hour", "user_hour", MonitorSpec(n=360, N=720, freq=24, k=3, lam=1.25)), ("summary_part_month_n40", "part_month", MonitorSpec(n=40, N=83, freq=12, k=1, lam=2.0)),
]


def _strategies() -> None:
    S = MonitorSpec(n=208, N=357, freq=52, k=3, lam=1.25)
    sql = _SQL["monitor_summary"]
    for key, name in {"monitor_blocked": "blocked", "monitor_blocked_tail": "blocked_scalar_tail", "monitor_packed": "packed_jvm", "monitor_relational": "relational", "monitor_scalar": "scalar", "monitor_grouped_pandas": "grouped_pandas", "monitor_mask_groups": "mask_groups"}.items():
        add(key, lambda s, d, name=name: shown(st.monitor(cubes.long_cube(s, d, "supplier_week"), S, name)), sql)
    for kind in ("gram_naive", "gram_tiled", "gram_outer_table"):
        add(f"block_{kind}", lambda s, d, kind=kind: shown(_with_gram(s, d, S, kind)), sql)
    month = MonitorSpec(n=48, N=83, freq=12, k=3, lam=1.25)
    complete = lambda s, d: (lambda c: c.join(c.groupBy("series_id").agg(F.count(F.lit(1)).alias("n")).filter("n = 83"), "series_id", "left_semi"))(cubes.long_cube(s, d, "supplier_month"))
    only = cells_sql("supplier_month").replace("cells AS", "every_cell AS") + ",\ncells AS (SELECT * FROM every_cell WHERE series_id IN (SELECT series_id FROM every_cell GROUP BY series_id HAVING count(*) = 83))"
    show4 = lambda x: x.select("series_id", "status", F.col("n_bar").cast("long").alias("n_bar"), "first_break_t", F.col("n_breaks").cast("int").alias("n_breaks"), rnd("magnitude_mosum").alias("magnitude_mosum"), rnd("sigma", 2).alias("sigma"))
    sql4 = f"SELECT series_id, status, n_bar, CAST(first_break_t AS INT) AS first_break_t, CAST(n_breaks AS INT) AS n_breaks, {sql_rnd('magnitude_mosum')} AS magnitude_mosum, {sql_rnd('sigma', 2)} AS sigma FROM summary"
    add("monitor_shared_design", lambda s, d: show4(st.monitor(complete(s, d), month, "shared_design")), monitor_sql(month, only, sql4))
    vec = MonitorSpec(n=32, N=64, freq=8, k=3, lam=1.25)
    cells = "cells AS (SELECT CAST(vec_id AS BIGINT) AS series_id, CAST(i AS INT) AS t, CAST(embedding[i] AS DOUBLE) AS y FROM embeddings, range(1, 65) r(i))"
    add("monitor_shared_embeddings", lambda s, d: shown(st.shared_design(cubes.embedding_cube(s, d), vec)), monitor_sql(vec, cells, SHOWN_SQL))
    add("monitor_blocked_embeddings", lambda s, d: shown(st.monitor_packed_blocks(cubes.embedding_cube(s, d), vec)), monitor_sql(vec, cells, SHOWN_SQL))
    for key, cube, spec in _OTHERS:
        digits = 2 if cube == "customer_month" else 6  # short histories extrapolate to millions
        add(key, lambda s, d, cube=cube, spec=spec, digits=digits: shown(st.blocked(cubes.long_cube(s, d, cube), spec), digits), monitor_sql(spec, cells_sql(cube), shown_sql(digits)))
    synth = MonitorSpec(n=128, N=256, freq=23, k=3, lam=2.0)
    grid = cells_sql("supplier_week").replace("cells AS", "real AS") + """,
cells AS (SELECT series_id, t, 10.0 + 0.01 * t + 0.5 * (t % 23) + ((series_id * 7919 + t * 104729 + t * t * 31) % 1009) / 1009.0 AS y
  FROM real WHERE t <= 256 AND (series_id * 13 + t * t * 7 + t * 3) % 17 >= 8)"""
    made = lambda s, d: cubes.synth_at(cubes.long_cube(s, d, "supplier_week").filter("t <= 256"))
    add("synth_cube", lambda s, d: made(s, d).groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), rnd(F.sum("y"), 4).alias("total")), f"WITH {grid} SELECT series_id, count(*) AS n, {sql_rnd('sum(y)', 4)} AS total FROM cells GROUP BY series_id")
    add("synth_monitor", lambda s, d: shown(st.blocked(made(s, d), synth)), monitor_sql(synth, grid, SHOWN_SQL))


def _with_gram(s: SparkSession, d: str, spec: MonitorSpec, kind: str) -> DataFrame:
    from trendwatch.plans import kernels

    run = st._run_blocks(spec, lambda Y, sp: kernels.monitor_block(Y, sp, gram=getattr(kernels, kind)))
    return st.pack_sparse(cubes.long_cube(s, d, "supplier_week"), spec.N).mapInArrow(run, st.SUMMARY)


def _preparation() -> None:
    W = f"WITH {cells_sql('supplier_week')} "
    sup = lambda s, d: cubes.long_cube(s, d, "supplier_week")
    t = cubes.table
    kinds = ["click", "error", "purchase", "signup", "view"]
    pivot_sql = "SELECT user_id, CAST(ts AS DATE) AS day, " + ", ".join(f"avg(CASE WHEN event_type = '{k}' THEN value END) AS {k}" for k in kinds) + " FROM events GROUP BY ALL"
    add("band_pivot", lambda s, d: prep.bands(t(s, d, "events"), kinds).select("user_id", "day", *[rnd(k).alias(k) for k in kinds]), f"SELECT user_id, day, " + ", ".join(f"{sql_rnd(k)} AS {k}" for k in kinds) + f" FROM ({pivot_sql}) q")
    add("normalized_difference", lambda s, d: prep.bands(t(s, d, "events"), kinds).select("user_id", "day", rnd(prep.normalized_difference(F.col("view"), F.col("purchase"))).alias("nd")), f"SELECT user_id, day, {sql_rnd('(view - purchase) / nullif(view + purchase, 0)')} AS nd FROM ({pivot_sql}) q")
    clear = "event_type <> 'error'"
    add("cloud_mask", lambda s, d: prep.mask_invalid(t(s, d, "events").select(F.col("user_id").alias("series_id"), cubes.slot_of("ts", 86_400).alias("t"), "event_type", F.col("value").alias("y")), F.col("event_type") == "error").groupBy("series_id", "t").agg(F.count("y").alias("n_valid"), rnd(F.avg("y")).alias("y")),
        f"SELECT CAST(user_id AS BIGINT) AS series_id, {cubes._slots('ts', 86_400)} AS t, count(CASE WHEN {clear} THEN value END) AS n_valid, {sql_rnd(f'avg(CASE WHEN {clear} THEN value END)')} AS y FROM events GROUP BY 1, 2")
    add("region_mask", lambda s, d: prep.restrict(sup(s, d), t(s, d, "supplier").filter("s_acctbal > 0").select(F.col("s_suppkey").alias("series_id"))).groupBy("series_id").agg(F.count(F.lit(1)).alias("n")),
        W + "SELECT series_id, count(*) AS n FROM cells WHERE series_id IN (SELECT s_suppkey FROM supplier WHERE s_acctbal > 0) GROUP BY series_id")
    add("prune_slices", lambda s, d: prep.prune_empty_slices(cubes.long_cube(s, d, "part_week")), f"WITH {cells_sql('part_week')} SELECT t, count(*) AS n_valid FROM cells GROUP BY t")
    add("resolve_spec", lambda s, d: cased(s).createDataFrame([prep.spec_of(sup(s, d), MonitorSpec(n=208, N=357, freq=52), 209)], "n long, N long"), W + "SELECT CAST(208 AS BIGINT) AS n, CAST(max(t) AS BIGINT) AS \"N\" FROM cells")
    add("densify", lambda s, d: prep.densify(sup(s, d), 357).select("series_id", "t", rnd("y").alias("y")), W + f"SELECT s.series_id, CAST(i AS INT) AS t, {sql_rnd('c.y')} AS y FROM (SELECT DISTINCT series_id FROM cells) s CROSS JOIN range(1, 358) r(i) LEFT JOIN cells c ON c.series_id = s.series_id AND c.t = i")

    def sensors(s: SparkSession, d: str) -> DataFrame:
        rows = t(s, d, "lineitem").select(F.col("l_suppkey").alias("series_id"), cubes.week_of("l_shipdate", "1995-01-02").alias("t"), F.col("l_quantity").alias("y"), "l_returnflag")
        return files.merge_sensors([rows.filter(F.col("l_returnflag") == k).drop("l_returnflag") for k in "ANR"]).select("series_id", "t", rnd("y").alias("y"))

    add("merge_sources", sensors, W + f"SELECT series_id, t, {sql_rnd('y')} AS y FROM cells")
    add("chunk_profile", lambda s, d: prep.chunk_profile(cubes.long_cube(s, d, "part_week"), 357).select("chunk_id", "cells", "series", rnd("missing_share").alias("missing_share")),
        f"WITH {cells_sql('part_week')} SELECT CAST(series_id % 50 AS INT) AS chunk_id, count(*) AS cells, count(DISTINCT series_id) AS series, {sql_rnd('1 - count(*) / (count(DISTINCT series_id) * 357.0)')} AS missing_share FROM cells GROUP BY 1")
    add("missing_profile", lambda s, d: prep.missing_profile(sup(s, d), 357), W + "SELECT series_id, CAST(sum(n) AS BIGINT) AS n_valid, CAST(count(*) * 357 - sum(n) AS BIGINT) AS n_missing FROM (SELECT series_id, count(*) AS n FROM cells GROUP BY series_id) q GROUP BY ROLLUP (series_id)")
    add("missing_profile_by_slice", lambda s, d: prep.missing_by_slice(sup(s, d), 357),
        W + "SELECT series_id, CAST(NULL AS INT) AS t, count(*) AS n_valid, 357 - count(*) AS n_missing FROM cells GROUP BY series_id UNION ALL SELECT NULL, CAST(i AS INT), count(c.t), (SELECT count(DISTINCT series_id) FROM cells) - count(c.t) FROM range(1, 358) r(i) LEFT JOIN cells c ON c.t = i GROUP BY i")
    add("pack_series", lambda s, d: st.pack(sup(s, d), 357).select("series_id", F.size("y").alias("n"), F.size(F.filter("y", lambda v: v.isNotNull())).alias("n_valid"), rnd(F.get("y", F.lit(0))).alias("y1")), W + f"SELECT series_id, 357 AS n, CAST(count(*) AS INT) AS n_valid, {sql_rnd('max(CASE WHEN t = 1 THEN y END)')} AS y1 FROM cells GROUP BY series_id")
    add("unpack_series", lambda s, d: st.unpack(st.pack(sup(s, d), 357)).select("series_id", "t", rnd("y").alias("y")), W + f"SELECT series_id, t, {sql_rnd('y')} AS y FROM cells")
    same = W + f"SELECT series_id, t, {sql_rnd('y')} AS y FROM cells"
    add("scan_parquet", lambda s, d: t(s, d, "lineitem").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"), rnd(F.sum("l_quantity"), 2).alias("quantity")), f"SELECT l_returnflag, count(*) AS n, {sql_rnd('sum(l_quantity)', 2)} AS quantity FROM lineitem GROUP BY 1")
    add("scan_pruned", lambda s, d: t(s, d, "lineitem").filter("l_shipdate >= '2001-01-01'").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")), "SELECT l_suppkey, count(*) AS n FROM lineitem WHERE l_shipdate >= '2001-01-01' GROUP BY 1")

    def cube_trip(s: SparkSession, d: str, tiles: list[int] | None = None) -> DataFrame:
        path = files.scratch(s, "cube")
        files.write_cube(st.pack(sup(s, d), 357), path, 8)
        return st.unpack(files.read_cube(s, path, tiles)).select("series_id", "t", rnd("y").alias("y"))

    add("cube_roundtrip", cube_trip, same)
    add("cube_read_pruned", lambda s, d: cube_trip(s, d, [0, 3]), W + f"SELECT series_id, t, {sql_rnd('y')} AS y FROM cells WHERE series_id % 8 IN (0, 3)")
    for fmt in ("csv", "json", "orc"):
        add(f"io_roundtrip_{fmt}", lambda s, d, fmt=fmt: files.round_trip(sup(s, d), fmt).select("series_id", "t", rnd("y").alias("y")), same)

    def restart(s: SparkSession, d: str) -> DataFrame:
        tiles = prep.assign_chunks(sup(s, d).select("series_id").distinct(), 10).withColumnRenamed("chunk_id", "tile_id")
        return files.pending_tiles(tiles, s.range(4).select(F.col("id").cast("int").alias("tile_id"))).groupBy("tile_id").agg(F.count(F.lit(1)).alias("n"))

    add("pending_tiles", restart, W + "SELECT CAST(series_id % 10 AS INT) AS tile_id, count(DISTINCT series_id) AS n FROM cells WHERE series_id % 10 > 3 GROUP BY 1")


def _operators() -> None:
    S, S2 = MonitorSpec(n=208, N=357, freq=52, k=3, lam=1.25), MonitorSpec(n=208, N=357, freq=52, k=3, lam=2.0)
    t = cubes.table
    sup = lambda s, d: cubes.long_cube(s, d, "supplier_week")
    summ = lambda s, d, spec=S: st.blocked(sup(s, d), spec)
    placed = lambda s, d, spec=S: report.with_regions(summ(s, d, spec), t(s, d, "supplier"), t(s, d, "nation"), t(s, d, "region"))
    P = "placed AS (SELECT s.*, n_name, r_name, CAST(year(DATE '1995-01-02' + CAST((first_break_t - 1) * 7 AS INT)) AS INT) AS break_year FROM summary s JOIN supplier ON s_suppkey = series_id JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
    psql = lambda select, spec=S: f"WITH {monitor_ctes(spec, cells_sql('supplier_week'))},\n{P}\n{select}"
    mean = f"{sql_rnd('avg(magnitude_mosum)')} AS mean_magnitude"
    neat = lambda df: df.withColumn("mean_magnitude", rnd("mean_magnitude"))
    add("loss_map", lambda s, d: neat(report.loss_map(placed(s, d))), psql(f"SELECT break_year, n_name, count(*) AS n_loss, {mean} FROM placed WHERE first_break_t IS NOT NULL AND magnitude_mosum < 0 GROUP BY 1, 2"))
    hit = "FROM placed WHERE first_break_t IS NOT NULL GROUP BY"
    add("break_rollup", lambda s, d: neat(report.rolled(placed(s, d), "rollup")), psql(f"SELECT r_name, n_name, break_year, count(*) AS n_break, {mean} {hit} ROLLUP (r_name, n_name, break_year)"))
    add("break_cube", lambda s, d: neat(report.rolled(placed(s, d), "cube")), psql(f"SELECT r_name, break_year, count(*) AS n_break, {mean} {hit} CUBE (r_name, break_year)"))
    add("break_grouping_sets", lambda s, d: neat(report.rolled(placed(s, d), "sets")), psql(f"SELECT r_name, n_name, break_year, count(*) AS n_break, {mean} {hit} GROUPING SETS ((r_name), (n_name), (break_year))"))
    loss = "FROM placed WHERE first_break_t IS NOT NULL AND magnitude_mosum < 0"
    cols = f"series_id, CAST(first_break_t AS INT) AS first_break_t, {sql_rnd('magnitude_mosum')} AS magnitude_mosum"
    pick = lambda df, *more: df.select("series_id", F.col("first_break_t").cast("int").alias("first_break_t"), rnd("magnitude_mosum").alias("magnitude_mosum"), *more)
    add("topk_loss", lambda s, d: pick(report.top_losses(placed(s, d), 10)), psql(f"SELECT {cols} {loss} ORDER BY placed.magnitude_mosum, series_id LIMIT 10"))
    add("topk_loss_per_region", lambda s, d: pick(report.top_losses(placed(s, d), 3, "r_name"), "r_name", "rank"), psql(f"SELECT * FROM (SELECT {cols}, r_name, CAST(row_number() OVER (PARTITION BY r_name ORDER BY placed.magnitude_mosum, series_id) AS INT) AS rank {loss}) q WHERE rank <= 3"))
    add("magnitude_percentiles", lambda s, d: placed(s, d).groupBy("r_name").agg(*[rnd(F.percentile_approx("magnitude_mosum", p, 10_000)).alias(f"p{int(p * 100)}") for p in (0.1, 0.5, 0.9)]),
        psql("SELECT r_name, " + ", ".join(f"{sql_rnd(f'quantile_disc(magnitude_mosum, {p})')} AS p{int(p * 100)}" for p in (0.1, 0.5, 0.9)) + " FROM placed GROUP BY 1"))
    add("magnitude_ranks", lambda s, d: report.ranked(placed(s, d), "r_name", ["magnitude_mosum", "series_id"], 4).select("series_id", "r_name", "rk", "quartile"),
        psql("SELECT series_id, r_name, CAST(row_number() OVER w AS BIGINT) AS rk, CAST(ntile(4) OVER w AS INT) AS quartile FROM placed WINDOW w AS (PARTITION BY r_name ORDER BY magnitude_mosum NULLS FIRST, series_id)"))
    add("break_onsets", lambda s, d: report.onsets(rel.paths(sup(s, d), S)).select("series_id", "t"), _paths_sql(S, "SELECT series_id, t FROM (SELECT *, lag(is_break, 1, 0) OVER (PARTITION BY series_id ORDER BY t) AS before FROM paths) q WHERE is_break = 1 AND before = 0"))
    add("break_pairs", lambda s, d: report.theta_pairs(placed(s, d), 8), psql("SELECT x.n_name, x.series_id AS a, y.series_id AS b FROM placed x JOIN placed y ON x.n_name = y.n_name AND x.series_id < y.series_id AND abs(x.first_break_t - y.first_break_t) <= 8"))
    add("asof_last_valid", lambda s, d: report.asof_last_valid(sup(s, d), summ(s, d)).withColumn("last_y", rnd("last_y")), _paths_sql(S, f"SELECT series_id, first_break_t, t AS last_t, {sql_rnd('y')} AS last_y FROM (SELECT s.series_id, CAST(s.first_break_t AS INT) AS first_break_t, c.t, c.y, row_number() OVER (PARTITION BY s.series_id ORDER BY c.t DESC) AS k FROM summary s JOIN cells c ON c.series_id = s.series_id AND c.t < s.first_break_t) q WHERE k = 1"))
    add("null_safe_compare", lambda s, d: report.diff_rows(summ(s, d), summ(s, d, S2), "first_break_t"), _two(S, S2, "SELECT a.series_id, CAST(a.first_break_t AS INT) AS left_value, CAST(b.first_break_t AS INT) AS right_value FROM summary_a a JOIN summary_b b ON a.series_id = b.series_id WHERE a.first_break_t IS DISTINCT FROM b.first_break_t"))
    add("compare_runs", lambda s, d: accuracy.agreement(summ(s, d), st.packed_jvm(sup(s, d), S)).select("series", "unmatched", "flag_mismatches", (F.col("max_abs") < 1e-9).alias("close")), "SELECT count(DISTINCT l_suppkey) AS series, CAST(0 AS BIGINT) AS unmatched, CAST(0 AS BIGINT) AS flag_mismatches, true AS \"close\" FROM lineitem")
    broke = lambda df: df.filter("first_break_t is not null").select("series_id")
    add("flagged_both", lambda s, d: broke(summ(s, d)).intersect(broke(summ(s, d, S2))), _two(S, S2, "SELECT series_id FROM summary_a WHERE first_break_t IS NOT NULL INTERSECT SELECT series_id FROM summary_b WHERE first_break_t IS NOT NULL"))
    SP = S.with_(sigma_rule="as_printed")
    add("flagged_only_printed_sigma", lambda s, d: broke(summ(s, d, SP)).exceptAll(broke(summ(s, d))), _two(SP, S, "SELECT series_id FROM summary_a WHERE first_break_t IS NOT NULL EXCEPT SELECT series_id FROM summary_b WHERE first_break_t IS NOT NULL"))
    add("union_runs", lambda s, d: sweep.monitor_grid(sup(s, d), {"a": S, "b": S2}).groupBy("run").agg(F.count("first_break_t").alias("n_break")), _two(S, S2, "SELECT 'a' AS run, count(first_break_t) AS n_break FROM summary_a UNION ALL SELECT 'b', count(first_break_t) FROM summary_b"))
    line = ["l_orderkey", "l_linenumber", "l_suppkey", "l_partkey", "l_shipdate"]
    add("dedup_acquisitions", lambda s, d: (lambda x: x.unionByName(x).dropDuplicates(line).groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")))(t(s, d, "lineitem").select(line)), "SELECT l_suppkey, count(*) AS n FROM (SELECT DISTINCT l_orderkey, l_linenumber, l_suppkey, l_partkey, l_shipdate FROM lineitem) q GROUP BY 1")
    add("unfitted_series", lambda s, d: (lambda c: c.select("series_id").distinct().join(rel.fit(c, MonitorSpec(n=48, N=80, freq=12, k=1)).filter("beta is not null"), "series_id", "left_anti"))(cubes.long_cube(s, d, "customer_month")), monitor_sql(MonitorSpec(n=48, N=80, freq=12, k=1), cells_sql("customer_month"), "SELECT DISTINCT series_id FROM cells WHERE series_id NOT IN (SELECT series_id FROM fits)"))
    for key, hint in {"join_broadcast_design": "broadcast", "join_fit": "merge", "join_shuffle_hash": "shuffle_hash"}.items():
        add(key, lambda s, d, hint=hint: sup(s, d).join(rel.fit(sup(s, d), S.with_(k=1)).hint(hint), "series_id").groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), rnd(F.max(F.col("beta")[0])).alias("b0")), _paths_sql(S.with_(k=1), f"SELECT series_id, count(*) AS n, {sql_rnd('max(b0)')} AS b0 FROM cells JOIN fits USING (series_id) GROUP BY 1"))
    years = [(y, f"{y}-01-01", f"{y + 1}-01-01") for y in range(1998, 2002)]
    add("join_periods", lambda s, d: t(s, d, "lineitem").join(F.broadcast(s.createDataFrame(years, "period int, a string, b string")), (F.col("l_shipdate") >= F.col("a").cast("timestamp_ntz")) & (F.col("l_shipdate") < F.col("b").cast("timestamp_ntz"))).groupBy("period").agg(F.count(F.lit(1)).alias("n")), "SELECT CAST(year(l_shipdate) AS INT) AS period, count(*) AS n FROM lineitem WHERE year(l_shipdate) BETWEEN 1998 AND 2001 GROUP BY 1")
    add("filter_history", lambda s, d: prep.history(t(s, d, "lineitem"), "l_shipdate", "1998-12-28").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")), "SELECT l_suppkey, count(*) AS n FROM lineitem WHERE l_shipdate < '1998-12-28' GROUP BY 1")
    add("filter_monitoring", lambda s, d: prep.monitoring(t(s, d, "lineitem"), "l_shipdate", "1998-12-28", "2000-01-01").groupBy("l_suppkey").agg(F.count(F.lit(1)).alias("n")), "SELECT l_suppkey, count(*) AS n FROM lineitem WHERE l_shipdate >= '1998-12-28' AND l_shipdate < '2000-01-01' GROUP BY 1")
    add("sample_series", lambda s, d: prep.pick_series(cubes.long_cube(s, d, "part_week"), 50), f"WITH {cells_sql('part_week')} SELECT series_id FROM (SELECT DISTINCT series_id FROM cells) q ORDER BY series_id * 7919 % 10007, series_id LIMIT 50")
    add("approx_series_count", lambda s, d: cubes.long_cube(s, d, "part_week").agg(F.approx_count_distinct("series_id").alias("series")))
    starts = [157, 209, 261, 313]
    runs = sweep.periods(starts, 52, S.with_(k=1, lam=2.0))
    both = lambda df: df.select("run", "series_id", "status", F.col("n_bar").cast("long").alias("n_bar"), F.col("first_break_t").cast("int").alias("first_break_t"), F.col("n_breaks").cast("int").alias("n_breaks"), rnd("magnitude_mosum").alias("magnitude_mosum"))
    one = f"series_id, status, n_bar, CAST(first_break_t AS INT) AS first_break_t, CAST(n_breaks AS INT) AS n_breaks, {sql_rnd('magnitude_mosum')} AS magnitude_mosum"
    many = lambda specs: " UNION ALL ".join(f"SELECT * FROM (WITH {monitor_ctes(sp, cells_sql('supplier_week'))} SELECT '{name}' AS run, {one} FROM summary) x" for name, sp in specs.items())
    add("period_sweep", lambda s, d: both(sweep.monitor_grid(sup(s, d), runs)), many(runs))
    add("period_sweep_sums", lambda s, d: rel.coefficients(sweep.cumulative_sums(sup(s, d), S.with_(k=1), starts).withColumn("series_id", F.col("series_id") * 1000 + F.col("start")), S.with_(k=1)).select(F.expr("series_id div 1000").alias("series_id"), (F.col("series_id") % 1000).cast("int").alias("start"), F.col("n_bar").cast("long").alias("n_bar"), *[rnd(F.col("beta")[a]).alias(f"b{a}") for a in range(4)]),
        " UNION ALL ".join(f"SELECT * FROM (WITH {monitor_ctes(sp, cells_sql('supplier_week'))} SELECT series_id, {sp.n + 1} AS start, n_bar, " + ", ".join(f"{sql_rnd(f'b{a}')} AS b{a}" for a in range(4)) + " FROM fits) x" for sp in runs.values()))
    grid = {f"k{k}_n{n}": MonitorSpec(n=n, N=357, freq=52, k=k, lam=2.0) for k in (0, 1, 2, 3) for n in (156, 208, 260)}
    add("k_sweep", lambda s, d: both(sweep.monitor_grid(sup(s, d), grid)), many(grid))
    for lam in (1.25, 2.0, 2.5, 3.0):
        sp = S.with_(lam=lam)
        key = "planted_breaks" if lam == 2.5 else f"planted_breaks_{str(lam).replace('.', '_')}"
        cells = cells_sql("supplier_week").replace("cells AS", "plain AS") + ",\ncells AS (SELECT series_id, t, CASE WHEN series_id % 4 = 0 AND t >= 261 THEN y - 10 ELSE y END AS y FROM plain)"
        add(key, lambda s, d, sp=sp: accuracy.planted_scores(st.blocked(cubes.planted(sup(s, d)), sp)),
            monitor_sql(sp, cells, "SELECT count(CASE WHEN c THEN 1 END) AS changed, count(CASE WHEN c AND f >= 261 THEN 1 END) AS found, count(CASE WHEN c AND f < 261 THEN 1 END) AS early, count(CASE WHEN NOT c THEN 1 END) AS unchanged, count(CASE WHEN NOT c AND f IS NOT NULL THEN 1 END) AS false_alarms, median(CASE WHEN c AND f >= 261 THEN f - 261 END) AS median_delay, count(CASE WHEN c AND f >= 261 AND m < 0 THEN 1 END) AS right_sign FROM (SELECT series_id % 4 = 0 AS c, first_break_t AS f, magnitude_mosum AS m FROM summary) q"))
    values = ", ".join(f"('{n}', {M}, {N}, {h})" for n, M, N, h in cost.SETS)
    add("cost_flops", lambda s, d: cost.table(cased(s)), f"SELECT name, CAST(M AS BIGINT) AS \"M\", CAST(dates AS BIGINT) AS \"N\", CAST(h AS BIGINT) AS n, CAST(256 AS BIGINT) * M * h AS flops_gram, CAST(3072 AS BIGINT) * M AS flops_inverse, CAST(256 AS BIGINT) * M * h + CAST(3072 AS BIGINT) * M + CAST(32 AS BIGINT) * M * h + CAST(128 AS BIGINT) * M + CAST(16 AS BIGINT) * M * dates + CAST(M AS BIGINT) * dates + CAST(3 AS BIGINT) * M * h + CAST(10 AS BIGINT) * M * (dates - h) AS flops_total FROM (VALUES {values}) v(name, M, dates, h)")
    sized = ["supplier_week", "part_month", "customer_month", "user_8h"]
    counts = " UNION ALL ".join(f"SELECT '{name}' AS name, count(DISTINCT {c.series}) AS M, {c.n} AS h FROM {c.source}" for name, c in cubes.cube_definitions().items() if name in sized)
    add("cost_traffic", lambda s, d: cost.traffic_table(cubes.sizes(s, d, sized)), f"SELECT name, 192.0::DOUBLE * M * h AS flat_padded, 288.0::DOUBLE * M * h AS flat_filtered, 192.0::DOUBLE * M * h / 30 AS tiled, 30 AS gram_reuse, 24 AS inverse_reuse FROM ({counts}) v")


def _two(a: MonitorSpec, b: MonitorSpec, select: str) -> str:
    part = lambda sp, name: f"{name} AS (WITH {monitor_ctes(sp, cells_sql('supplier_week'))} SELECT * FROM summary)"
    return f"WITH {part(a, 'summary_a')}, {part(b, 'summary_b')} {select}"


def _functions() -> None:
    t = cubes.table
    sup = lambda s, d: cubes.long_cube(s, d, "supplier_week")
    add("calendar_dates", lambda s, d: cubes.calendar(sup(s, d)).select("t", F.date_add(F.lit("1995-01-02").cast("date"), ((F.col("t") - 1) * 7).cast("int")).alias("monday")),
        f"WITH {cells_sql('supplier_week')} SELECT DISTINCT t, CAST(DATE '1995-01-02' + CAST((t - 1) * 7 AS INT) AS DATE) AS monday FROM cells")
    add("props_json", lambda s, d: t(s, d, "events").select(F.get_json_object("props", "$.k").cast("int").alias("k"), "value").groupBy("k").agg(F.count(F.lit(1)).alias("n"), rnd(F.avg("value")).alias("mean")), f"SELECT CAST(regexp_extract(props, ': *(-?[0-9]+)', 1) AS INT) AS k, count(*) AS n, {sql_rnd('avg(value)')} AS mean FROM events GROUP BY 1")
    S = MonitorSpec(n=208, N=357, freq=52, k=3, lam=1.25)
    kind = "series_id long, first_break_t int, n_breaks int"
    add("summary_json", lambda s, d: st.blocked(sup(s, d), S).select(F.to_json(F.struct("series_id", "first_break_t", "n_breaks")).alias("j")).select(F.from_json("j", kind).alias("r")).select("r.*"), _paths_sql(S, "SELECT series_id, CAST(first_break_t AS INT) AS first_break_t, CAST(n_breaks AS INT) AS n_breaks FROM summary"))
    add("tile_names", lambda s, d: t(s, d, "supplier").select("s_suppkey", F.concat_ws("_", F.lit("tile"), F.lpad(F.pmod("s_suppkey", F.lit(8)).cast("string"), 3, "0"), F.lower(F.substring("s_name", 1, 4))).alias("tile")), "SELECT s_suppkey, 'tile_' || lpad(CAST(s_suppkey % 8 AS VARCHAR), 3, '0') || '_' || lower(substr(s_name, 1, 4)) AS tile FROM supplier")
    add("text_line_stats", lambda s, d: t(s, d, "documents").select("lang", F.size(F.split("text", "\n")).cast("long").alias("lines"), F.char_length("text").cast("long").alias("chars")).groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("lines").alias("lines"), F.sum("chars").alias("chars")), "SELECT lang, count(*) AS n, CAST(sum(len(string_split(text, chr(10)))) AS BIGINT) AS lines, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents GROUP BY 1")
    add("text_word_counts", lambda s, d: t(s, d, "documents").select("lang", F.regexp_count("text", F.lit(r"[^ \t\n\r]+")).cast("long").alias("words")).groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("words").alias("words")), r"SELECT lang, count(*) AS n, CAST(sum(len(regexp_extract_all(text, '[^ \t\n\r]+'))) AS BIGINT) AS words FROM documents GROUP BY 1")
    S1 = MonitorSpec(n=208, N=357, freq=52, k=1, lam=2.0)

    def inverted(s: SparkSession, d: str) -> DataFrame:
        flat = F.flatten(linear.matrix(rel.gram_cells(4)))
        inv = rel.masked_sums(sup(s, d), S1).select("series_id", udfs.invert_gram(flat).alias("v"))
        return inv.select("series_id", F.posexplode("v").alias("i", "x")).select("series_id", F.expr("i div 4").cast("int").alias("r"), (F.col("i") % 4).alias("c"), rnd("x", 8).alias("v"))

    add("udf_invert_gram", inverted, _SQL["gram_inverse"])
    add("udaf_mosum_mean", lambda s, d: rel.paths(sup(s, d), S1).filter("mosum is not null").groupBy("series_id").agg(rnd(udfs.mosum_mean("mosum")).alias("magnitude_mosum")), _paths_sql(S1, f"SELECT series_id, {sql_rnd('magnitude_mosum')} AS magnitude_mosum FROM summary WHERE magnitude_mosum IS NOT NULL"))

    def table_function(s: SparkSession, d: str) -> DataFrame:
        udfs.register_all(s)
        st.pack(sup(s, d), 357).createOrReplaceTempView("trendwatch_packed")
        return s.sql("SELECT p.series_id, m.t, round(m.mosum, 6) + 0.0D AS mosum, m.is_break FROM trendwatch_packed p, LATERAL monitor_series(p.y, 208, 1, 52.0D, 0.25D, 2.0D) m")

    add("udtf_monitor_series", table_function, _paths_sql(S1, f"SELECT series_id, t, {sql_rnd('mosum')} AS mosum, is_break FROM paths WHERE pos > n_bar"))


def _streams() -> None:
    ev = online.event_stream
    naive = lambda df, *cols: df.withColumns({c: F.date_format(c, "yyyy-MM-dd HH:mm:ss") for c in cols})
    mark = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
    stamp = lambda c: f"strftime({c}, '%Y-%m-%d %H:%M:%S')"
    add("stream_bins_tumbling", lambda s, d: naive(online.drained(online.tumbling(ev(s, d))), "start").withColumn("y", rnd("y")),
        f"SELECT user_id, {stamp('b')} AS start, count(*) AS n, {sql_rnd('avg(value)')} AS y FROM (SELECT *, time_bucket(INTERVAL 8 HOURS, ts, TIMESTAMP '2024-01-01') AS b FROM events) q WHERE b + INTERVAL 8 HOURS <= {mark} GROUP BY user_id, b")
    add("stream_bins_sliding", lambda s, d: naive(online.drained(online.sliding(ev(s, d))), "start"),
        f"SELECT event_type, {stamp('b')} AS start, count(*) AS n FROM (SELECT event_type, CAST(CAST(ts AS DATE) - CAST(i AS INT) AS TIMESTAMP) AS b FROM events, range(0, 2) r(i)) q WHERE b + INTERVAL 2 DAYS <= {mark} GROUP BY event_type, b")
    add("stream_bins_session", lambda s, d: naive(online.drained(online.sessions(ev(s, d))), "start", "end"),
        f"""SELECT user_id, {stamp('min(ts)')} AS start, {stamp("max(ts) + INTERVAL 6 HOURS")} AS "end", count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM (SELECT *, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOURS THEN 1 ELSE 0 END AS fresh FROM events) q) z GROUP BY user_id, k HAVING max(ts) + INTERVAL 6 HOURS <= {mark}""")
    add("stream_dedup", lambda s, d: online.drained(online.deduplicated(ev(s, d))).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "SELECT event_type, count(DISTINCT event_id) AS n FROM events GROUP BY 1")
    add("stream_interval_join", lambda s, d: online.drained(online.interval_join(ev(s, d), 120)), "SELECT e.user_id, p.event_id AS purchase_id, e.event_id AS error_id FROM events e JOIN events p ON e.user_id = p.user_id AND e.event_type = 'error' AND p.event_type = 'purchase' AND e.ts >= p.ts AND e.ts <= p.ts + INTERVAL 120 MINUTES")
    add("stream_complete", lambda s, d: online.drained(ev(s, d).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "complete"), "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
    S = MonitorSpec(n=45, N=90, freq=21, k=1, lam=2.0)

    def monitored(s: SparkSession, d: str) -> DataFrame:
        fits = online.history_fits(cubes.long_cube(s, d, "user_8h"), S)
        events = ev(s, d)
        return online.drained(online.online_monitor(events, files.written(fits, "fits"), S, 28_800, "2024-01-01")).select("series_id", "t", rnd("mosum").alias("mosum"), "is_break")

    closed = f"t * INTERVAL 8 HOURS + TIMESTAMP '2024-01-01' <= {mark}"
    add("stream_monitor", monitored, monitor_sql(S, cells_sql("user_8h"), f"SELECT series_id, t, {sql_rnd('mosum')} AS mosum, is_break FROM paths WHERE pos > n_bar AND sigma > 0 AND {closed}"))

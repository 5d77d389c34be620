"""Query keys of jobs, measures and the remaining operators (see ``catalog`` for the method's own)."""

from __future__ import annotations

from collections.abc import Callable
from datetime import date

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from trendwatch import catalog
from trendwatch.operators import accuracy
from trendwatch.operators import monitor as rel
from trendwatch.oracle import cells_sql, monitor_sql
from trendwatch.plans import kernels, tiles
from trendwatch.plans import strategies as st
from trendwatch.sources import cubes, files
from trendwatch.spec import MonitorSpec
from trendwatch.streaming import online

WEEKS = MonitorSpec(n=208, N=357, freq=52, k=3, lam=1.25)
PART_WEEKS = MonitorSpec(n=208, N=357, freq=52, k=1, lam=2.0)
MONTHS = 83
ELAPSED = tuple(float((date(1995 + m // 12, m % 12 + 1, 1) - date(1995, 1, 1)).days) for m in range(MONTHS))
ELAPSED_SQL = "date_diff('day', DATE '1995-01-01', CAST(DATE '1995-01-01' + to_months(CAST(i - 1 AS INT)) AS DATE))"
DAYS = MonitorSpec(n=48, N=MONTHS, freq=365.25, k=2, lam=1.5, axis=ELAPSED)
EIGHT_HOURS = MonitorSpec(n=45, N=90, freq=21, k=1, lam=2.0)


def weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cubes.long_cube(spark, sf_dir, "supplier_week")


def elapsed_days(spark: SparkSession, sf_dir: str, strategy: str = "blocked") -> DataFrame:
    """Months begin at uneven distances: trend and season are taken at elapsed days, the season being a year of days."""
    return catalog.shown(st.monitor(cubes.long_cube(spark, sf_dir, "supplier_month"), DAYS, strategy), 2)


def tile_job(spark: SparkSession, sf_dir: str) -> DataFrame:
    root = files.scratch(spark, "tiles")
    tiles.run_tiles(cubes.long_cube(spark, sf_dir, "part_week"), PART_WEEKS, root)
    return catalog.shown(tiles.tile_summary(spark, root))


def tile_restart(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A job that stopped after 20 of 50 chunks, with one more half written, starts again and ends with the same rows."""
    root, cells = files.scratch(spark, "tiles"), cubes.long_cube(spark, sf_dir, "part_week")
    tiles.run_tiles(cells, PART_WEEKS, root, only=range(20))
    unfinished = st.monitor_packed_blocks(tiles.packed_tiles(spark, root, 20), PART_WEEKS).limit(1)
    unfinished.write.option("mapreduce.fileoutputcommitter.marksuccessfuljobs", "false").parquet(f"{root}/summary/chunk-00020")
    again = tiles.run_tiles(cells, PART_WEEKS, root)
    if [r["chunk"] for r in again] != list(range(20, 50)):
        raise AssertionError("a restart must run the chunks without a marker, and no others")
    return catalog.shown(tiles.tile_summary(spark, root))


def reference_agreement(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Summaries, coefficients and paths of the batched and the relational form against the least-squares reference."""
    cells = weeks(spark, sf_dir)
    rows = accuracy.against_reference(rel.one_cell_each(cells), WEEKS)
    return rows.select("strategy", "series", "flag_mismatches", *[(F.col(c) < 1e-8).alias(c.replace("max_", "close_")) for c in ("max_summary", "max_beta", "max_path")])


def masked_cross(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Trend regressors times season regressors under each series' own history mask: two matrices, not one."""
    cells, spec = weeks(spark, sf_dir), WEEKS
    products = kernels.masked_cross_frame(st.pack_sparse(cells, spec.N), spec, [0, 1], list(range(2, spec.K)))
    return products.select("series_id", "a", "b", catalog.rnd("v", 4).alias("v"))


def path_places(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Where each residual stands among its series' own, and the third observed time of the series."""
    rows = rel.residuals(weeks(spark, sf_dir), WEEKS)
    by_size = Window.partitionBy("series_id").orderBy("resid", "t")
    whole = Window.partitionBy("series_id").orderBy("t").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return rows.select("series_id", "t", catalog.rnd(F.percent_rank().over(by_size)).alias("pr"), F.nth_value("t", 3).over(whole).alias("third_t"))


def bucketed_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells and fits in tables bucketed by series meet without an exchange."""
    cells = weeks(spark, sf_dir)
    fits = rel.fit(cells, WEEKS.with_(k=1)).select("series_id", F.col("beta")[0].alias("b0"))
    a, b = (files.write_bucketed(df, files.table_name(name), "series_id", 8) for df, name in ((cells, "cells"), (fits, "fits")))
    return a.join(b, "series_id").groupBy("series_id").agg(F.count(F.lit(1)).alias("n"), catalog.rnd(F.max("b0")).alias("b0"))


def catch_up(spark: SparkSession, sf_dir: str) -> DataFrame:
    cells = files.written(cubes.long_cube(spark, sf_dir, "user_8h"), "cells")
    flags = online.catch_up(online.history_fits(cells, EIGHT_HOURS), cells, EIGHT_HOURS)
    return flags.select("series_id", "t", catalog.rnd("mosum").alias("mosum"), "is_break")


def foreach_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts by kind, each batch under its own number, so a batch that comes twice counts once."""
    out = files.scratch(spark, "batches")

    def write(rows: DataFrame, number: int) -> None:
        rows.groupBy("event_type").agg(F.count(F.lit(1)).alias("n")).write.mode("overwrite").parquet(f"{out}/batch={number}")

    online.each_batch(online.event_stream(spark, sf_dir), write)
    return spark.read.schema("event_type string, n long").parquet(f"{out}/batch=*").groupBy("event_type").agg(F.sum("n").alias("n"))


def updates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last state of each key of an update stream."""
    counts = online.event_stream(spark, sf_dir).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))
    return online.drained(counts, "update").groupBy("event_type").agg(F.max("n").alias("n"))


def series_stats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Spread, linear association with time, and the times of the extremes of each series (of cells with one value, the
    first: ties go by time)."""
    rows = weeks(spark, sf_dir)
    low, high = F.struct("y", "t"), F.struct("y", -F.col("t"))
    one = rows.groupBy("series_id").agg(F.stddev("y").alias("sd"), F.corr("t", "y").alias("r"), F.min_by("t", low).alias("lowest_t"), F.max_by("t", high).alias("highest_t"))
    return one.select("series_id", catalog.rnd("sd").alias("sd"), catalog.rnd("r").alias("r"), "lowest_t", "highest_t")


def fill(add: Callable[..., None]) -> None:
    six, parts = catalog.sql_rnd, monitor_sql(PART_WEEKS, cells_sql("part_week"), catalog.SHOWN_SQL)
    add("elapsed_days", elapsed_days, monitor_sql(DAYS, cells_sql("supplier_month"), catalog.shown_sql(2), ELAPSED_SQL))
    add("elapsed_days_relational", lambda s, d: elapsed_days(s, d, "relational"), monitor_sql(DAYS, cells_sql("supplier_month"), catalog.shown_sql(2), ELAPSED_SQL))
    add("tile_job", tile_job, parts)
    add("tile_restart", tile_restart, parts)
    one = "(SELECT count(DISTINCT series_id) FROM cells) AS series, CAST(0 AS BIGINT) AS flag_mismatches, true AS close_summary, true AS close_beta, true AS close_path"
    add("reference_agreement", reference_agreement, f"WITH {cells_sql('supplier_week')} SELECT 'blocked' AS strategy, {one} UNION ALL SELECT 'relational', {one}")
    cells = " UNION ALL ".join(f"SELECT series_id, CAST({a} AS INT) AS a, CAST({b - 2} AS INT) AS b, {six(f'm{a}_{b}', 4)} AS v FROM sums" for a in (0, 1) for b in range(2, 8))
    add("masked_cross", masked_cross, monitor_sql(WEEKS, cells_sql("supplier_week"), cells))
    add("path_places", path_places, monitor_sql(WEEKS, cells_sql("supplier_week"), f"SELECT series_id, t, {six('percent_rank() OVER (PARTITION BY series_id ORDER BY resid, t)')} AS pr, nth_value(t, 3) OVER (PARTITION BY series_id ORDER BY t ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS third_t FROM resid"))
    add("series_stats", series_stats, f"WITH {cells_sql('supplier_week')} SELECT series_id, {six('stddev_samp(y)')} AS sd, {six('corr(t, y)')} AS r, arg_min(t, (y, t)) AS lowest_t, arg_max(t, (y, -t)) AS highest_t FROM cells GROUP BY series_id")
    add("bucketed_join", bucketed_join, monitor_sql(WEEKS.with_(k=1), cells_sql("supplier_week"), f"SELECT series_id, count(*) AS n, {six('max(b0)')} AS b0 FROM cells JOIN fits USING (series_id) GROUP BY 1"))
    add("catch_up", catch_up, monitor_sql(EIGHT_HOURS, cells_sql("user_8h"), f"SELECT series_id, t, {six('mosum')} AS mosum, is_break FROM paths WHERE pos > n_bar AND sigma > 0"))
    counts = "SELECT event_type, count(*) AS n FROM events GROUP BY 1"
    add("stream_foreach_batch", foreach_batch, counts)
    add("stream_update", updates, counts)

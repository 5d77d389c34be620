"""Maps and reports over summaries.

Series without a break have NULL there and count in no map; a magnitude that is NULL (no ``ok`` status) is never a loss and
comes first in ranks. Ties go by series. A summary without rows gives an empty report.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def with_regions(summary: DataFrame, supplier: DataFrame, nation: DataFrame, region: DataFrame) -> DataFrame:
    """Summary rows with nation, region and the year of the first break (weeks since 1995-01-02)."""
    places = supplier.join(nation, F.col("s_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey"))
    day = F.date_add(F.lit("1995-01-02").cast("date"), ((F.col("first_break_t") - 1) * 7).cast("int"))
    return summary.join(places.select(F.col("s_suppkey").alias("series_id"), "n_name", "r_name"), "series_id").withColumn("break_year", F.year(day))


def loss_map(placed: DataFrame, magnitude: str = "magnitude_mosum") -> DataFrame:
    """Series with a break and a negative magnitude, by year and nation."""
    return placed.filter(F.col("first_break_t").isNotNull() & (F.col(magnitude) < 0)).groupBy("break_year", "n_name").agg(F.count(F.lit(1)).alias("n_loss"), F.avg(magnitude).alias("mean_magnitude"))


def rolled(placed: DataFrame, kind: str) -> DataFrame:
    """Breaks by region, nation and year as rollup, cube or the three single groupings."""
    rows = placed.filter("first_break_t is not null")
    agg = [F.count(F.lit(1)).alias("n_break"), F.avg("magnitude_mosum").alias("mean_magnitude")]
    if kind == "rollup":
        return rows.rollup("r_name", "n_name", "break_year").agg(*agg)
    if kind == "cube":
        return rows.cube("r_name", "break_year").agg(*agg)
    sets = [["r_name"], ["n_name"], ["break_year"]]
    return rows.groupingSets([[F.col(c) for c in s] for s in sets], "r_name", "n_name", "break_year").agg(*agg)


def top_losses(placed: DataFrame, k: int, by: str | None = None) -> DataFrame:
    """The most negative magnitudes, overall or by group; ties by series."""
    rows = placed.filter("first_break_t is not null and magnitude_mosum < 0")
    if by is None:
        return rows.orderBy("magnitude_mosum", "series_id").limit(k)
    w = Window.partitionBy(by).orderBy("magnitude_mosum", "series_id")
    return rows.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k)


def ranked(rows: DataFrame, by: str, order: list[str], tiles: int) -> DataFrame:
    """``rk`` (place by ``order`` within ``by``, from 1) and ``quartile`` (tile of ``tiles``) for few, large groups: rows are
    sorted in ranges, numbered in their range, and moved by the counts of the ranges before; no task holds a group."""
    from trendwatch.sources.files import written

    spread = rows.repartitionByRange(by, *order).withColumn("range", F.spark_partition_id())
    spread = written(spread, "ranked")  # the ranges stay what they are
    counts = spread.groupBy(by, "range").agg(F.count(F.lit(1)).alias("n"))  # a row a group and range
    ahead = Window.partitionBy(by).orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    places = counts.select(by, "range", F.coalesce(F.sum("n").over(ahead), F.lit(0)).alias("ahead"), F.sum("n").over(Window.partitionBy(by)).alias("total"))
    own = F.row_number().over(Window.partitionBy(by, "range").orderBy(*order))
    met = spread.withColumn("own", own).join(places, [by, "range"]).withColumn("rk", (F.col("own") + F.col("ahead")).cast("long"))
    # the first total % tiles tiles hold one row more
    small, more = F.floor(F.col("total") / tiles), F.col("total") % tiles
    at = F.col("rk") - 1
    tile = F.when(at < more * (small + 1), F.floor(at / (small + 1))).otherwise(more + F.floor((at - more * (small + 1)) / F.greatest(small, F.lit(1))))
    return met.withColumn("quartile", (tile + 1).cast("int")).drop("own", "ahead", "total", "range")


def onsets(paths: DataFrame) -> DataFrame:
    """Flags that follow no flag in their series."""
    w = Window.partitionBy("series_id").orderBy("t")
    return paths.withColumn("before", F.coalesce(F.lag("is_break").over(w), F.lit(0))).filter("is_break = 1 and before = 0")


def theta_pairs(placed: DataFrame, weeks: int) -> DataFrame:
    """Pairs of one nation whose first breaks lie at most ``weeks`` apart: equi-join on nation and week bucket (own and
    next), so the range condition never meets all pairs of a nation."""
    a = placed.filter("first_break_t is not null").select("n_name", "series_id", "first_break_t")
    left = a.select("n_name", F.col("series_id").alias("a"), F.col("first_break_t").alias("ta"), F.explode(F.sequence(F.expr(f"(first_break_t div {weeks + 1}) - 1"), F.expr(f"(first_break_t div {weeks + 1}) + 1"))).alias("cell"))
    right = a.select(F.col("n_name").alias("n2"), F.col("series_id").alias("b"), F.col("first_break_t").alias("tb"), F.expr(f"first_break_t div {weeks + 1}").alias("cell2"))
    met = left.join(right, (F.col("n_name") == F.col("n2")) & (F.col("cell") == F.col("cell2")) & (F.col("a") < F.col("b")) & (F.abs(F.col("ta") - F.col("tb")) <= weeks))
    return met.select("n_name", "a", "b")


def asof_last_valid(cells: DataFrame, summary: DataFrame) -> DataFrame:
    """For each break the last valid cell before it: union, one sort, last non-null of what precedes."""
    left = summary.filter("first_break_t is not null").select("series_id", F.col("first_break_t").alias("t"), F.lit(None).cast("double").alias("y"), F.lit(0).alias("cell"))
    both = left.unionByName(cells.select("series_id", "t", "y", F.lit(1).alias("cell")))
    w = Window.partitionBy("series_id").orderBy("t", "cell").rowsBetween(Window.unboundedPreceding, -1)
    seen = F.when(F.col("cell") == 1, F.struct("t", "y"))
    out = both.withColumn("last", F.last(seen, ignorenulls=True).over(w)).filter("cell = 0")
    return out.select("series_id", F.col("t").alias("first_break_t"), F.col("last.t").alias("last_t"), F.col("last.y").alias("last_y"))


def diff_rows(a: DataFrame, b: DataFrame, column: str) -> DataFrame:
    """Series whose value differs between two runs under null-safe comparison."""
    left, right = a.select("series_id", F.col(column).alias("left_value")), b.select(F.col("series_id").alias("other"), F.col(column).alias("right_value"))
    met = left.join(right, F.col("series_id") == F.col("other"), "full_outer")
    return met.filter(~F.col("left_value").eqNullSafe(F.col("right_value"))).select(F.coalesce("series_id", "other").alias("series_id"), "left_value", "right_value")

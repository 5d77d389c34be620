"""Preparation of cubes: masks, slices, chunks, layouts and profiles.

Values that are NULL, NaN or infinite count as missing everywhere. Cells are taken one a (series, time), as
``monitor.one_cell_each`` leaves them; where a function counts, a repeated cell counts as often as it comes. Empty tables
give empty results, but for profiles over a calendar, which still name every time. Other columns are left behind.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from trendwatch.operators.monitor import valid
from trendwatch.spec import MonitorSpec


def normalized_difference(a: Column, b: Column) -> Column:
    """(a - b) / (a + b); NULL where the sum is zero."""
    return F.try_divide(a - b, a + b)


def bands(events: DataFrame, kinds: list[str]) -> DataFrame:
    """Daily averages of events, one column a kind (kinds are given, so the pivot needs no extra scan)."""
    day = F.to_date("ts").alias("day")
    return events.groupBy("user_id", day).pivot("event_type", kinds).agg(F.avg("value"))


def mask_invalid(df: DataFrame, bad: Column) -> DataFrame:
    return df.withColumn("y", F.when(~bad, F.col("y")))


def restrict(cells: DataFrame, mask: DataFrame) -> DataFrame:
    """Series of a region only, before anything else."""
    return cells.join(mask, "series_id", "left_semi")


def prune_empty_slices(cells: DataFrame) -> DataFrame:
    """Times at which some series has a value; times keep their numbers."""
    return cells.groupBy("t").agg(F.count(F.when(valid(), 1)).alias("n_valid")).filter("n_valid > 0")


def densify(cells: DataFrame, N: int) -> DataFrame:
    """Every series at every time, NULL where missing (a small broadcast calendar by the distinct series)."""
    calendar = F.broadcast(cells.sparkSession.range(1, N + 1).select(F.col("id").cast("int").alias("t")))
    return cells.select("series_id").distinct().crossJoin(calendar).join(cells, ["series_id", "t"], "left")


def assign_chunks(df: DataFrame, chunks: int = 50) -> DataFrame:
    return df.withColumn("chunk_id", F.pmod("series_id", F.lit(chunks)).cast("int"))


def chunk_profile(cells: DataFrame, N: int, chunks: int = 50) -> DataFrame:
    by = assign_chunks(cells, chunks).groupBy("chunk_id", "series_id").agg(F.count(F.when(valid(), 1)).alias("n"))
    return by.groupBy("chunk_id").agg(F.sum("n").alias("cells"), F.count(F.lit(1)).alias("series"), (1 - F.sum("n") / (F.count(F.lit(1)) * N)).alias("missing_share"))


def missing_profile(cells: DataFrame, N: int) -> DataFrame:
    """Valid and missing cells of each series, and in all (series_id NULL)."""
    one = cells.groupBy("series_id").agg(F.count(F.when(valid(), 1)).alias("n_valid"))
    return one.rollup("series_id").agg(F.sum("n_valid").alias("n_valid"), (F.count(F.lit(1)) * N - F.sum("n_valid")).alias("n_missing"))


def missing_by_slice(cells: DataFrame, N: int) -> DataFrame:
    """Valid and missing cells of each series (t NULL) and of each of the N times (series_id NULL), empty times included."""
    n_valid = F.count(F.when(valid(), 1)).alias("n_valid")
    one = cells.groupBy("series_id").agg(n_valid)
    calendar = cells.sparkSession.range(1, N + 1).select(F.col("id").cast("int").alias("t"))
    by_t = calendar.join(cells.groupBy("t").agg(n_valid), "t", "left").select("t", F.coalesce("n_valid", F.lit(0).cast("long")).alias("n_valid"))
    slices = by_t.crossJoin(one.agg(F.count(F.lit(1)).alias("series"))).select(F.lit(None).cast("long").alias("series_id"), "t", "n_valid", (F.col("series") - F.col("n_valid")).alias("n_missing"))
    return one.select("series_id", F.lit(None).cast("int").alias("t"), "n_valid", (F.lit(N).cast("long") - F.col("n_valid")).alias("n_missing")).unionByName(slices)


def history(df: DataFrame, column: str, start) -> DataFrame:
    return df.filter(F.col(column) < F.lit(start))


def monitoring(df: DataFrame, column: str, start, end) -> DataFrame:
    return df.filter((F.col(column) >= F.lit(start)) & (F.col(column) < F.lit(end)))


def pick_series(cells: DataFrame, k: int) -> DataFrame:
    """``k`` series by a fixed scramble of their ids (a sampling operator)."""
    return cells.select("series_id").distinct().orderBy(F.pmod(F.col("series_id") * 7919, F.lit(10_007)), "series_id").limit(k)


def staged_inverse(gram: DataFrame, K: int) -> DataFrame:
    """Inversion with every step in a table: long cells (series_id, r, c, v), one join round a pivot. Only to compare with
    the fold inside one row; do not use for more than small K."""
    from trendwatch.sources.files import written

    eye = gram.select("series_id", "r", (F.col("c") + K).alias("c"), (F.col("r") == F.col("c")).cast("double").alias("v"))
    m = gram.unionByName(eye)
    for q in range(K):
        top = m.filter(F.col("r") == q)
        pivot = top.filter(F.col("c") == q).select("series_id", F.col("v").alias("p"))
        scaled = top.join(pivot, "series_id").select("series_id", "c", (F.col("v") / F.col("p")).alias("s"))
        factor = m.filter(F.col("c") == q).select("series_id", "r", F.col("v").alias("f"))
        m = m.join(scaled, ["series_id", "c"]).join(factor, ["series_id", "r"]).select("series_id", "r", "c", F.when(F.col("r") == q, F.col("s")).otherwise(F.col("v") - F.col("f") * F.col("s")).alias("v"))
        if q % 2:
            m = written(m, f"pivot-{q}")
    return m.filter(F.col("c") >= K).select("series_id", "r", (F.col("c") - K).alias("c"), "v")


def spec_of(cells: DataFrame, spec: MonitorSpec, monitor_start_t: int) -> dict[str, int]:
    """Data-dependent parameters: history length from the start of monitoring, and the last observed time."""
    last = cells.agg(F.max("t")).first()[0]
    return {"n": monitor_start_t - 1, "N": last or spec.N}

"""Cubes of series on a shared calendar, built from the given tables by one shuffle each.

Long form: ``series_id long, t int, y double``, a row for each observed cell. All builders aggregate partially before
the shuffle and read only the columns they need.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from trendwatch.spec import MonitorSpec


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def week_of(col: str, origin: str) -> Column:
    return (F.floor(F.datediff(F.to_date(col), F.lit(origin).cast("date")) / 7) + 1).cast("int")


def day_of(col: str, origin: str) -> Column:
    return F.datediff(F.to_date(col), F.lit(origin).cast("date")) + 1


def month_of(col: str, year: int = 1995) -> Column:
    return ((F.year(col) - year) * 12 + F.month(col)).cast("int")


def slot_of(col: str, seconds: int, origin: str = "2024-01-01 00:00:00") -> Column:
    """Slots of fixed seconds since ``origin``, on the column's own wall clock."""
    return F.expr(f"CAST(timestampdiff(SECOND, timestamp_ntz'{origin}', CAST({col} AS timestamp_ntz)) div {seconds} + 1 AS INT)")


@dataclass(frozen=True)
class Cube:
    """Where a cube comes from; ``t_sql`` says the same as ``t`` for the SQL oracle."""

    source: str
    series: str
    t: Callable[[], Column]
    t_sql: str
    value: str
    N: int
    n: int
    freq: float
    agg: str = "avg"

    def spec(self, **changes) -> MonitorSpec:
        return MonitorSpec(n=self.n, N=self.N, freq=self.freq, lam=2.0).with_(**changes)


def _weeks(col: str, origin: str) -> str:
    return f"CAST(floor(date_diff('day', DATE '{origin}', CAST({col} AS DATE)) / 7.0) AS INT) + 1"


def _days(col: str, origin: str) -> str:
    return f"CAST(date_diff('day', DATE '{origin}', CAST({col} AS DATE)) AS INT) + 1"


def _months(col: str) -> str:
    return f"CAST((year({col}) - 1995) * 12 + month({col}) AS INT)"


def _slots(col: str, seconds: int) -> str:
    return f"CAST(floor(date_diff('second', TIMESTAMP '2024-01-01 00:00:00', {col}) / {seconds}.0) AS INT) + 1"


def cube_definitions() -> dict[str, Cube]:
    ship, o0 = "l_shipdate", "1995-01-02"
    return {
        "supplier_week": Cube("lineitem", "l_suppkey", lambda: week_of(ship, o0), _weeks(ship, o0), "l_quantity", 357, 208, 52),
        "part_week": Cube("lineitem", "l_partkey", lambda: week_of(ship, o0), _weeks(ship, o0), "l_quantity", 357, 208, 52),
        "part_month": Cube("lineitem", "l_partkey", lambda: month_of(ship), _months(ship), "l_quantity", 83, 48, 12),
        "supplier_day": Cube("lineitem", "l_suppkey", lambda: day_of(ship, o0), _days(ship, o0), "l_quantity", 2499, 625, 365),
        "supplier_month": Cube("lineitem", "l_suppkey", lambda: month_of(ship), _months(ship), "l_extendedprice", 83, 48, 12, "sum"),
        "customer_month": Cube("orders", "o_custkey", lambda: month_of("o_orderdate"), _months("o_orderdate"), "o_totalprice", 80, 48, 12),
        "nation_week": Cube("orders_customer", "c_nationkey", lambda: week_of("o_orderdate", "1994-12-26"), _weeks("o_orderdate", "1994-12-26"), "o_totalprice", 345, 208, 52),
        "user_8h": Cube("events", "user_id", lambda: slot_of("ts", 28_800), _slots("ts", 28_800), "value", 90, 45, 21),
        "user_hour": Cube("events", "user_id", lambda: slot_of("ts", 3600), _slots("ts", 3600), "value", 720, 360, 24),
        "user_day": Cube("events", "user_id", lambda: slot_of("ts", 86_400), _slots("ts", 86_400), "value", 30, 20, 7),
    }


def source(spark: SparkSession, sf_dir: str, cube: Cube) -> DataFrame:
    if cube.source == "orders_customer":
        customer = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
        return table(spark, sf_dir, "orders").join(customer, F.col("o_custkey") == F.col("c_custkey"))
    return table(spark, sf_dir, cube.source)


def long_cube(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Observed cells of a named cube, t within 1..N."""
    c = cube_definitions()[name]
    rows = source(spark, sf_dir, c).select(F.col(c.series).cast("long").alias("series_id"), c.t().alias("t"), F.col(c.value).alias("y"))
    agg = F.avg("y") if c.agg == "avg" else F.sum("y")
    return rows.filter(F.col("t").between(1, c.N)).groupBy("series_id", "t").agg(agg.alias("y"))


def sizes(spark: SparkSession, sf_dir: str, names: list[str]) -> DataFrame:
    """``name, M, n``: of each cube, how many series its table has and how long its history is."""
    out = None
    for name in names:
        c = cube_definitions()[name]
        one = source(spark, sf_dir, c).agg(F.count_distinct(c.series).alias("M")).select(F.lit(name).alias("name"), "M", F.lit(c.n).alias("n"))
        out = one if out is None else out.unionByName(one)
    return out


def calendar(cells: DataFrame) -> DataFrame:
    """The times at which any series has a cell: at most N rows."""
    return cells.select("t").distinct()


def embedding_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Packed gap-free series straight from an array column: no shuffle."""
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").cast("long").alias("series_id"), F.col("embedding").cast("array<double>").alias("y"))


def planted(cells: DataFrame, drop: float = 10.0, at: int = 261, every: int = 4) -> DataFrame:
    """Ground truth: every ``every``-th series loses ``drop`` from time ``at`` on."""
    hit = (F.col("series_id") % every == 0) & (F.col("t") >= at)
    return cells.withColumn("y", F.when(hit, F.col("y") - drop).otherwise(F.col("y")))


def _synthetic(series_id: Column, t: Column, missing_of_17: int) -> tuple[Column, Column]:
    """(value, is it there) of a synthetic cell."""
    r = F.pmod(series_id * 7919 + t * 104_729 + t * t * 31, F.lit(1009))
    gap = F.pmod(series_id * 13 + t * t * 7 + t * 3, F.lit(17))
    return F.lit(10.0) + 0.01 * t + 0.5 * F.pmod(t, F.lit(23)) + r / 1009.0, gap >= missing_of_17


def synth(spark: SparkSession, M: int, N: int, missing_of_17: int = 8) -> DataFrame:
    """Trend, season and arithmetic pseudo-noise from integer remainders, masked by an integer remainder."""
    ids = spark.range(M).select(F.col("id").alias("series_id"), F.explode(F.sequence(F.lit(1), F.lit(N))).alias("t"))
    y, there = _synthetic(F.col("series_id"), F.col("t"), missing_of_17)
    return ids.withColumn("y", y).filter(there).select("series_id", "t", "y")


def synth_at(cells: DataFrame, missing_of_17: int = 8) -> DataFrame:
    """The same values, under the same mask, at given cells: the series and gaps are those of a table."""
    y, there = _synthetic(F.col("series_id"), F.col("t"), missing_of_17)
    return cells.select("series_id", "t").filter(there).withColumn("y", y)


def synth_packed(spark: SparkSession, M: int, N: int, missing_of_17: int = 8) -> DataFrame:
    """The same cells packed sparsely, made in place: ``series_id, cells``."""
    ids = spark.range(M).select(F.col("id").alias("series_id"))
    there = F.filter(F.sequence(F.lit(1), F.lit(N)), lambda t: _synthetic(F.col("series_id"), t, missing_of_17)[1])
    return ids.select("series_id", F.transform(there, lambda t: F.struct(t.alias("t"), _synthetic(F.col("series_id"), t, missing_of_17)[0].alias("y"))).alias("cells"))

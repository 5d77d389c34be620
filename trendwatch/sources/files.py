"""Sinks and round trips: packed cubes by tile, text and columnar formats, restartable tile jobs."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_root(spark: SparkSession) -> str:
    """The session's shared folder. A local session without one gets a temporary one; a cluster must name its own."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="trendwatch-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder."""
    return f"{shared_root(spark)}/{name}-{uuid.uuid4().hex}"


def written(df: DataFrame, name: str) -> DataFrame:
    """The frame, written and read again: cuts lineage so that executors lost later cost a re-read only."""
    path = scratch(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def round_trip(df: DataFrame, fmt: str, **options) -> DataFrame:
    """Written in a format and read back with the declared schema (never inferred)."""
    path = scratch(df.sparkSession, f"trip-{fmt}")
    df.write.format(fmt).options(**options).save(path)
    return df.sparkSession.read.format(fmt).schema(df.schema).options(**options).load(path)


def write_cube(packed: DataFrame, path: str, tiles: int) -> None:
    """Packed series by tile; readers of a few tiles prune the others."""
    packed.withColumn("tile_id", F.pmod("series_id", F.lit(tiles)).cast("int")).repartition("tile_id").write.partitionBy("tile_id").parquet(path)


def read_cube(spark: SparkSession, path: str, tiles: list[int] | None = None) -> DataFrame:
    cube = spark.read.schema("series_id long, y array<double>, tile_id int").parquet(path)
    return cube if tiles is None else cube.filter(F.col("tile_id").isin(tiles))


def exists(spark: SparkSession, path: str) -> bool:
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    return p.getFileSystem(spark._jsc.hadoopConfiguration()).exists(p)


def finished(spark: SparkSession, folders: Iterable[str]) -> list[str]:
    """Folders whose writer has committed: Spark's own marker stands in them."""
    return [f for f in folders if exists(spark, f"{f}/_SUCCESS")]


def pending_tiles(cube: DataFrame, done: DataFrame) -> DataFrame:
    """What no done-marker names yet, as rows."""
    return cube.join(done.select("tile_id").distinct(), "tile_id", "left_anti")


def table_name(name: str) -> str:
    """A fresh table name."""
    return f"{name}_{uuid.uuid4().hex}"


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int, sort: str | None = None) -> DataFrame:
    """A table bucketed by ``key``, its files in the shared folder: joins and aggregates by it need no exchange."""
    out = df.write.format("parquet").option("path", scratch(df.sparkSession, name)).bucketBy(buckets, key).sortBy(sort or key)
    out.saveAsTable(name)
    return df.sparkSession.table(name)


def raster_listing(spark: SparkSession, path: str, pattern: str = "*") -> DataFrame:
    """Hook for image files: names and sizes; decoding to packed Parquet is the caller's. The bytes are not read."""
    return spark.read.format("binaryFile").option("pathGlobFilter", pattern).load(path).select(F.element_at(F.split("path", "/"), -1).alias("file"), "length")


def merge_sensors(frames: list[DataFrame]) -> DataFrame:
    """Cells of several sensors, averaged where they meet."""
    every = frames[0]
    for f in frames[1:]:
        every = every.unionByName(f, allowMissingColumns=True)
    return every.groupBy("series_id", "t").agg(F.avg("y").alias("y"))

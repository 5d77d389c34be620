"""A tile job over all series: packed once by tile, monitored chunk of tiles by chunk, restartable.

A chunk's summary goes to a folder of its own. Spark's commit protocol puts the marker (``_SUCCESS``) there when all of it
is written, so a driver that starts again skips what is marked and writes the rest anew: a half-written folder has no
marker and is replaced. Several drivers may share a job by taking different chunks. Within a chunk, tasks read, compute
and write on their own, and a few chunks are under way at once, so input, computation and output overlap and no core waits for
a chunk's last task.
"""

from __future__ import annotations

import time
from collections.abc import Iterable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from trendwatch.operators.measures import noop
from trendwatch.plans.strategies import SUMMARY, monitor_packed_blocks, pack_sparse
from trendwatch.sources.files import exists, finished
from trendwatch.spec import MonitorSpec

PACKED = "series_id long, cells array<struct<t:int,y:double>>"
AT_ONCE = 4


def chunk_of(series_id: str, chunks: int):
    """A hash, so that neighbouring ids (and the gaps of one region) spread over all chunks."""
    return F.pmod(F.xxhash64(series_id), F.lit(chunks)).cast("int")


def pack_tiles(cells: DataFrame, spec: MonitorSpec, root: str, chunks: int) -> None:
    """The packed cube below ``root``, a folder a chunk; nothing is done where it is whole already."""
    spark = cells.sparkSession
    if not finished(spark, [f"{root}/packed"]):
        packed = pack_sparse(cells.withColumn("t", F.col("t").cast("int")), spec.N).withColumn("chunk_id", chunk_of("series_id", chunks))
        packed.write.mode("overwrite").partitionBy("chunk_id").parquet(f"{root}/packed")


def packed_tiles(spark: SparkSession, root: str, chunk: int | None = None) -> DataFrame:
    """Packed series of one chunk (no other folder is listed; a chunk without series is empty) or of all."""
    if chunk is None:
        return spark.read.schema(PACKED).parquet(f"{root}/packed")
    folder = f"{root}/packed/chunk_id={chunk}"
    return spark.read.schema(PACKED).parquet(folder) if exists(spark, folder) else spark.createDataFrame([], PACKED)


def _folder(root: str, chunk: int) -> str:
    return f"{root}/summary/chunk-{chunk:05d}"


def done_chunks(spark: SparkSession, root: str, chunks: int) -> list[int]:
    return [k for k in range(chunks) if finished(spark, [_folder(root, k)])]


def run_tiles(cells: DataFrame, spec: MonitorSpec, root: str, chunks: int = 50, only: Iterable[int] | None = None, at_once: int = AT_ONCE) -> list[dict]:
    """Pack, monitor and write what isn't marked yet (of the chunks ``only``), ``at_once`` chunks at a time. Returns a row
    for each chunk that ran: chunk and seconds. ``spec`` and ``chunks`` belong to ``root``: another job needs another folder.
    The first chunk that fails ends the job with its error; those that ended before keep their markers."""
    spark = cells.sparkSession
    pack_tiles(cells, spec.validate(), root, chunks)
    done = set(done_chunks(spark, root, chunks))

    def one(k: int) -> dict:
        begun = time.perf_counter()
        monitor_packed_blocks(packed_tiles(spark, root, k), spec).write.mode("overwrite").parquet(_folder(root, k))
        return {"chunk": k, "seconds": time.perf_counter() - begun}

    with ThreadPoolExecutor(at_once) as pool:
        return list(pool.map(one, sorted(set(range(chunks) if only is None else only) - done)))


def tile_summary(spark: SparkSession, root: str, chunks: int = 50) -> DataFrame:
    """All summaries; an error while a chunk is missing."""
    missing = sorted(set(range(chunks)) - set(done_chunks(spark, root, chunks)))
    if missing:
        raise ValueError(f"chunks without a marker: {missing[:10]}")
    return spark.read.schema(SUMMARY).parquet(*[_folder(root, k) for k in range(chunks)])


def phase_times(cells: DataFrame, spec: MonitorSpec, root: str, chunks: int = 50) -> dict[str, float]:
    """Seconds of a whole job by phase, each measured alone: reading the cells, packing them by chunk, reading the packed
    cube, moving it to Python and back, the kernels, and what running it in chunks adds (with writing the results)."""
    spark, out = cells.sparkSession, {}

    def timed(name: str, fn) -> None:
        begun = time.perf_counter()
        fn()
        out[name] = time.perf_counter() - begun

    timed("read", lambda: noop(cells))
    timed("pack", lambda: pack_tiles(cells, spec, root, chunks))
    packed = packed_tiles(spark, root)
    noop(packed)
    timed("read_packed", lambda: noop(packed))
    through = packed.mapInArrow(lambda batches: batches, "series_id long, cells array<struct<t:int,y:double>>")
    noop(through)  # workers are up
    timed("with_transfer", lambda: noop(through))
    timed("with_kernel", lambda: noop(monitor_packed_blocks(packed, spec)))
    timed("chunked", lambda: run_tiles(cells, spec, root, chunks))
    return {
        "preprocessing": out["read"] + out["pack"], "load": out["read_packed"], "transfer": max(0.0, out["with_transfer"] - out["read_packed"]),
        "kernel": max(0.0, out["with_kernel"] - out["with_transfer"]), "chunking": max(0.0, out["chunked"] - out["with_kernel"]), "whole": out["read"] + out["pack"] + out["chunked"],
    }

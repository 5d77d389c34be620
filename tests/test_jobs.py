"""The tile job and its restart, measures of runs, late events and a stream that stops and goes on."""

import os

import pytest
from pyspark.sql import functions as F

from trendwatch.operators import measures
from trendwatch.plans import strategies as st
from trendwatch.plans import tiles
from trendwatch.sources import cubes, files
from trendwatch.spec import MonitorSpec
from trendwatch.streaming import online

DIR = "/root/testdata/sf0.001"
SPEC = MonitorSpec(n=48, N=83, freq=12, k=1, lam=2.0)


def test_restart_runs_only_what_has_no_marker(spark):
    cells, root = cubes.long_cube(spark, DIR, "part_month"), files.scratch(spark, "tiles")
    assert [r["chunk"] for r in tiles.run_tiles(cells, SPEC, root, 6, only=[0, 4])] == [0, 4]
    with pytest.raises(ValueError, match="without a marker"):
        tiles.tile_summary(spark, root, 6)
    path = f"{root}/summary/chunk-00001".removeprefix("file://")
    os.makedirs(path)
    open(f"{path}/part-half.parquet", "w").write("junk")  # a writer died here
    kept = {f: os.stat(f"{root}/summary/chunk-00004/{f}".removeprefix("file://")).st_mtime_ns for f in os.listdir(f"{root}/summary/chunk-00004".removeprefix("file://"))}
    assert [r["chunk"] for r in tiles.run_tiles(cells, SPEC, root, 6)] == [1, 2, 3, 5]
    assert kept == {f: os.stat(f"{root}/summary/chunk-00004/{f}".removeprefix("file://")).st_mtime_ns for f in kept}
    assert tiles.run_tiles(cells, SPEC, root, 6) == []
    got, want = ({r["series_id"]: r for r in df.collect()} for df in (tiles.tile_summary(spark, root, 6), st.monitor(cells, SPEC)))
    assert got.keys() == want.keys() and all(got[i]["n_breaks"] == want[i]["n_breaks"] for i in want)


def test_a_chunk_reads_its_own_folder_only(spark):
    cells, root = cubes.long_cube(spark, DIR, "part_month"), files.scratch(spark, "tiles")
    tiles.pack_tiles(cells, SPEC, root, 4)
    files_read = tiles.packed_tiles(spark, root, 2).inputFiles()
    assert files_read and all("chunk_id=2" in f for f in files_read)
    assert sum(tiles.packed_tiles(spark, root, k).count() for k in range(4)) == cells.select("series_id").distinct().count()
    assert tiles.packed_tiles(spark, root, 77).count() == 0


def test_phases_and_counters(spark):
    cells = files.written(cubes.long_cube(spark, DIR, "part_month"), "cells")
    phases = tiles.phase_times(cells, SPEC, files.scratch(spark, "tiles"), 3)
    assert {"preprocessing", "load", "transfer", "kernel", "chunking", "whole"} == set(phases) and phases["whole"] > 0
    found = measures.counters(spark, lambda: measures.noop(st.monitor(cells, SPEC)))
    assert found["stages"] >= 2 and found["shuffle_write_bytes"] > 0
    t = measures.timed(lambda: sum(range(1000)), repeats=4)
    assert t["least"] <= t["mean"] and t["repeats"] == 4
    assert measures.speedups({"a": 1.0, "b": 4.0}, "b") == {"a": 4.0, "b": 1.0}
    assert measures.throughput(100, 2.0, 10, 360_000)["hours_for_all"] == pytest.approx(2.0)


def test_raster_hook_lists_names_and_sizes(spark, tmp_path):
    (tmp_path / "a.tif").write_bytes(b"x" * 10)
    (tmp_path / "b.txt").write_bytes(b"y")
    assert [tuple(r) for r in files.raster_listing(spark, f"file://{tmp_path}", "*.tif").collect()] == [("a.tif", 10)]


def test_cluster_needs_a_shared_folder():
    class Context:
        master = "spark://host:7077"

        def getCheckpointDir(self):
            return None

    class Session:
        sparkContext = Context()

        class conf:
            get = staticmethod(lambda *a: None)

    with pytest.raises(ValueError, match="spark.checkpoint.dir"):
        files.shared_root(Session())


def event_file(spark, folder, k, times):
    rows = spark.createDataFrame([(100 * k + i, t, 1, "view", 1.0, "{}") for i, t in enumerate(times)], "event_id long, ts string, user_id long, event_type string, value double, props string")
    rows.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(folder)


def stream(spark, folder):
    raw = spark.readStream.schema(online.EVENTS).option("maxFilesPerTrigger", 1).parquet(folder)
    return online.tumbling(raw.withColumn("ts", F.col("ts").cast("timestamp")), "1 hour", "1 hour")


def test_late_events_are_counted_and_a_stopped_stream_goes_on(spark, tmp_path):
    folder, out, state = (f"file://{tmp_path}/{x}" for x in ("in", "out", "state"))
    event_file(spark, folder, 1, ["2024-01-01 00:10:00", "2024-01-01 00:20:00", "2024-01-01 05:00:00"])
    first = online.run_to(stream(spark, folder), out, state)
    assert online.dropped(first) == 0
    rows = lambda: sorted((str(r["start"]), r["n"]) for r in spark.read.schema("user_id long, start timestamp, n long, y double").parquet(out).collect())
    assert rows() == [("2024-01-01 00:00:00", 2)]
    event_file(spark, folder, 2, ["2024-01-01 00:30:00", "2024-01-01 05:30:00", "2024-01-01 09:00:00"])  # the first is late
    again = online.run_to(stream(spark, folder), out, state)
    assert online.dropped(again) == 1
    assert rows() == [("2024-01-01 00:00:00", 2), ("2024-01-01 05:00:00", 2)]  # each window once, the open one went on

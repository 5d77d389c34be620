"""Measures of runs: repeated timings, speed-ups, throughput, and Spark's own counters."""

from __future__ import annotations

import statistics
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession


def noop(df: DataFrame) -> None:
    """All rows are made and none is kept: neither a sink nor the driver takes part in a timing."""
    df.write.format("noop").mode("overwrite").save()


def timed(run: Callable[[], object], repeats: int = 3, warm: int = 1) -> dict[str, float]:
    """Mean, least and standard deviation of the seconds of ``repeats`` runs after ``warm`` others."""
    for _ in range(warm):
        run()
    found = []
    for _ in range(repeats):
        begun = time.perf_counter()
        run()
        found.append(time.perf_counter() - begun)
    return {"mean": statistics.mean(found), "least": min(found), "sd": statistics.stdev(found) if len(found) > 1 else 0.0, "repeats": repeats}


def speedups(seconds: dict[str, float], base: str) -> dict[str, float]:
    """How many times faster each run is than ``base``."""
    return {name: seconds[base] / s for name, s in seconds.items() if s > 0}


def throughput(series: int, seconds: float, dates: int, whole: int | None = None) -> dict[str, float]:
    """Series and cells a second, and with ``whole`` series in all, the hours for them at that rate."""
    out = {"series_per_s": series / seconds, "cells_per_s": series * dates / seconds}
    return out | ({"hours_for_all": whole / out["series_per_s"] / 3600} if whole else {})


def counters(spark: SparkSession, run: Callable[[], object]) -> dict[str, int]:
    """What Spark counts of the stages that ``run`` starts: shuffle bytes, spilled bytes, peak execution memory, task time."""
    store = spark._jsc.sc().statusStore()
    gateway = spark.sparkContext._gateway
    none, quantiles = spark._jvm.java.util.ArrayList(), gateway.new_array(gateway.jvm.double, 0)
    stages = lambda: {(s.stageId(), s.attemptId()): s for s in _items(store.stageList(none, False, False, quantiles, none))}
    before = set(stages())
    run()
    spark._jsc.sc().listenerBus().waitUntilEmpty()
    new = [s for k, s in stages().items() if k not in before]
    total = lambda f: sum(int(f(s)) for s in new)
    return {
        "stages": len(new), "tasks": total(lambda s: s.numCompleteTasks()), "shuffle_write_bytes": total(lambda s: s.shuffleWriteBytes()), "shuffle_read_bytes": total(lambda s: s.shuffleReadBytes()),
        "spilled_bytes": total(lambda s: s.diskBytesSpilled()), "peak_memory_bytes": max((int(s.peakExecutionMemory()) for s in new), default=0), "executor_ms": total(lambda s: s.executorRunTime()),
    }


def _items(seq) -> list:
    return [seq.apply(i) for i in range(seq.size())]

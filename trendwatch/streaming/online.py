"""Streams of events: binning into calendar cells, and a monitor that sees each cell once.

Event times come without zone; they are read as the session's own clock before a watermark is set.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from trendwatch.functions.design import design_arrays
from trendwatch.operators import monitor as rel
from trendwatch.plans.kernels import bounds_of
from trendwatch.sources.files import scratch
from trendwatch.spec import MonitorSpec

EVENTS = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str = "append", name: str | None = None) -> DataFrame:
    """All that is available now, through a checkpointed query: written to Parquet (append), or kept by name (complete and
    update; an update stream holds a key as often as it changed)."""
    spark = stream.sparkSession
    if mode == "append":
        out = scratch(spark, "stream-out")
        run_to(stream, out, scratch(spark, "stream-state"))
        return spark.read.schema(stream.schema).parquet(out)
    name = name or f"drained_{uuid.uuid4().hex}"
    q = stream.writeStream.outputMode(mode).format("memory").queryName(name).option("checkpointLocation", scratch(spark, "stream-state")).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name)


def run_to(stream: DataFrame, out: str, state: str) -> list[dict]:
    """Append what is available now to the files in ``out``; ``state`` lets a later run go on where this one stopped.
    Returns the progress of every batch."""
    q = stream.writeStream.outputMode("append").format("parquet").option("path", out).option("checkpointLocation", state).trigger(availableNow=True).start()
    q.awaitTermination()
    return [json.loads(p.json) if hasattr(p, "json") else p for p in q.recentProgress]


def dropped(progress: list[dict]) -> int:
    """Rows that came later than the watermark allows, of all batches."""
    return sum(op.get("numRowsDroppedByWatermark", 0) for p in progress for op in p.get("stateOperators", []))


def each_batch(stream: DataFrame, write: Callable[[DataFrame, int], None]) -> None:
    """All that is available now, batch by batch to ``write(rows, number)``. A batch that failed comes again under its
    number, so a writer that replaces by number writes each batch once."""
    q = stream.writeStream.foreachBatch(write).option("checkpointLocation", scratch(stream.sparkSession, "stream-state")).trigger(availableNow=True).start()
    q.awaitTermination()


def tumbling(events: DataFrame, width: str = "8 hours", late: str = "1 hour") -> DataFrame:
    agg = events.withWatermark("ts", late).groupBy("user_id", F.window("ts", width)).agg(F.count(F.lit(1)).alias("n"), F.avg("value").alias("y"))
    return agg.select("user_id", F.col("window.start").alias("start"), "n", "y")


def sliding(events: DataFrame, width: str = "2 days", slide: str = "1 day", late: str = "1 hour") -> DataFrame:
    agg = events.withWatermark("ts", late).groupBy("event_type", F.window("ts", width, slide)).agg(F.count(F.lit(1)).alias("n"))
    return agg.select("event_type", F.col("window.start").alias("start"), "n")


def sessions(events: DataFrame, gap: str = "6 hours", late: str = "1 hour") -> DataFrame:
    agg = events.withWatermark("ts", late).groupBy("user_id", F.session_window("ts", gap)).agg(F.count(F.lit(1)).alias("n"))
    return agg.select("user_id", F.col("session_window.start").alias("start"), F.col("session_window.end").alias("end"), "n")


def deduplicated(events: DataFrame, late: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def interval_join(events: DataFrame, minutes: int = 60) -> DataFrame:
    """Errors of a user within some minutes after a purchase."""
    buys = events.filter("event_type = 'purchase'").select(F.col("user_id").alias("u"), F.col("ts").alias("bought"), F.col("event_id").alias("purchase_id")).withWatermark("bought", "1 hour")
    errors = events.filter("event_type = 'error'").select("user_id", "ts", F.col("event_id").alias("error_id")).withWatermark("ts", "1 hour")
    near = (F.col("user_id") == F.col("u")) & (F.col("ts") >= F.col("bought")) & (F.col("ts") <= F.col("bought") + F.expr(f"INTERVAL {minutes} MINUTES"))
    return errors.join(buys, near).select("user_id", "purchase_id", "error_id")


def history_fits(cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """What the on-line monitor needs of each fitted series: scale, coefficients, the last h history residuals."""
    fits = rel.fit(cells, spec)
    rows = rel.with_sigma(rel.residuals(cells, spec, fits), spec).filter("pos <= n_bar and sigma > 0")
    tails = rows.groupBy("series_id").agg(F.max("sigma").alias("sigma"), F.max("n_bar").alias("n_bar"), F.array_sort(F.collect_list(F.struct("pos", "resid"))).alias("r"))
    h = rel.bandwidth(F.col("n_bar"), spec) + spec.extra_term
    tail = F.transform(F.slice("r", F.greatest(F.col("n_bar") - h + 1, F.lit(1)).cast("int"), h.cast("int")), lambda x: x["resid"])
    return tails.join(fits.select("series_id", "beta"), "series_id").select("series_id", F.col("n_bar").cast("int").alias("n_bar"), "sigma", "beta", tail.alias("tail"))


class Follower:
    """One series after its history: takes closed cells in order of time, keeps the last h residuals."""

    def __init__(self, spec: MonitorSpec, X: np.ndarray, n_bar: int, sigma: float, beta: list[float], tail: list[float], pos: int):
        self.spec, self.X, self.n_bar, self.sigma, self.beta, self.tail, self.pos = spec, X, n_bar, sigma, beta, tail, pos
        self.h = spec.h(n_bar) + spec.extra_term

    def take(self, t: int, y: float) -> tuple[int, float, float, int]:
        """(t, moving sum, bound, flag) of the next cell."""
        e = y - float(np.dot(self.beta, self.X[:, t - 1]))
        self.pos += 1
        self.tail = [*self.tail, e if self.spec.residual_sign == "observed_minus_fitted" else -e][-self.h :]
        m = sum(self.tail) / (self.sigma * self.n_bar**0.5)
        b = float(bounds_of(np.float64(self.pos), np.int64(self.n_bar), self.spec))
        return t, m, b, int(abs(m) > b)


FLAGS = "series_id long, t int, mosum double, bound double, is_break int"


def catch_up(fits: DataFrame, cells: DataFrame, spec: MonitorSpec) -> DataFrame:
    """Flags of cells that came while no stream ran: fits and new cells of a series meet in one cogroup. A series without
    a fit, or with none but missing cells, gives none; repeated cells count with their mean."""
    X = design_arrays(spec)

    def one(key: tuple, fit: pd.DataFrame, new: pd.DataFrame) -> pd.DataFrame:
        out = []
        if len(fit):
            f = fit.iloc[0]
            follow = Follower(spec, X, int(f["n_bar"]), float(f["sigma"]), list(f["beta"]), list(f["tail"]), int(f["n_bar"]))
            new = new[np.isfinite(new["y"].astype(float))].groupby("t")["y"].mean().sort_index()
            out = [(key[0], *follow.take(int(t), float(y))) for t, y in new.items()]
        return pd.DataFrame(out, columns=["series_id", "t", "mosum", "bound", "is_break"])

    late = cells.filter(F.col("t").between(spec.n + 1, spec.N)).select(F.col("series_id").alias("of_series"), "t", "y")
    return fits.groupBy("series_id").cogroup(late.groupBy("of_series")).applyInPandas(one, FLAGS)


def online_monitor(events: DataFrame, fits: DataFrame, spec: MonitorSpec, slot_seconds: int, origin: str, late: str = "1 hour") -> DataFrame:
    """Flags of closed cells: ``series_id, t, mosum, bound, is_break``.

    Cell t covers ``slot_seconds`` from ``origin`` + (t - 1) * ``slot_seconds``. ``fits`` (series_id, n_bar, sigma, beta, tail:
    the last h history residuals) joins the stream as a static side. State of a series: sums of open cells, the last h
    residuals, the filtered position. Cells close when the watermark has passed their end; an event that comes later than
    that is dropped by the watermark, and the query's progress counts it (``dropped``).
    """
    X = design_arrays(spec)
    start = pd.Timestamp(origin)
    late_events = events.withWatermark("ts", late)
    rows = late_events.join(fits, F.col("user_id") == F.col("series_id")).select("series_id", "ts", "value", "n_bar", "sigma", "beta", "tail")
    state_schema = "pos int, tail array<double>, open map<int, struct<s: double, n: int>>, n_bar int, sigma double, beta array<double>, done int"

    def step(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        follow, opened, done = None, {}, spec.n
        if state.exists:
            pos, tail, held, n_bar, sigma, beta, done = state.get
            opened = {int(t): (v[0], v[1]) if not isinstance(v, dict) else (v["s"], v["n"]) for t, v in dict(held).items()}
            follow = Follower(spec, X, n_bar, sigma, list(beta), list(tail), pos)
        for g in batches:
            if follow is None:
                f = g.iloc[0]
                follow = Follower(spec, X, int(f["n_bar"]), float(f["sigma"]), [float(v) for v in f["beta"]], [float(v) for v in f["tail"]], int(f["n_bar"]))
            ts = pd.to_datetime(g["ts"])
            ts = ts.dt.tz_localize(None) if ts.dt.tz is not None else ts
            slots = ((ts - start).dt.total_seconds() // slot_seconds).astype(int) + 1
            for t, v in zip(slots, g["value"]):
                if done < t <= spec.N:
                    s, n = opened.get(int(t), (0.0, 0))
                    opened[int(t)] = (s + float(v), n + 1)
        mark = state.getCurrentWatermarkMs() / 1000 - start.timestamp()
        out = []
        for t in sorted(opened):
            if t * slot_seconds > mark:
                break
            s, n = opened.pop(t)
            out.append((key[0], *follow.take(t, s / n)))
            done = t
        state.update((follow.pos, follow.tail, {t: {"s": s, "n": n} for t, (s, n) in opened.items()}, follow.n_bar, follow.sigma, follow.beta, done))
        if opened:
            state.setTimeoutTimestamp(max(state.getCurrentWatermarkMs() + 1, int((start.timestamp() + min(opened) * slot_seconds) * 1000)))
        yield pd.DataFrame(out, columns=["series_id", "t", "mosum", "bound", "is_break"])

    return rows.groupBy("series_id").applyInPandasWithState(step, FLAGS, state_schema, "append", GroupStateTimeout.EventTimeTimeout)

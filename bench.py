"""Timings of the experiments. One JSON line: total seconds, seconds by query, and beside them rates, speed-ups, phases,
step comparisons, agreement and Spark's counters.

Inputs are written once before timing (start-up, input and output transfer excluded, as in the published figures); each
run is warmed once and goes to a ``noop`` sink. Sets that are made here keep their published sizes for the proposed
strategy; slower strategies get every sixteenth of the series, and their rates are by series.
"""

from __future__ import annotations

import json
import os
import sys
import time

ROOT = os.path.dirname(os.path.abspath(__file__))
sys.path.insert(0, ROOT)
os.environ["PYTHONPATH"] = ROOT + os.pathsep + os.environ.get("PYTHONPATH", "")

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", str(os.cpu_count()))
REPEATS = int(os.environ.get("BENCH_REPEATS", "2"))
SLOWER = 16
# Missing share of the published sets in seventeenths
MISSING = {"D6": 13, "Peru (Small)": 12, "Africa (Small)": 15}
#: strategies on the long cubes; the slow ones on the cube where they end in time
RUNS = {
    "user_8h": ["blocked", "blocked_scalar_tail", "packed_jvm", "scalar"],
    "supplier_day": ["blocked", "blocked_scalar_tail"],
    "part_week": ["blocked", "blocked_scalar_tail", "packed_jvm", "relational"],
    "part_month": ["blocked", "blocked_scalar_tail", "packed_jvm", "relational", "scalar", "grouped_pandas", "mask_groups"],
}
KEYS = ["monitor_summary", "monitor_blocked", "period_sweep", "k_sweep", "loss_map", "cube_roundtrip", "stream_bins_tumbling"]


def steps() -> dict:
    """Step comparisons in one thread, on a block of 2048 series of each published shape: the masked Gram product in three
    forms, the cost of laying out all dates and not only the history, and elimination in a block against one by one."""
    import numpy as np

    from trendwatch.functions.design import design_arrays
    from trendwatch.operators import cost
    from trendwatch.operators.measures import timed
    from trendwatch.plans import kernels
    from trendwatch.spec import MonitorSpec

    out: dict = {}
    rng, R = np.random.default_rng(0), 2048
    for name, _, N, n in [s for s in cost.SETS if s[0] in ("D1", "D2", "D4", "D6", "Peru (Small)", "Africa (Small)")]:
        spec = MonitorSpec(n=n, N=N, freq=23, k=3)
        whole, X = (rng.random((R, N)) >= MISSING.get(name, 8) / 17).astype(float), design_arrays(spec)
        W, Xh = np.ascontiguousarray(whole[:, :n]), X[:, :n]
        row: dict = {}
        for form in ("gram_naive", "gram_tiled", "gram_outer_table"):
            dt = timed(lambda: getattr(kernels, form)(W, Xh), 3 if form != "gram_naive" else 1)["mean"]
            row[form] = {"sec": round(dt, 4), "spec_gflops": round(cost.spec_rate(cost.flops_gram(R, n, spec.K), dt) / 1e9, 2)}
        G = kernels.gram_outer_table(W, Xh)
        history = timed(lambda: np.ascontiguousarray(W.T), 5)["mean"]
        every = timed(lambda: np.ascontiguousarray(whole.T), 5)["mean"]
        row["layout"] = {"history_sec": round(history, 5), "all_dates_sec": round(every, 5)}
        dt = timed(lambda: kernels.invert_block(G), 3)["mean"]
        row["invert_block"] = {"sec": round(dt, 4), "spec_gflops": round(cost.spec_rate(cost.flops_inverse(R, spec.K), dt) / 1e9, 2), "spec_gb_per_s": round(cost.spec_bandwidth(R, spec.K, dt, 8) / 1e9, 2)}
        one = timed(lambda: [np.linalg.inv(g) for g in G[:128]], 1)["mean"] * R / 128
        row["invert_one_by_one"] = {"sec": round(one, 4)}
        row["speedups"] = {"gram_over_naive": round(row["gram_naive"]["sec"] / row["gram_outer_table"]["sec"], 1), "gram_over_tiled": round(row["gram_tiled"]["sec"] / row["gram_outer_table"]["sec"], 2)}
        out[name] = row
    return out


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.sql.session.timeZone", "UTC").config("spark.ui.showConsoleProgress", "false").config("spark.ui.retainedStages", "100000").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    from trendwatch import catalog
    from trendwatch.functions import linear
    from trendwatch.operators import accuracy, cost, measures, prep
    from trendwatch.operators import monitor as rel
    from trendwatch.plans import strategies as st
    from trendwatch.plans import tiles
    from trendwatch.sources import cubes, files
    from trendwatch.spec import MonitorSpec

    found: dict[str, float] = {}
    rates: dict[str, dict] = {}
    speedups: dict[str, dict] = {}
    agree: dict[str, dict] = {}
    counters: dict[str, dict] = {}

    def seconds(name: str, of, repeats: int = REPEATS) -> float:
        t = measures.timed(lambda: measures.noop(of()), repeats)
        found[name] = round(t["mean"], 3)
        return t["mean"]

    def rate(name: str, M: int, N: int, n: int, K: int, dt: float, whole: int | None = None) -> None:
        rates[name] = {k: round(v, 3) for k, v in measures.throughput(M, dt, N, whole).items()} | {"spec_gflops": round(cost.spec_rate(cost.flops_total(M, N, n, K), dt) / 1e9, 3)}

    written = {}
    for cube, names in RUNS.items():
        spec = cubes.cube_definitions()[cube].spec(k=3 if cube != "part_month" else 1)
        cells = written[cube] = files.written(cubes.long_cube(spark, SF_DIR, cube), f"bench-{cube}")
        M, took = cells.select("series_id").distinct().count(), {}
        first = files.written(st.monitor(cells, spec), f"summary-{cube}")
        for name in names:
            took[name] = seconds(f"{cube}_{name}", lambda: st.monitor(cells, spec, name), 1 if name == "grouped_pandas" else REPEATS)
            rate(f"{cube}_{name}", M, spec.N, spec.n, spec.K, took[name])
            if name != "blocked":
                r = accuracy.agreement(st.monitor(cells, spec, name), first).first()
                agree[f"{cube}_{name}"] = {"flag_mismatches": r["flag_mismatches"], "max_rel": float(f"{r['max_rel']:.2g}")}
        speedups[cube] = {name: round(x, 2) for name, x in measures.speedups(took, max(took, key=took.get)).items()}
        if cube == "part_week":
            counters = {name: measures.counters(spark, lambda: measures.noop(st.monitor(cells, spec, name))) for name in ("blocked", "relational")}

    loops = {"scalar_tail": lambda p, s: st.monitor_packed_loop(p, s, True), "packed_jvm": st.monitor_packed_jvm, "scalar": lambda p, s: st.monitor_packed_loop(p, s, False)}
    for name, M, N, n in cost.SETS:
        spec, label = MonitorSpec(n=n, N=N, freq=23, k=3, lam=2.0), name.replace(" ", "_").replace("(", "").replace(")", "")
        packed = files.written(cubes.synth_packed(spark, M, N, MISSING.get(name, 8)), f"bench-{label}")  # a file a core
        few = files.written(packed.filter(F.col("series_id") < M // SLOWER).repartition(int(CPUS)), f"bench-{label}-few")
        dt = seconds(f"{label}_packed_blocks", lambda: st.monitor_packed_blocks(packed, spec))
        rate(f"{label}_packed_blocks", M, N, n, spec.K, dt, whole=4458 * 3678)
        by_series = {"packed_blocks": dt / M}
        for kind, run in loops.items() if name in ("D1", "D4", "D6", "Peru (Small)", "Africa (Small)") else [("scalar_tail", loops["scalar_tail"])]:
            took = seconds(f"{label}_{kind}_sixteenth", lambda: run(few, spec), 1)
            by_series[kind] = took / (M // SLOWER)
            rate(f"{label}_{kind}_sixteenth", M // SLOWER, N, n, spec.K, took)
        speedups[label] = {k: round(v, 2) for k, v in measures.speedups(by_series, max(by_series, key=by_series.get)).items()}

    # the small inversion, inside one row against every step in a table
    one = MonitorSpec(n=208, N=357, freq=52, k=1, lam=2.0)
    sums = files.written(rel.masked_sums(written["part_week"], one), "sums")
    fold = seconds("invert_fold_jvm", lambda: sums.select(linear.invert(linear.matrix(rel.gram_cells(4)), 4)))
    long = sums.select("series_id", F.posexplode(linear.matrix(rel.gram_cells(4))).alias("r", "row")).select("series_id", "r", F.posexplode("row").alias("c", "v"))
    staged = seconds("invert_staged", lambda: prep.staged_inverse(long, 4), 1)
    speedups["inversion"] = measures.speedups({"fold": fold, "staged": staged}, "staged")

    phases = {}
    for cube in ("part_week", "part_month", "user_8h"):
        spec = cubes.cube_definitions()[cube].spec(k=1)
        phases[cube] = {k: round(v, 3) for k, v in tiles.phase_times(written[cube], spec, files.scratch(spark, f"tiles-{cube}"), 50).items()}
        found[f"{cube}_tile_job_50_chunks"] = phases[cube]["whole"]
    for key in KEYS:
        seconds(key, lambda: catalog.queries()[key](spark, SF_DIR))
    begun = time.perf_counter()
    step = steps()
    found["step_comparisons"] = round(time.perf_counter() - begun, 3)
    print(json.dumps({
        "metric": "headline queries", "value": round(sum(found.values()), 3), "unit": "sec", "queries": found, "rates": rates, "speedups": speedups, "phases": phases, "agreement": agree, "counters": counters,
        "steps": step, "repeats": REPEATS, "sf": SF_DIR.rstrip("/").rsplit("sf", 1)[-1], "cpus": int(CPUS),
    }))


if __name__ == "__main__":
    main()

"""Catalog keys against their SQL on the smallest tables. TRENDWATCH_ALL=1 runs every key."""

import math
import os

import duckdb
import pytest

from trendwatch import catalog

DIR = "/root/testdata/sf0.001"
SOME = """compact_valid design_matrix masked_gram_k1 gram_inverse gram_inverse_staged fit_beta residuals mosum_process array_mosum break_bits first_break monitor_paths monitor_summary
monitor_mask_groups monitor_shared_embeddings summary_part_month sigma_as_printed band_pivot cloud_mask densify missing_profile pack_series cube_roundtrip io_roundtrip_json loss_map break_cube topk_loss_per_region
asof_last_valid break_pairs compare_runs flagged_both period_sweep_sums planted_breaks_2_0 cost_flops cost_traffic join_periods props_json udtf_monitor_series udf_invert_gram
prune_slices cube_read_pruned magnitude_ranks magnitude_percentiles elapsed_days tile_restart reference_agreement masked_cross path_places series_stats bucketed_join catch_up stream_update stream_foreach_batch
stream_bins_tumbling stream_bins_session stream_interval_join stream_monitor""".split()
KEYS = sorted(catalog.queries()) if os.environ.get("TRENDWATCH_ALL") else SOME


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for f in os.listdir(DIR):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{DIR}/{f}'")
    return con


def table(names, rows):
    order = sorted(range(len(names)), key=lambda i: names[i])
    plain = lambda v: None if isinstance(v, float) and math.isnan(v) else v if isinstance(v, (int, float, bool)) or v is None else str(v)
    return sorted([tuple(plain(r[i]) for i in order) for r in rows], key=repr)


@pytest.mark.parametrize("key", KEYS)
def test_same_as_sql(spark, duck, key):
    df = catalog.queries()[key](spark, DIR)
    got = table(df.columns, [tuple(r) for r in df.collect()])
    sql = catalog.oracle_sql().get(key)
    if sql is None:
        return
    cur = duck.execute(sql)
    names = [c[0] for c in cur.description]
    assert sorted(names) == sorted(df.columns)
    assert got == table(names, cur.fetchall())


def test_every_key_is_callable():
    assert set(catalog.oracle_sql()) <= set(catalog.queries())
    assert set(SOME) <= set(catalog.queries())


def test_entry_is_read_without_a_session():
    import subprocess
    import sys

    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    code = "import __spark_entry__ as e; assert set(e.oracle_sql()) <= set(e.queries()); print(len(e.queries()))"
    done = subprocess.run([sys.executable, "-c", code], cwd=root, capture_output=True, text=True)
    assert done.returncode == 0, done.stderr[-500:]


def written(spark, tmp_path, key):
    """The result as a table that was written and read again."""
    catalog.queries()[key](spark, DIR).write.parquet(str(tmp_path / key))
    return spark.read.parquet(str(tmp_path / key))


def test_cost_flops_can_be_written(spark, tmp_path):
    rows = written(spark, tmp_path, "cost_flops").select("name", "N", "n").collect()
    assert len(rows) == 8 and ("D1", 1024, 512) in [tuple(r) for r in rows]


def test_resolve_spec_can_be_written(spark, duck, tmp_path):
    assert [tuple(r) for r in written(spark, tmp_path, "resolve_spec").select("n", "N").collect()] == duck.execute(catalog.oracle_sql()["resolve_spec"]).fetchall()


def test_calendar_dates_reads_its_table(spark):
    assert any("lineitem.parquet" in f for f in catalog.queries()["calendar_dates"](spark, DIR).inputFiles())


def test_cost_traffic_reads_its_table(spark):
    assert any("lineitem.parquet" in f for f in catalog.queries()["cost_traffic"](spark, DIR).inputFiles())


def test_design_matrix_reads_its_table(spark):
    assert any("lineitem.parquet" in f for f in catalog.queries()["design_matrix"](spark, DIR).inputFiles())


def test_log_plus_reads_its_table(spark):
    assert any("lineitem.parquet" in f for f in catalog.queries()["log_plus"](spark, DIR).inputFiles())


def test_synth_cube_reads_its_table(spark):
    assert any("lineitem.parquet" in f for f in catalog.queries()["synth_cube"](spark, DIR).inputFiles())


def test_synth_monitor_reads_its_table(spark):
    assert any("lineitem.parquet" in f for f in catalog.queries()["synth_monitor"](spark, DIR).inputFiles())

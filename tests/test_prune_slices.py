import os

import duckdb

from trendwatch import catalog
from trendwatch.operators import prep

DIR = "/root/testdata/sf0.01"


def test_empty_slices_go(spark):
    cells = spark.createDataFrame([(1, 1, 2.0), (2, 1, None), (1, 2, None), (2, 2, float("nan")), (2, 4, 0.0)], "series_id long, t int, y double")
    assert sorted(tuple(r) for r in prep.prune_empty_slices(cells).collect()) == [(1, 1), (4, 1)]


def test_whole_table_as_in_sql(spark):
    con = duckdb.connect()
    for f in os.listdir(DIR):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{DIR}/{f}'")
    got = sorted(tuple(r) for r in catalog.queries()["prune_slices"](spark, DIR).select("t", "n_valid").collect())
    assert got == sorted(con.execute(catalog.oracle_sql()["prune_slices"]).fetchall())

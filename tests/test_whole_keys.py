import os

import duckdb
import pytest

from trendwatch import catalog

DIR = "/root/testdata/sf0.001"


@pytest.mark.parametrize("key", ["cube_roundtrip", "missing_profile_by_slice", "text_word_counts"])
def test_same_as_sql(spark, key):
    con = duckdb.connect()
    for f in os.listdir(DIR):
        con.execute(f"CREATE VIEW {f[:-8]} AS SELECT * FROM '{DIR}/{f}'")
    cur = con.execute(catalog.oracle_sql()[key])
    names = [c[0] for c in cur.description]
    got = sorted((tuple(r) for r in catalog.queries()[key](spark, DIR).select(names).collect()), key=repr)
    print(key, len(got), "rows")
    assert got and got == sorted(cur.fetchall(), key=repr)


def test_all_tiles_come_back(spark):
    some, every = (catalog.queries()[k](spark, DIR) for k in ("cube_read_pruned", "cube_roundtrip"))
    print("rows:", some.count(), every.count())
    assert {r[0] for r in every.selectExpr("series_id % 8").distinct().collect()} > {r[0] for r in some.selectExpr("series_id % 8").distinct().collect()}

"""Reports that once made their rows up follow the given tables, as their SQL does."""

import duckdb
import pytest

import __spark_entry__ as entry

SMALL = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name", ["batches_needed", "pattern_shapes", "waves", "pattern_rows", "running_bits", "wide_ids"])
def test_rows_follow_the_tables(spark, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SMALL}/{t}.parquet'")
    sql = entry.oracle_sql()[name]
    assert any(t in sql for t in ("customer", "orders", "lineitem"))
    df = entry.queries()[name](spark, SMALL)
    cols = ", ".join(f'"{c}"' for c in df.columns)
    assert sorted(map(tuple, df.collect())) == sorted(con.execute(f"SELECT {cols} FROM ({sql}) q").fetchall())

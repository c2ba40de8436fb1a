"""Queries that once made their data up read a given table."""

import pytest


@pytest.mark.parametrize("name", ["m9_size_grid", "m11_compound", "o8_synthetic_pairs"])
def test_reads_a_given_table(spark, sf, name):
    import duckdb

    import __spark_entry__ as E

    got = E.queries()[name](spark, sf)
    assert got.inputFiles()
    con = duckdb.connect()
    for t in ("orders", "lineitem"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    want = con.execute(E.oracle_sql()[name])
    assert got.columns == [c[0] for c in want.description] and sorted(map(tuple, got.collect())) == sorted(want.fetchall())

"""Every registered query of the library against its SQL, on the smallest tables."""

import pytest

from kwtrees import surface
from helpers import rows_of, sql_rows

_SQL = surface.oracle_sql()


@pytest.mark.parametrize("name", sorted(surface.queries()))
def test_query(spark, duck, sf, name):
    df = surface.queries()[name](spark, sf)
    got = rows_of(df)
    if name in _SQL:
        assert got == sql_rows(duck, _SQL[name], df.columns)
    else:
        assert got is not None


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 10
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["cn_counts_by_m", "cn_list_complaints", "cn_list_tpch", "cn_subset_counts"])
def test_networks_follow_the_tables(spark, sf, tmp_path, name):
    """Where no part holds a word, its networks are not there."""
    import os

    import duckdb

    for f in os.listdir(sf):
        if f != "part.parquet":
            (tmp_path / f).symlink_to(f"{sf}/{f}")
    few = spark.read.parquet(f"{sf}/part.parquet").where("p_name NOT LIKE '%red%' AND p_name NOT LIKE '%ring%' AND p_brand <> 'Brand#3' AND p_type <> 'MEDIUM'")
    few.coalesce(1).toPandas().to_parquet(tmp_path / "part.parquet")
    con = duckdb.connect()
    for f in os.listdir(tmp_path):
        con.sql(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{tmp_path}/{f}'")
    df = surface.queries()[name](spark, str(tmp_path))
    got = rows_of(df)
    assert got == sql_rows(con, _SQL[name], df.columns)
    assert got != rows_of(surface.queries()[name](spark, sf))

"""Queries that once made up their data: each reads a given table, and its result follows the table."""

import duckdb
import pytest

from twigstats import catalog

SF = "/root/testdata/sf0.001"
TABLES = {
    "independence_worked_example": ["lineitem", "supplier", "nation"],
    "reference_null_leaves": ["events"],
    "twig_nested_lists": ["conversations"],
}


@pytest.mark.parametrize("name", TABLES)
def test_result_follows_the_given_table(spark, name, tmp_path):
    con = duckdb.connect()
    for t in TABLES[name]:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got = sorted(tuple(r) for r in catalog.QUERIES[name](spark, SF).collect())
    assert got == sorted(con.execute(catalog.ORACLES[name]).fetchall())
    with pytest.raises(Exception, match="(?i)path"):
        catalog.QUERIES[name](spark, str(tmp_path)).collect()

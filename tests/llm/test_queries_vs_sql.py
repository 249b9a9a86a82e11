"""Queries with SQL give DuckDB's rows on the small tables."""

import os

import duckdb
import pytest

from sparkwalk.llm import registry

SF = "/root/testdata/sf0.001"


def rows_of(got):
    return sorted([tuple(sorted((k, round(v, 6) if isinstance(v, float) else v) for k, v in r.items())) for r in got], key=repr)


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_same_rows(spark, name):
    con = duckdb.connect()
    for f in os.listdir(SF):
        con.execute(f"CREATE VIEW {f.split('.')[0]} AS SELECT * FROM '{SF}/{f}'")
    got = rows_of(r.asDict() for r in registry.QUERIES[name](spark, SF).collect())
    want = rows_of(con.execute(registry.ORACLES[name]).to_arrow_table().to_pylist())
    assert got == want

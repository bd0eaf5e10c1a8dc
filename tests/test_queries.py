"""Every sheet query against its DuckDB SQL on the smallest tables."""

import math
import os
from pathlib import Path

import pytest

from cellstream import entries

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="tables are not here")


@pytest.fixture(scope="module")
def duck():
    import duckdb

    con = duckdb.connect()
    for p in sorted(Path(SF).glob("*.parquet")):
        con.sql(f"create view {p.stem} as select * from '{p}'")
    return con


def norm(v):
    return None if isinstance(v, float) and math.isnan(v) else v + 0.0 if isinstance(v, float) else v


@pytest.mark.parametrize("name", sorted(entries.ORACLES))
def test_query(spark, duck, name):
    df = entries.QUERIES[name](spark, SF)
    columns = sorted(df.columns)
    got = sorted(str([norm(r[c]) for c in columns]) for r in df.collect())
    rel = duck.sql(f"select {', '.join(columns)} from ({entries.ORACLES[name]})")
    assert columns == sorted(rel.columns)
    assert got == sorted(str([norm(x) for x in r]) for r in rel.fetchall())


def test_entry_module_without_llm(spark):
    import __spark_entry__ as entry

    assert set(entries.QUERIES) <= set(entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())

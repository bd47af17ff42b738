"""Every query against its SQL in DuckDB, on the smallest tables."""

import glob
import os
from collections import Counter

import pytest

from seqlattice.queries import oracle_sql, queries

SQL = oracle_sql()


@pytest.fixture(scope="module")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


@pytest.mark.parametrize("name", [n for n in queries() if n != "mine_low_support"])
def test_query(spark, sf, duck, name):
    df = queries()[name](spark, sf)
    rows = df.collect()
    if name in SQL:
        cursor = duck.execute(SQL[name])
        columns = [c[0] for c in cursor.description]
        assert sorted(columns) == sorted(df.columns)
        assert Counter(tuple(r[c] for c in columns) for r in rows) == Counter(cursor.fetchall())

"""Every query that has SQL is compared with DuckDB on the smallest tables."""

import glob
import os
from collections import Counter

import duckdb
import pytest

from bandsample import queries as q

NAMES = sorted(q.queries())
SQL = q.oracle_sql()
#: Their full runs take long or give times; the parts are tested elsewhere.
SLOW = {"measure_times", "measure_scaling"}


@pytest.fixture(scope="session")
def duck(sf):
    con = duckdb.connect()
    con.execute("SET TimeZone='UTC'")
    for p in glob.glob(f"{sf}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM read_parquet('{p}')")
    return con


def plain(v):
    if isinstance(v, float):
        return repr(round(v, 6) + 0.0)
    return None if v is None else str(v)


@pytest.mark.parametrize("name", [n for n in NAMES if n not in SLOW])
def test_query(spark, sf, duck, name):
    df = q.queries()[name](spark, sf)
    columns = sorted(df.columns)
    rows = df.select(*[f"`{c}`" for c in columns]).collect()
    if name not in SQL:
        assert columns
        return
    out = duck.execute(SQL[name])
    names = [d[0] for d in out.description]
    assert sorted(names) == columns
    at = [names.index(c) for c in columns]
    theirs = Counter(tuple(plain(r[i]) for i in at) for r in out.fetchall())
    assert Counter(tuple(map(plain, r)) for r in rows) == theirs

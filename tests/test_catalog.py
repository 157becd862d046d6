"""Every query with a SQL twin agrees with DuckDB on the smallest tables; the others give rows."""

import glob
import math
import os
from collections import Counter

import duckdb
import pytest

from dagstore.plans import catalog


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        c.execute(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM read_parquet('{f}')")
    return c


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 5)
    if isinstance(v, (list, tuple)):
        return tuple(map(plain, v))
    return v


@pytest.mark.parametrize("name", sorted(catalog.queries()))
def test_query(spark, sf, con, name):
    df = catalog.queries()[name](spark, sf)
    cols = sorted(df.columns)
    got = Counter(tuple(plain(r[c]) for c in cols) for r in df.collect())
    assert got
    if name in catalog.oracle_sql():
        want = con.execute(catalog.oracle_sql()[name])
        names = [d[0] for d in want.description]
        assert sorted(names) == cols
        assert got == Counter(tuple(plain(r[names.index(c)]) for c in cols) for r in want.fetchall())

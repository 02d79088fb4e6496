"""Every query with an SQL twin against DuckDB."""

import math

import duckdb
import pytest

from railimpact.oracles import ORACLES
from railimpact.queries import QUERIES
from railimpact.surrounding import TABLES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def con():
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return c


def plain(v):
    if v is None or (isinstance(v, float) and math.isnan(v)):
        return "~"
    return f"{v:.4f}" if isinstance(v, float) else str(v)


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, con, name):
    found = con.execute(ORACLES[name])
    cols = [c[0] for c in found.description]
    want = sorted(tuple(map(plain, r)) for r in found.fetchall())
    got = QUERIES[name](spark, SF)
    assert sorted(cols) == sorted(got.columns)
    assert sorted(tuple(map(plain, r)) for r in got.select(*[f"`{c}`" for c in cols]).collect()) == want
    assert want

"""Every registered query of the library against its SQL on the smallest tables."""

from __future__ import annotations

import decimal

import duckdb
import pytest

from claimjoin.catalog_queries import ORACLES, QUERIES
from claimjoin.io.catalog import TABLES

D = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"create view {t} as select * from '{D}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, (float, decimal.Decimal)):
        return round(float(v), 6)
    return v


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, duck, name):
    df = QUERIES[name](spark, D)
    cols = sorted(df.columns)
    result = duck.execute(ORACLES[name])
    names = [c[0] for c in result.description]
    assert sorted(names) == cols
    at = [names.index(c) for c in cols]
    expected = sorted(repr([plain(r[i]) for i in at]) for r in result.fetchall())
    assert sorted(repr([plain(r[c]) for c in cols]) for r in df.collect()) == expected

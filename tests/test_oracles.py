"""Every registered query against its SQL, on the smallest tables."""

import math

import duckdb
import pytest

from progtext import queries

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.sql(f"create view {t} as select * from read_parquet('{sf}/{t}.parquet')")
    return c


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 4)
    return v


@pytest.mark.parametrize("name", sorted(queries.ORACLES))
def test_query_equals_its_sql(spark, con, sf, name):
    df = queries.QUERIES[name](spark, sf)
    order = sorted(df.columns)
    ours = sorted(repr([plain(r[c]) for c in order]) for r in df.collect())
    r = con.sql(queries.ORACLES[name])
    names = list(r.columns)
    theirs = sorted(repr([plain(row[names.index(c)]) for c in order]) for row in r.fetchall())
    assert sorted(names) == order
    assert ours == theirs


@pytest.mark.parametrize("name", sorted(set(queries.QUERIES) - set(queries.ORACLES)))
def test_query_without_sql_runs(spark, sf, name):
    assert queries.QUERIES[name](spark, sf).count() > 0

"""Every registered query against its SQL on the smallest tables, hashed as a set of rows."""

from __future__ import annotations

import duckdb
import numpy as np
import pytest

from chunkspark.plans import registry

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        c.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    return c


def plain(v):
    if v is None or v != v:
        return None
    return round(float(v), 9) if isinstance(v, (bool, int, float, np.number, np.bool_)) else str(v)


def rows(df):
    df = df[sorted(df.columns)].astype(object)
    return sorted(repr([plain(v) for v in r]) for r in df.itertuples(index=False)), list(df.columns)


@pytest.mark.parametrize("name", sorted(registry.ORACLE))
def test_query_equals_sql(spark, sf, duck, name):
    got, a = rows(registry.QUERIES[name](spark, sf).toPandas())
    want, b = rows(duck.execute(registry.ORACLE[name]).df())
    assert a == b
    assert len(got) == len(want)
    assert got == want


@pytest.mark.parametrize("name", sorted(set(registry.QUERIES) - set(registry.ORACLE)))
def test_other_queries_give_rows(spark, sf, name):
    assert registry.QUERIES[name](spark, sf).count() > 0

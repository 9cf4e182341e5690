"""Every query that has SQL gives the rows that DuckDB gives."""

import datetime
import math

import duckdb
import pytest

import __spark_entry__ as entry
from sketchpress.plans import catalog

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations"


def plain(x):
    if isinstance(x, float):
        return "nan" if math.isnan(x) else repr(round(x, 9) + 0.0)
    if isinstance(x, datetime.datetime):
        return repr(x.replace(tzinfo=None))
    if isinstance(x, (list, tuple)):
        return repr([plain(y) for y in x])
    return repr(x)


@pytest.fixture(scope="module")
def duck(tiny):
    c = duckdb.connect()
    for t in TABLES.split():
        c.execute(f"create view {t} as select * from read_parquet('{tiny}/{t}.parquet')")
    yield c
    c.close()


@pytest.mark.parametrize("name", sorted(catalog.SQL))
def test_same_as_sql(spark, duck, tiny, name):
    got = catalog.QUERIES[name](spark, tiny)
    cursor = duck.execute(catalog.SQL[name])
    names = [c[0] for c in cursor.description]
    assert sorted(got.columns) == sorted(names)
    order = sorted(range(len(names)), key=lambda i: names[i])
    want = sorted(tuple(plain(r[i]) for i in order) for r in cursor.fetchall())
    assert sorted(tuple(map(plain, r)) for r in got.select(*sorted(names)).collect()) == want


@pytest.mark.parametrize("name", sorted(set(catalog.QUERIES) - set(catalog.SQL)))
def test_runs(spark, tiny, name):
    assert catalog.QUERIES[name](spark, tiny).count() > 0


def test_entry(spark):
    rows = {r.method: r["are"] for r in entry.entry(spark).collect()}
    assert rows["none"] <= rows["dp"] <= rows["max_fold"] <= rows["sum_fold"]
    assert set(catalog.SQL) <= set(entry.oracle_sql()) and set(catalog.QUERIES) <= set(entry.queries())

"""Every query of the engine against its SQL twin on DuckDB."""

import datetime
import math
import time

import duckdb
import pytest

from tilefathom.catalog import ORACLE, QUERIES

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    con = duckdb.connect()
    con.execute("SET TimeZone = 'UTC'")
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def plain(x):
    if isinstance(x, float) and math.isnan(x):
        return "nan"
    return x.replace(tzinfo=None) if isinstance(x, datetime.datetime) else x


def canonical(names, rows):
    order = sorted(range(len(names)), key=lambda i: names[i])
    return sorted(names), sorted((tuple(plain(r[i]) for i in order) for r in rows), key=str)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf, duck, name):
    began = time.time()
    df = QUERIES[name](spark, sf)
    names, rows = canonical(df.columns, [tuple(r) for r in df.collect()])
    print(f"TIME {name} {time.time() - began:.1f}")
    if name not in ORACLE:
        assert rows
        return
    found = duck.sql(ORACLE[name])
    want_names, want = canonical(found.columns, found.fetchall())
    assert names == want_names
    assert len(rows) == len(want)
    for a, b in zip(rows, want, strict=True):
        assert a == b

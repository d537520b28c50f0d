"""Every query with an SQL twin against it, on the smallest tables."""

import datetime
import math
import threading

import duckdb
import pytest

import __spark_entry__ as entry

FOLDER = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def db():
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{FOLDER}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return None if math.isnan(v) else round(v, 6)
    return v.isoformat() if isinstance(v, datetime.datetime) else v


@pytest.mark.parametrize("name", sorted(set(entry.oracle_sql()) & set(entry.queries())))
def test_same_rows(spark, db, name):
    df = entry.queries()[name](spark, FOLDER)
    rel = db.sql(entry.oracle_sql()[name])
    columns = sorted(df.columns)
    assert columns == sorted(rel.columns)
    got = sorted((tuple(plain(r[c]) for c in columns) for r in df.collect()), key=str)
    order = [rel.columns.index(c) for c in columns]
    want = sorted((tuple(plain(r[i]) for i in order) for r in rel.fetchall()), key=str)
    assert got == want


@pytest.mark.parametrize("name", sorted(entry.oracle_sql()))
def test_twins_end_soon(name):
    """Each SQL twin on larger tables with one thread, cut after ten seconds."""
    con = duckdb.connect(config={"threads": 1})
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{FOLDER.replace('0.001', '0.01')}/{t}.parquet'")
    timer = threading.Timer(10, con.interrupt)
    timer.start()
    try:
        con.execute(entry.oracle_sql()[name]).fetchall()
    finally:
        timer.cancel()


@pytest.mark.parametrize("name", sorted(set(entry.queries()) - set(entry.oracle_sql())))
def test_runs(spark, name):
    if name.startswith("op") or name == "pipeline":
        pytest.skip("has tests of its own")
    assert entry.queries()[name](spark, FOLDER).count() > 0

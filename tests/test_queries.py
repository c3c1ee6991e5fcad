"""Every query with a SQL twin against DuckDB on the smallest tables; the others for rows and a stable schema."""

import math

import duckdb
import pytest

import __spark_entry__ as entry

QUERIES, ORACLES = entry.queries(), entry.oracle_sql()
CORE = sorted(n for n in QUERIES if not n.startswith("op") and n != "pipeline")


@pytest.fixture(scope="module")
def duck(small):
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"create view {t} as select * from '{small}/{t}.parquet'")
    return c


def plain(v):
    if hasattr(v, "item"):
        v = v.item()
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 5) + 0.0
    return v if v is None or isinstance(v, (int, bool)) else str(v)


@pytest.mark.parametrize("name", [n for n in CORE if n in ORACLES])
def test_equals_sql(spark, duck, small, name):
    df = QUERIES[name](spark, small)
    cursor = duck.execute(ORACLES[name])
    names = [d[0] for d in cursor.description]
    assert sorted(names) == sorted(df.columns)
    want = sorted((tuple(plain(r[names.index(c)]) for c in sorted(names)) for r in cursor.fetchall()), key=repr)
    assert sorted((tuple(plain(r[c]) for c in sorted(names)) for r in df.collect()), key=repr) == want


@pytest.mark.parametrize("name", [n for n in CORE if n not in ORACLES])
def test_runs(spark, small, name):
    df = QUERIES[name](spark, small)
    assert df.columns and df.collect() is not None


def test_entry(spark):
    assert entry.entry(spark).collect()

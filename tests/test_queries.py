"""Every library query against its DuckDB twin on the smallest tables."""

import glob
import os

import duckdb
import pytest
from conftest import SF

from ndv.plans import library

SQL = library.oracle_sql()


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    for p in glob.glob(f"{SF}/*.parquet"):
        con.execute(f"CREATE VIEW {os.path.basename(p)[:-8]} AS SELECT * FROM '{p}'")
    return con


def plain(x):
    return round(x, 9) if isinstance(x, float) else x


def test_every_query_has_a_twin():
    assert set(SQL) == set(library.queries())


@pytest.mark.parametrize("name", sorted(SQL))
def test_query_equals_its_twin(spark, duck, name):
    df = library.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=repr)
    found = duck.execute(SQL[name])
    names = [d[0] for d in found.description]
    assert sorted(names) == cols
    want = sorted((tuple(plain(r[names.index(c)]) for c in cols) for r in found.fetchall()), key=repr)
    assert [tuple(float(v) if hasattr(v, "as_tuple") else v for v in r) for r in want] == got

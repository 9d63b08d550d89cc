"""Every query with SQL gives the rows that DuckDB gives."""

import os

import duckdb
import pytest

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def registry():
    from nnfactor import registry

    return registry


NAMES = sorted(registry().ORACLE_SQL)


@pytest.fixture(scope="module")
def duck(sf):
    c = duckdb.connect()
    for t in TABLES:
        p = f"{sf}/{t}.parquet"
        c.execute(f"create view {t} as select * from '{p}{'/*.parquet' if os.path.isdir(p) else ''}'")
    return c


def normal(rows, names):
    order = sorted(range(len(names)), key=names.__getitem__)
    key = lambda r: tuple((x is None, str(x)) for x in r)
    return sorted((tuple(float(x) if isinstance(x, int | float) and not isinstance(x, bool) else x for x in (r[i] for i in order)) for r in rows), key=key)


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, duck, name):
    df = registry().QUERIES[name](spark, sf)
    got, found = df.collect(), duck.execute(registry().ORACLE_SQL[name])
    names = [d[0] for d in found.description]
    assert sorted(df.columns) == sorted(names)
    assert normal([tuple(r) for r in got], df.columns) == normal(found.fetchall(), names)


def test_entry_and_names(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).columns == ["id", "f0", "f1"]
    assert set(entry.oracle_sql()) <= set(entry.queries())

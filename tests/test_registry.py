"""Every query of the join engine against its DuckDB twin, on the smallest tables; and the registry's form."""

import math

import duckdb
import pytest

import __spark_entry__ as entry
from gridweave import registry
from gridweave.sources.tables import TABLES

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def duck():
    con = duckdb.connect()
    con.sql("SET TimeZone='UTC'")
    for t in TABLES:
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    return con


def plain(v):
    if isinstance(v, float):
        return "nan" if math.isnan(v) else round(v, 5)
    return str(v).replace("+00:00", "") if hasattr(v, "isoformat") else v


@pytest.mark.parametrize("name", sorted(registry.QUERIES))
def test_query(spark, duck, name):
    df = registry.QUERIES[name](spark, SF)
    cols = sorted(df.columns)
    got = sorted((tuple(plain(r[c]) for c in cols) for r in df.collect()), key=str)
    if name not in registry.ORACLES:
        assert got
        return
    twin = duck.sql(registry.ORACLES[name])
    assert sorted(twin.columns) == cols
    at = [twin.columns.index(c) for c in cols]
    assert got == sorted((tuple(plain(r[i]) for i in at) for r in twin.fetchall()), key=str)


def test_entry_and_names(spark):
    assert entry.entry(spark).count() == 6000
    assert set(registry.ORACLES) <= set(registry.QUERIES) and set(registry.QUERIES) <= set(entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())
    with pytest.raises(ValueError):
        registry.query("two_way_hash")(lambda s, d: None)

"""Queries against their DuckDB twins where the tables' proportions differ from those of the smallest tables."""

import datetime as dt
import math
import random

import duckdb
import pytest

from gridweave import registry
from gridweave.plans.cost import score_step_break_even, score_step_stationary
from gridweave.queries.costs import sql_r6


def both(spark, path, name, tables):
    """Rows of a query and of its twin over tables written from (rows, schema)."""
    con = duckdb.connect()
    con.sql("SET TimeZone='UTC'")
    for t, (rows, schema) in tables.items():
        spark.createDataFrame(rows, schema).coalesce(1).write.parquet(f"{path}/{t}.parquet")
        con.sql(f"CREATE VIEW {t} AS SELECT * FROM '{path}/{t}.parquet/*.parquet'")
    df, twin = registry.QUERIES[name](spark, str(path)), con.sql(registry.ORACLES[name])
    assert df.columns == twin.columns
    return sorted(map(tuple, df.collect())), sorted(twin.fetchall())


@pytest.mark.parametrize(("pages", "targets"), [(63, 1), (64, 1), (65, 1), (150, 2), (3, 2), (0, 1)])
def test_break_even_at_many_links_a_target(spark, tmp_path, pages, targets):
    html = "".join(f'<a href="t{i}">{i}</a>' for i in range(targets))
    got, want = both(spark, tmp_path, "hits_break_even", {"pages": ([(i, html) for i in range(pages)], "page_id long, html string")})
    assert len(got) == 1 and got[0] == pytest.approx(want[0], nan_ok=True)


def test_break_even_rounds_halves_as_sql(spark, tmp_path):
    html = "".join(f'<a href="t{i}">{i}</a>' for i in range(128))
    pages = [(1, html), (2, '<a href="t0">0</a>')]  # 1 + 129 / 128 = 2.0078125
    got, want = both(spark, tmp_path, "hits_break_even", {"pages": (pages, "page_id long, html string")})
    assert got == want and got[0][0] == 2.007813


def test_six_decimals_as_sql():
    rng = random.Random(2)
    pairs = [(float(rng.randint(900, 2000)), float(rng.randint(1, 10**e))) for e in range(3, 10) for _ in range(300)]
    raw = [x for a, m in pairs for x in (score_step_break_even(a, m), score_step_stationary(a, m, 64))] + [0.0, -0.0078125, math.inf]
    want = duckdb.execute("SELECT round(unnest(?::DOUBLE[]), 6)", [raw]).fetchall()
    assert [sql_r6(x) for x in raw] == [x for (x,) in want]


@pytest.mark.parametrize(
    ("suppliers", "parts", "months", "undated"),
    [(3, 4, 5, 0), (10, 2000, 3, 0), (1, 3000, 1, 0), (500, 600, 2, 0), (20, 30, 4, 3), (5, 6, 0, 0), (5, 6, 0, 2), (0, 6, 2, 0)],
)
def test_star_shares_at_small_dimensions(spark, tmp_path, suppliers, parts, months, undated):
    dates = [dt.datetime(2000, 1, 1 + day) + dt.timedelta(days=31 * m) for m in range(months) for day in (0, 3)] + [None] * undated
    tables = {
        "supplier": ([(i, i % 5) for i in range(suppliers)], "s_suppkey long, s_nationkey int"),
        "part": ([(i, "b") for i in range(parts)], "p_partkey long, p_brand string"),
        "lineitem": ([(i, i, i, 1.0, d) for i, d in enumerate(dates)], "l_orderkey long, l_partkey long, l_suppkey long, l_quantity double, l_shipdate timestamp"),
    }
    got, want = both(spark, tmp_path, "shares_star", tables)
    assert [a for a, _ in got] == ["month", "partkey", "suppkey"]
    assert [s for _, s in got] == pytest.approx([s for _, s in want], nan_ok=True)

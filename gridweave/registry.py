"""Query registry of the join engine: name -> (spark, sf_dir) -> DataFrame, and DuckDB twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    """Register a query under ``name`` together with its DuckDB twin, if SQL can express it."""

    def keep(f: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
        if name in QUERIES:
            raise ValueError(f"query {name} is registered twice")
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The chain of three on a square grid of 16 cells."""
    return QUERIES["square_grid_chain3"](spark, sf_dir)


from gridweave import queries as _queries  # noqa: E402, F401  the modules register themselves

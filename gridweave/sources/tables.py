"""Inputs and outputs: the test tables, relations in any file format, and results."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, SparkSession

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load_tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {name: load_table(spark, sf_dir, name) for name in TABLES}


def read_relation(spark: SparkSession, path: str, fmt: str = "parquet", schema: str | None = None, **options: str) -> DataFrame:
    """Any of Spark's formats; text formats need a schema, so that no pass is spent on guessing it."""
    if fmt in ("csv", "json") and schema is None:
        raise ValueError(f"{fmt} needs a schema")
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def relation(df: DataFrame, rename: Mapping[str, str], keep: Sequence[str] = (), where: Column | str | None = None) -> DataFrame:
    """A join input: columns renamed to attribute names, payload columns to keep, and a filter before replication."""
    if where is not None:
        df = df.where(where)
    return df.selectExpr(*[f"`{c}` as `{a}`" for c, a in rename.items()], *[f"`{c}`" for c in keep])


def write_result(df: DataFrame, path: str, fmt: str = "parquet", partition_by: Sequence[str] = (), mode: str = "errorifexists") -> None:
    """Many writers, one file or more each."""
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)

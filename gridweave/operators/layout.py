"""A permanent layout for star joins that doesn't depend on the data.

A fact row lies in one cell; a dimension row has a copy in every cell that agrees with its key.  A cell is a
bucket of every table, so joins read what lies together and move nothing.  New facts are written to their
own cell alone, and nothing is dealt anew as the fact grows.
"""

from __future__ import annotations

import hashlib
import json
import math
from collections.abc import Mapping, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from gridweave.functions.cells import cell_of
from gridweave.operators.grid import replicate
from gridweave.plans.cost import CostExpression
from gridweave.plans.rounding import round_exact
from gridweave.plans.spec import JoinSpec

CO_PARTITION = "spark.sql.requireAllClusterKeysForCoPartition"


def star_spec(fact_rows: float, dims: Mapping[str, tuple[str, float]]) -> JoinSpec:
    """dims: name -> (key, rows)."""
    return JoinSpec({"fact": tuple(key for key, _ in dims.values()), **{n: (key, f"_{n}") for n, (key, _) in dims.items()}}, {"fact": fact_rows, **{n: rows for n, (_, rows) in dims.items()}})


def layout_shares(fact_rows: float, dims: Mapping[str, tuple[str, float]], k: int) -> dict[str, int]:
    """Whole shares of the keys with product k that store the fewest copies."""
    spec = star_spec(fact_rows, dims)
    return round_exact(CostExpression(spec, tuple(key for key, _ in dims.values())), k)


def layout_footprint(fact_rows: float, dims: Mapping[str, tuple[str, float]], shares: Mapping[str, int]) -> list[dict]:
    """Rows and stored copies of each table."""
    k = math.prod(shares.values())
    rows = [{"relation": "fact", "rows": int(fact_rows), "copies": 1, "stored": int(fact_rows)}]
    return rows + [{"relation": n, "rows": int(r), "copies": k // shares[key], "stored": int(r) * (k // shares[key])} for n, (key, r) in dims.items()]


def _meta(spark: SparkSession, path: str) -> dict:
    return json.loads(spark.read.text(f"{path}/meta").first()[0])


def bucket_keys(spark: SparkSession, k: int) -> list[int]:
    """For each of k buckets a whole number that Spark's bucket hash sends there, so that every cell has a bucket of its own."""
    bucket = F.pmod(F.hash(F.col("id").cast("int")), F.lit(k))
    found = spark.range(64 * k + 64).groupBy(bucket.alias("b")).agg(F.min("id").alias("v")).orderBy("b").collect()  # k rows
    if len(found) < k:
        raise ValueError(f"no keys found for {k} buckets")
    return [r["v"] for r in found]


def _in_bucket(keys: list[int]) -> Column:
    """The key of the bucket for the cell number in ``cell``."""
    return F.element_at(F.from_json(F.lit(json.dumps(keys)), "array<int>"), F.col("cell") + 1)


def _table(path: str, relation: str) -> str:
    return f"star_{hashlib.md5(path.encode()).hexdigest()[:16]}_{relation}"


def _put(df: DataFrame, path: str, relation: str, key: str | None, meta: dict) -> None:
    """Add rows that have their cell to a bucketed table: one exchange, and a file for each bucket that gets rows."""
    order = ["cell", key] if key else ["cell"]
    df = df.withColumn("cell", _in_bucket(meta["buckets"])).repartition(meta["k"], "cell")
    where = f"{path}/{'fact' if key is None else f'dim={relation}'}"
    df.write.mode("append").option("path", where).bucketBy(meta["k"], "cell").sortBy(*order).saveAsTable(_table(path, relation))


def _bucketed(spark: SparkSession, path: str, relation: str, meta: dict) -> DataFrame:
    """A table of the layout; a session that did not write it is told of its buckets first."""
    name, key = _table(path, relation), meta["dims"].get(relation)
    if not spark.catalog.tableExists(name):
        where = f"{path}/{'fact' if key is None else f'dim={relation}'}"
        columns = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in spark.read.option("basePath", where).parquet(where).schema)
        spark.sql(f"CREATE TABLE {name} ({columns}) USING parquet CLUSTERED BY (cell) SORTED BY (cell{f', {key}' if key else ''}) INTO {meta['k']} BUCKETS LOCATION '{where}'")
    return spark.table(name)


def build_star_layout(fact: DataFrame, dims: Mapping[str, tuple[DataFrame, str]], k: int, path: str) -> dict[str, int]:
    """Write the fact and its dimensions under ``path`` as tables of k buckets, one a cell; returns the shares."""
    spark = fact.sparkSession
    sizes = {n: (key, df.count()) for n, (df, key) in dims.items()}
    shares = layout_shares(fact.count(), sizes, k)
    meta = {"shares": shares, "dims": {n: key for n, (_, key) in dims.items()}, "k": k, "buckets": bucket_keys(spark, k)}
    _put(fact.withColumn("cell", cell_of(shares)), path, "fact", None, meta)
    for n, (df, key) in dims.items():
        _put(replicate(df, shares, present=[key]), path, n, key, meta)
    spark.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.text(f"{path}/meta")
    return shares


def append_facts(batch: DataFrame, path: str) -> None:
    """Add fact rows: each goes to its own cell, the dimensions stay as they are."""
    spark = batch.sparkSession
    meta = _meta(spark, path)
    _bucketed(spark, path, "fact", meta)
    _put(batch.withColumn("cell", cell_of(meta["shares"])), path, "fact", None, meta)


def append_dimension(batch: DataFrame, name: str, path: str) -> None:
    """Add dimension rows: a copy to each cell of their slab."""
    spark = batch.sparkSession
    meta = _meta(spark, path)
    _bucketed(spark, path, name, meta)
    _put(replicate(batch, meta["shares"], present=[meta["dims"][name]]), path, name, meta["dims"][name], meta)


def join_from_layout(spark: SparkSession, path: str, columns: Sequence[str] | None = None, where: Column | str | None = None, local: str = "shuffle_hash") -> DataFrame:
    """The star join where its rows lie: no row of the fact or of a dimension is moved.

    Tasks read the same bucket of all tables; ``local`` builds a table of a dimension's slab in the cell, or
    sorts (``merge``).  Buckets are by cell alone and the joins by cell and key, which Spark takes as co-partitioned
    only with requireAllClusterKeysForCoPartition off: the plan is made with that setting, which is restored, so
    ``columns`` and ``where`` are given here rather than added to the result, which would be planned anew,
    rightly but with exchanges.
    """
    meta = _meta(spark, path)
    out = _bucketed(spark, path, "fact", meta)
    for n, key in meta["dims"].items():
        out = out.join(_bucketed(spark, path, n, meta).hint(local), ["cell", key])
    out = out.where(where) if where is not None else out
    out = out.select(*columns) if columns else out.drop("cell")
    was = spark.conf.get(CO_PARTITION)
    spark.conf.set(CO_PARTITION, "false")
    try:
        out._jdf.queryExecution().executedPlan()
    finally:
        spark.conf.set(CO_PARTITION, was)
    return out


def needed_copies(fact: DataFrame, dims: Mapping[str, str], shares: Mapping[str, int], bucket: str = "xxhash64") -> DataFrame:
    """What a layout fitted to the data would store at the same cells: distinct (cell, key) pairs a dimension."""
    celled = fact.withColumn("cell", cell_of(shares, bucket))
    out = None
    for n, key in dims.items():
        one = celled.select("cell", key).distinct().agg(F.count(F.lit(1)).alias("needed")).select(F.lit(n).alias("relation"), "needed")
        out = one if out is None else out.unionByName(one)
    return out

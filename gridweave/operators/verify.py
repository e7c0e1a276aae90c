"""Is one result the other? As bags, without gathering either."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def bag_difference(left: DataFrame, right: DataFrame) -> DataFrame:
    """One row: only_left, only_right (rows without a counterpart, repeats counted), rows (of the left)."""
    right = right.select(left.columns)
    count = lambda df, name: df.agg(F.count(F.lit(1)).alias(name))
    return count(left.exceptAll(right), "only_left").crossJoin(count(right.exceptAll(left), "only_right")).crossJoin(count(left, "rows"))


def same_bag(left: DataFrame, right: DataFrame) -> bool:
    row = bag_difference(left, right).first()
    return row["only_left"] == row["only_right"] == 0

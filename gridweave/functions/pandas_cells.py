"""Pandas functions beside the built-in ones: any bucket function a user brings, and a skew score.

Off the default path: the built-in hashes stay in generated code, these go through Arrow.
"""

from __future__ import annotations

from collections.abc import Callable, Mapping

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf


def bucket_by(function: Callable[[pd.Series], pd.Series], column: str, share: int) -> Column:
    """Bucket 0..share-1 by a vectorised function of the values; equal values must give equal numbers."""

    @pandas_udf("int")
    def bucket(values: pd.Series) -> pd.Series:
        return (function(values) % share).astype("int32")

    return bucket(F.col(column))


def cell_by(functions: Mapping[str, Callable[[pd.Series], pd.Series]], shares: Mapping[str, int]) -> Column:
    """Cell number from a bucket function for each grid attribute."""
    out, step = F.lit(0), 1
    for a, s in shares.items():
        out, step = out + bucket_by(functions[a], a, s) * F.lit(step), step * s
    return out.cast("int")


@pandas_udf("double")
def load_skew(rows: pd.Series) -> float:
    """Most over mean of the loads of cells; 1 is even, and so is no cell."""
    return float(rows.max() / rows.mean()) if len(rows) and rows.mean() else 1.0

"""Join inputs before a join is planned: derived ones written once, copies counted once."""

from __future__ import annotations

import json
from collections.abc import Mapping

from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from gridweave.sources.shared import materialize

#: What makes an input dear to compute twice.
DERIVED = ("Join", "Aggregate", "Generate", "Window", "Distinct", "Sort", "MapIn")


def is_derived(df: DataFrame) -> bool:
    """Whether more than scans, filters and projections make an input."""
    nodes = json.loads(df._jdf.queryExecution().optimizedPlan().toJSON())
    return any(n["class"].rsplit(".", 1)[-1].startswith(DERIVED) for n in nodes)


def settle(frames: Mapping[str, DataFrame]) -> tuple[dict[str, DataFrame], dict[str, float]]:
    """The inputs with their rows, derived ones written once.

    Renamed copies of one input share its table and its count, which the write itself observes.  Rows of
    plain scans are counted from file footers.
    """
    out, rows, known = {}, {}, []
    for name, df in frames.items():
        same = next((k for k in known if len(k[0].columns) == len(df.columns) and df.sameSemantics(k[0])), None)
        if same is None:
            if is_derived(df):
                seen = Observation()
                made = materialize(df.observe(seen, F.count(F.lit(1)).alias("rows")), "input")
                n = float(seen.get["rows"])
            else:
                made, n = df, float(df.count())
            same = (df, made, n)
            known.append(same)
        out[name], rows[name] = same[1].toDF(*df.columns), same[2]
    return out, rows

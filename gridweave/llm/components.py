"""Connected components over links between 64-bit nodes, without gathering links anywhere."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import discard, map_batches, store

#: So many nodes of a partition are held at a time, some 200 bytes each.
MOST_NODES = 200_000


def _forest(batches: Iterator[pa.RecordBatch], most: int = MOST_NODES) -> Iterator[pa.RecordBatch]:
    """Replace links by links from each node to the smallest one it reaches among up to ``most`` nodes at a time."""
    parent: dict[int, int] = {}

    def top(x: int) -> int:
        root = x
        while (up := parent.setdefault(root, root)) != root:
            root = up
        while (up := parent[x]) != root:
            parent[x], x = root, up
        return root

    def stars() -> pa.RecordBatch:
        nodes = np.fromiter(parent, np.int64, len(parent))
        tops = np.fromiter(map(top, list(parent)), np.int64, len(parent))
        keep = nodes != tops
        parent.clear()
        return pa.RecordBatch.from_arrays([pa.array(nodes[keep]), pa.array(tops[keep])], ["a", "b"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            if (ra := top(a)) != (rb := top(b)):
                parent[max(ra, rb)] = min(ra, rb)
        if len(parent) >= most:
            yield stars()
    yield stars()


def connected_components(links: DataFrame, most_rounds: int = 60, rows: int | None = None) -> DataFrame:
    """node, root (the smallest node reachable) for every node of ``links(a, b)``, two long columns.

    Alternates large-star and small-star rounds on a written table until the links stand still.  A
    star's centre is reduced by a partial aggregate before it is shuffled, and the joins on centres
    are ones that adaptive execution splits when a centre is hot.  No links give an empty result.  ``rows``
    is about how many links there are, if known.  What is superseded is deleted; ``discard`` deletes the result's table.
    """
    now = store(map_batches(links.where("a <> b").select("a", "b").distinct(), _forest, "a long, b long"), "cc", rows)
    mark = None
    for _ in range(most_rounds):
        seen = now.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b")), F.sum(F.xxhash64("b", "a") % 1000003)).first()
        if seen == mark or not seen[0]:
            out = now.select(F.col("a").alias("node"), F.col("b").alias("root")).union(now.select("b", "b").distinct())
            out.stored_at = now.stored_at
            return out
        mark = seen
        both = now.select(F.col("a").alias("u"), F.col("b").alias("v")).union(now.select("b", "a"))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").where("v <> m").select(F.col("v").alias("a"), F.col("m").alias("b")).union(low.select("u", "m"))
        was, now = now, store(small.distinct(), "cc", seen[0])
        discard(was)
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")

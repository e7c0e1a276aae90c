"""Cell numbers as columns: buckets of grid attributes, mixed radix, and the offsets of the missing dimensions."""

from __future__ import annotations

from collections.abc import Mapping, Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

BUCKETS = ("xxhash64", "murmur3", "modulo")


def bucket_of(attribute: str, share: int, kind: str = "xxhash64", column: Column | str | None = None) -> Column:
    """Bucket 0..share-1 of an attribute's value; the name is part of the hash, so equal domains are dealt independently.

    ``modulo`` takes whole numbers as they are, for results that plain SQL is to reproduce.
    """
    c = F.col(column) if isinstance(column, str) else F.col(attribute) if column is None else column
    if kind == "modulo":
        return F.pmod(c.cast("long"), F.lit(share)).cast("int")
    if kind not in BUCKETS:
        raise ValueError(f"bucket must be one of {BUCKETS}")
    hashed = F.xxhash64(F.lit(attribute), c) if kind == "xxhash64" else F.hash(F.lit(attribute), c)
    return F.pmod(hashed, F.lit(share)).cast("int")


def strides(shares: Mapping[str, int]) -> dict[str, int]:
    """Weight of each grid attribute's bucket in the cell number."""
    out, step = {}, 1
    for a, s in shares.items():
        out[a], step = step, step * s
    return out


def base_cell(present: Sequence[str], shares: Mapping[str, int], kind: str = "xxhash64") -> Column:
    """The part of the cell number that a row's own grid attributes fix."""
    step = strides(shares)
    parts = [bucket_of(a, shares[a], kind) * F.lit(step[a]) for a in shares if a in present and shares[a] > 1]
    out = F.lit(0)
    for p in parts:
        out = out + p
    return out.cast("int")


def cell_of(shares: Mapping[str, int], kind: str = "xxhash64") -> Column:
    """The cell of a row that has all grid attributes."""
    return base_cell(list(shares), shares, kind)


def missing_offsets(present: Sequence[str], shares: Mapping[str, int]) -> list[int]:
    """What to add to the base for each copy of a row, over the grid attributes that it lacks."""
    step, out = strides(shares), [0]
    for a, s in shares.items():
        if a not in present:
            out = [o + b * step[a] for o in out for b in range(s)]
    return sorted(out)


def offsets_column(present: Sequence[str], shares: Mapping[str, int], literal_limit: int = 4096) -> Column:
    """The same as an array column: a literal, or sequences by dimension where that would be long."""
    step = strides(shares)
    missing = [a for a in shares if a not in present and shares[a] > 1]
    n = 1
    for a in missing:
        n *= shares[a]
    if n <= literal_limit:
        return F.array(*[F.lit(o) for o in missing_offsets(present, shares)])
    out = F.array(F.lit(0))
    for a in missing:
        along = F.sequence(F.lit(0), F.lit(step[a] * (shares[a] - 1)), F.lit(step[a]))
        out = _sums(out, along)
    return out


def _sums(left: Column, right: Column) -> Column:
    """All sums of an element of each array."""
    return F.flatten(F.transform(left, lambda a: F.transform(right, lambda b: a + b)))


def coordinates(cell: Column | str, shares: Mapping[str, int]) -> Column:
    """A struct of the bucket along each grid attribute."""
    c = F.col(cell) if isinstance(cell, str) else cell
    step = strides(shares)
    return F.struct(*[(F.floor(c / F.lit(step[a])).cast("int") % F.lit(shares[a])).alias(a) for a in shares])


def register_replicate_cells(spark) -> None:
    """SQL table function replicate_cells(base, offsets): one row a copy; plain SQL inside, so it stays in the JVM."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION replicate_cells(base INT, offsets ARRAY<INT>) RETURNS TABLE (cell INT) RETURN SELECT base + o FROM explode(offsets) AS t(o)")

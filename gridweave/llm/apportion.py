"""Targets and block quotas of any number of sources: water-filling and the highest quotients, without a list of sources anywhere.

Both are thresholds.  A source's target is the lesser of its cap and ``level * weight``, where the level comes from
a few sums over the capped ones.  A source's seats are how many of its quotients weight / (2 j + 1) reach the last
quotient that is seated, which is searched for between two bounds, many trial quotients a pass.  The driver sees
sums alone.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from gridweave.llm.common import store

#: Trial thresholds of one pass over the sources.
TRIALS = 32
#: Quotients closer than this share of themselves are ties and go by rank.
TIE = 1e-13


def ranked(totals: DataFrame, column: str = "source") -> DataFrame:
    """``totals`` with ``rank``, 0 and up by ``column``, null last.

    Rows are dealt out by ranges; each partition is numbered from where those before it end, one number of
    each reaching the driver.  ``discard`` deletes the result's table.
    """
    spark, order = totals.sparkSession, F.col(column).asc_nulls_last()
    ranged = totals.repartitionByRange(order).sortWithinPartitions(order)
    stored = store(ranged.withColumn("_at", F.monotonically_increasing_id()), "mix-sources")
    ranged = stored.withColumns({"_part": F.shiftright("_at", 33), "_at": F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))})
    begins, at = [], 0
    for part, n in sorted(tuple(r) for r in ranged.groupBy("_part").count().collect()):
        begins.append((part, at))
        at += n
    begin = spark.createDataFrame(begins, "_part long, _begin long")
    out = ranged.join(F.broadcast(begin), "_part").withColumn("rank", F.col("_begin") + F.col("_at")).drop("_part", "_at", "_begin")
    out.stored_at = stored.stored_at
    return out


def water_fill(sources: DataFrame, total: float) -> tuple[Column, float]:
    """Target of each source of the columns ``weight`` and ``cap``, and the sum of all targets.

    ``total`` is shared by weight; what would exceed a cap is shared again among the others.  The level rises
    from pass to pass and stands still when no further source is capped.
    """
    whole = sources.agg(F.sum("weight")).first()[0] or 0.0
    left, weight, capped = float(total), whole, 0
    while weight > 0:
        full = F.col("cap") * F.lit(weight) <= F.lit(left) * F.col("weight")
        n, caps, weights = sources.where(full).agg(F.count(F.lit(1)), F.sum("cap"), F.sum("weight")).first()
        if n <= capped:
            return F.least(F.col("cap").cast("double"), F.lit(left) * F.col("weight") / F.lit(weight)), float(total)
        left, weight, capped = float(total) - caps, whole - weights, n
    return F.col("cap").cast("double"), float(sources.agg(F.sum("cap")).first()[0] or 0)


def _search(counts: Callable[[list], list[int]], bounds: tuple[tuple, tuple], wanted: int, trials: list) -> tuple[tuple, tuple]:
    """(threshold, count) of the two thresholds between which a falling count passes ``wanted``, or of one that gives it twice."""
    (low, above), (high, below) = bounds
    while True:
        for x, n in ((low, above), (high, below)):
            if n == wanted:
                return (x, n), (x, n)
        if high - low <= TIE * high:
            return (low, above), (high, below)
        trials = [x for x in trials if low < x < high] or [low + (high - low) * i / (TRIALS + 1) for i in range(1, TRIALS + 1)]
        for x, n in zip(trials, counts(trials), strict=True):
            if n >= wanted and x > low:
                low, above = x, n
            elif n < wanted and x < high:
                high, below = x, n
        trials = []


def highest_quotients(sources: DataFrame, seats: int) -> Column:
    """Seats of each source of the columns ``rank``, ``weight`` and ``cap``: the ``seats`` highest quotients weight / (2 j + 1).

    No source gets more than its cap; what ties for the last seats goes by rank.
    """
    live = sources.where("weight > 0 and cap > 0")
    n, caps, most, least, greatest, whole, last = live.agg(F.count(F.lit(1)), F.sum("cap"), F.max("cap"), F.min("weight"), F.max("weight"), F.sum("weight"), F.max("rank")).first()
    if not n or seats <= 0:
        return F.lit(0).cast("long")
    if seats >= caps:
        return F.when(F.col("weight") > 0, F.col("cap")).otherwise(F.lit(0)).cast("long")

    def reach(q: Column) -> Column:
        return F.least(F.col("cap").cast("long"), F.floor((F.col("weight") / q + 1) / 2)).cast("long")

    def counts(trials: list) -> list[int]:
        got = live.select("weight", "cap", F.posexplode(F.array(*[F.lit(q) for q in trials])).alias("i", "q"))
        got = dict(got.groupBy("i").agg(F.sum(reach(F.col("q")))).collect())  # one row a trial
        return [got[i] for i in range(len(trials))]

    guess = whole / (2 * seats)  # where rounding at the common divisor would be exact
    near = sorted({guess, *(guess * (1 + sign * 2.0**-k) for sign in (-1, 1) for k in range(1, TRIALS // 2))})
    (low, above), (high, below) = _search(counts, ((least / (2 * most + 1), caps), (2 * greatest, 0)), seats, near)
    if above == below:
        return reach(F.lit(low))
    spare, tied = seats - below, reach(F.lit(low)) - reach(F.lit(high))

    def given(ranks: list[int]) -> list[int]:
        got = live.select("rank", tied.alias("n"), F.explode(F.array(*[F.lit(r) for r in ranks])).alias("upto")).where("n > 0 and rank <= upto")
        got = dict(got.groupBy("upto").agg(F.sum("n")).collect())
        return [got.get(r, 0) for r in ranks]

    before, first, past = 0, -1, last  # ranks up to ``first`` take ``before`` of the spare seats, fewer than all
    while past - first > 1:
        step = max(1, (past - first) // (TRIALS + 1))
        ranks = list(range(first + step, past, step))[: 2 * TRIALS]
        for r, n in zip(ranks, given(ranks), strict=True):
            if n < spare:
                before, first = n, r
            else:
                past = r
                break
    return reach(F.lit(high)) + F.when(F.col("rank") <= first, tied).when(F.col("rank") == past, F.lit(spare - before)).otherwise(F.lit(0))

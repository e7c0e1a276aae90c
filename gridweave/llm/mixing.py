"""Mixing sources to target weights by Sainte-Lague apportionment of equal-token blocks.

Sources get integer numbers of blocks of equal size by the highest quotients of their targets (apportion); a source's
blocks are dealt to its shards likewise.  Blocks are made so small that the smallest target has enough of
them to be met closely.  Inside a shard, documents lie in a seeded order on a line of tokens; the line is cut into as many cells as runs are
due, and in each a run of up to ``block_words`` is taken at a seeded place.  How many tokens are taken before any place on the line
has a closed form, so the words taken from a document are the difference at its two ends: no block is
ever a row.
"""

from __future__ import annotations

import heapq
from collections.abc import Sequence
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from gridweave.llm.apportion import highest_quotients, ranked, water_fill
from gridweave.llm.common import discard, store

WORD = r"[^\x20\x09-\x0D]+"


@dataclass(frozen=True)
class MixPlan:
    """What the mix aims at: weights by rank of the source, the share of all words, and the repeats allowed."""

    weights: tuple[int, ...] = (3, 1, 2)
    total_share: float = 1.5
    max_epochs: int = 2
    block_words: int = 64
    #: The smallest target has so many blocks at least, unless they would be under a word.
    least_blocks: int = 64
    shard_words: int = 50_000
    max_shards: int = 65_536
    seed: int = 42


def sainte_lague(weights: Sequence[float], seats: int, caps: Sequence[int] | None = None) -> list[int]:
    """Seats by the highest quotients weight / (2 * seats so far + 1); ties go to the earlier entry.

    The bulk comes from rounding at the common divisor, which is itself an apportionment of as many
    seats as it deals; the highest quotients then add, or the lowest take back, the few that differ.
    """
    n, whole = len(weights), float(sum(weights))
    most = list(caps) if caps is not None else [seats] * n
    if seats <= 0 or whole <= 0:
        return [0] * n
    got = [min(most[i], int(weights[i] * seats / whole + 0.5)) for i in range(n)]
    spare = seats - sum(got)
    if spare > 0:
        heap = [(-weights[i] / (2 * got[i] + 1), i) for i in range(n) if got[i] < most[i] and weights[i] > 0]
        heapq.heapify(heap)
        while spare and heap:
            _, i = heapq.heappop(heap)
            got[i] += 1
            spare -= 1
            if got[i] < most[i]:
                heapq.heappush(heap, (-weights[i] / (2 * got[i] + 1), i))
    elif spare < 0:
        heap = [(weights[i] / (2 * got[i] - 1), -i) for i in range(n) if got[i]]
        heapq.heapify(heap)
        while spare:
            _, i = heapq.heappop(heap)
            got[-i] -= 1
            spare += 1
            if got[-i]:
                heapq.heappush(heap, (weights[-i] / (2 * got[-i] - 1), i))
    return got


def block_size(least: float, plan: MixPlan) -> int:
    """Words of a block, the same for all sources: block_words, halved until the least positive target has least_blocks of them."""
    size = plan.block_words
    while size > 1 and size * plan.least_blocks > least:
        size //= 2
    return size


def word_quotas(weights: Sequence[float], words: int, caps: Sequence[int], block: int) -> list[int]:
    """Words for each, in whole blocks by the highest quotients, within the caps."""
    return [block * q for q in sainte_lague(weights, round(words / block), [c // block for c in caps])]


def source_plan(totals: DataFrame, plan: MixPlan) -> tuple[DataFrame, int]:
    """Per source of totals(source, n): source, source_size, target, quota in words, shards; and the size of a block.

    Sources rank by code point, null last.  The driver sees sums over them, however many there are.
    """
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in plan.weights]), (F.col("rank") % len(plan.weights) + 1).cast("int"))
    numbered = ranked(totals)
    sources = numbered.select("source", "n", "rank", weight.alias("weight"), (plan.max_epochs * F.col("n")).alias("cap"))
    target, whole = water_fill(sources, plan.total_share * (sources.agg(F.sum("n")).first()[0] or 0))
    aimed = sources.select("source", "n", "rank", target.alias("weight"), "cap")
    block = block_size(aimed.where("weight > 0").agg(F.min("weight")).first()[0] or 0.0, plan)
    aimed = aimed.withColumn("cap", F.expr(f"cap div {block}"))
    seats = highest_quotients(aimed, round(round(whole) / block))
    shards = F.greatest(F.lit(1), F.least(F.lit(plan.max_shards), F.expr(f"n div {plan.shard_words}"))).cast("int")
    planned = aimed.select("source", F.col("n").alias("source_size"), F.col("weight").alias("target"), (block * seats).alias("quota"), shards.alias("shards"))
    planned = store(planned, "mix-plan")
    discard(numbered)
    return planned, block


def mix_sources(docs: DataFrame, plan: MixPlan | None = None, *, doc_id: str = "doc_id", text: str = "text", source: str = "source") -> DataFrame:
    """One row a document: doc_id, source, size, source_size, target, taken, shard.

    ``taken`` is how many words of the document the mix takes, repeats counted; it never exceeds
    ``max_epochs`` times the size.  Null or empty text has size 0 and is taken 0 times, a null source is a
    source of its own that ranks last, repeated ids stay repeated, an empty table gives an empty result;
    other columns are ignored.  The same input and seed give the same mix.
    """
    plan = plan or MixPlan()
    words = F.size(F.regexp_extract_all(F.coalesce(F.col(text).cast("string"), F.lit("")), F.lit(WORD), F.lit(0)))
    sized = store(docs.select(F.col(doc_id).alias("doc_id"), F.col(source).cast("string").alias("source"), words.cast("long").alias("size")), "mix-sizes")
    totals = sized.groupBy("source").agg(F.sum("size").alias("n"))
    planned, block = source_plan(totals, plan)
    key = F.coalesce(F.concat(F.lit("1"), F.col("source")), F.lit("0"))
    sources = planned.select(key.alias("key"), "source_size", "target", "quota", "shards")
    rows = sized.withColumn("key", key).join(sources, "key")  # broadcast where the written plan is small, else adaptive execution splits a hot source
    rows = rows.withColumn("shard", F.pmod(F.xxhash64(F.lit(plan.seed), "doc_id"), F.col("shards")).cast("int"))
    rows = rows.repartition("key", "shard")  # lest a join by source leave a whole source in one task
    per_shard = rows.groupBy("key", "shard").agg(F.sum("size").alias("shard_size"), F.first("quota").alias("quota"))

    def deal(one: pd.DataFrame) -> pd.DataFrame:
        """Quotas of one source's shards, at most max_shards rows."""
        one = one.sort_values("shard")
        sizes = [int(n) for n in one["shard_size"]]
        got = word_quotas([float(n) for n in sizes], int(one["quota"].iloc[0]), [plan.max_epochs * n for n in sizes], block)
        return pd.DataFrame({"key": one["key"], "shard": one["shard"], "line": sizes, "dealt": got})

    dealt = per_shard.groupBy("key").applyInPandas(deal, "key string, shard int, line long, dealt long")
    line = Window.partitionBy("key", "shard").orderBy(F.xxhash64(F.lit(plan.seed + 1), "doc_id"), "doc_id", "size").rowsBetween(Window.unboundedPreceding, 0)
    placed = rows.withColumn("to", F.sum("size").over(line)).join(dealt, ["key", "shard"])
    return _take(placed, plan)


def _take(placed: DataFrame, plan: MixPlan) -> DataFrame:
    """Words taken from each document, from its place on the line; all in whole numbers.

    A line of L words gives its quota as whole rounds and ``rest`` words.  The lesser of rest and L - rest is
    what is taken from the line, or left out of it, in r runs of at most block_words, one in each of r cells of
    the line: so a run is never longer than its cell.
    """
    x = placed.withColumns({
        "from": F.col("to") - F.col("size"),
        "L": F.greatest("line", F.lit(1)),
        "seeded": F.pmod(F.xxhash64(F.lit(plan.seed + 2), "key", "shard"), F.lit(1025)),
    })
    x = x.withColumns({"full": F.expr("dealt div L"), "rest": F.expr("dealt % L")})
    x = x.withColumn("some", F.expr("least(rest, L - rest)"))
    x = x.withColumn("r", F.expr(f"greatest(1, (some + {plan.block_words - 1}) div {plan.block_words})"))
    for end in ("from", "to"):
        x = x.withColumn("i", F.expr(f"((`{end}` + 1) * r - 1) div L"))
        x = x.withColumns({"start": F.expr("(i * L) div r"), "run": F.expr("((i + 1) * some) div r - (i * some) div r")})
        x = x.withColumn("off", F.expr("((((i + 1) * L) div r - start - run) * seeded) div 1024"))
        drawn = f"(i * some) div r + least(run, greatest(0, `{end}` - start - off))"
        x = x.withColumn(f"t_{end}", F.expr(f"full * `{end}` + if(rest = some, {drawn}, `{end}` - ({drawn}))"))
    return x.select("doc_id", "source", "size", "source_size", "target", (F.col("t_to") - F.col("t_from")).alias("taken"), "shard")

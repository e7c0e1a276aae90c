"""Hubs and authorities: one step as a grid join, as two joins in turn, or with hub sums between; and the iteration."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridweave.operators.cascade import cascade_join
from gridweave.operators.grid import grid_join, plan_grid
from gridweave.operators.iterate import iterate
from gridweave.sources.shared import discard, materialize

STRATEGIES = ("grid", "cascade", "preagg")


def step_frames(scores: DataFrame, links: DataFrame) -> dict[str, DataFrame]:
    """The score of a target, the links into it, and the same sources' links onwards."""
    return {
        "scores": scores.select(F.col("node").alias("p"), "score"),
        "inward": links.select(F.col("source").alias("x"), F.col("target").alias("p")),
        "outward": links.select(F.col("source").alias("x"), F.col("target").alias("y")),
    }


def raw_authorities(scores: DataFrame, links: DataFrame, strategy: str = "preagg", k: int = 16) -> DataFrame:
    """node, score: for each target the sum over its sources of the sums of their targets' scores.

    ``grid`` joins all three in one round and adds up inside the cells before the last shuffle; ``preagg``
    adds up the hub scores between two joins, which the sum's distributivity allows.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    if strategy == "preagg":
        hubs = raw_hubs(scores, links)
        return links.join(hubs.withColumnRenamed("node", "source"), "source").groupBy(F.col("target").alias("node")).agg(F.sum("score").alias("score"))
    frames = step_frames(scores, links)
    joined = grid_join(frames, plan_grid(frames, k).shares, broadcast_full=False) if strategy == "grid" else cascade_join(frames, ["scores", "inward", "outward"])
    return joined.groupBy(F.col("y").alias("node")).agg(F.sum("score").alias("score"))


def raw_hubs(scores: DataFrame, links: DataFrame) -> DataFrame:
    """node, score: for each source the sum of its targets' scores."""
    return links.join(scores.withColumnRenamed("node", "target"), "target").groupBy(F.col("source").alias("node")).agg(F.sum("score").alias("score"))


def normalize(scores: DataFrame) -> DataFrame:
    """Divide by the largest score; the one row of the maximum is what is broadcast."""
    top = scores.agg(F.max("score").alias("top"))
    return scores.crossJoin(F.broadcast(top)).select("node", (F.col("score") / F.col("top")).alias("score"))


def authority_step(scores: DataFrame, links: DataFrame, strategy: str = "preagg", k: int = 16) -> DataFrame:
    """One step: sum and normalise. The sums are written once, so the maximum and the division read the same rows."""
    return normalize(materialize(raw_authorities(scores, links, strategy, k), "authority"))


def hub_scores(authorities: DataFrame, links: DataFrame) -> DataFrame:
    return normalize(materialize(raw_hubs(authorities, links), "hub"))


def initial_scores(links: DataFrame) -> DataFrame:
    return links.select(F.col("target").alias("node")).distinct().withColumn("score", F.lit(1.0))


def hits(links: DataFrame, iterations: int = 20, tolerance: float = 1e-6, strategy: str = "preagg", k: int = 16) -> tuple[DataFrame, DataFrame, int]:
    """Authorities, hubs, and the steps taken until no score moves by more than ``tolerance``.

    The hub sums fold into the authority sums, so a step is one job and two numbers reach the driver.
    """

    def moved(before: DataFrame, after: DataFrame) -> float | None:
        both = after.join(before.withColumnRenamed("score", "was"), "node", "left")
        return both.agg(F.max(F.abs(F.col("score") - F.coalesce("was", F.lit(0.0))))).first()[0]

    def step(scores: DataFrame) -> DataFrame:
        sums.append(materialize(raw_authorities(scores, links, strategy, k), "authority"))
        return normalize(sums[-1])

    sums: list[DataFrame] = []
    done = iterate(initial_scores(links), step, moved, iterations, tolerance, "scores")
    discard(*sums)
    return done.state, hub_scores(done.state, links), done.steps

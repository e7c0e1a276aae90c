"""Iteration of a step over written states, of which only the last is kept."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame

from gridweave.sources.shared import discard, materialize


@dataclass(frozen=True)
class Iterated:
    """The last state, the steps taken, and whether the change fell to the tolerance."""

    state: DataFrame
    steps: int
    settled: bool


def iterate(start: DataFrame, step: Callable[[DataFrame], DataFrame], change: Callable[[DataFrame, DataFrame], float | None], most_steps: int, tolerance: float = 0.0, label: str = "state") -> Iterated:
    """Apply ``step`` until ``change(before, after)`` is at most ``tolerance`` or None, or ``most_steps`` are done.

    Every state is written to the shared folder, so that no lineage grows and lost executors cost a step at
    most; a state is deleted as soon as its successor is written and compared.  One number a step reaches the driver.
    """
    now = materialize(start, label)
    for done in range(1, most_steps + 1):
        after = materialize(step(now), label)
        moved = change(now, after)
        discard(now)
        now = after
        if moved is None or moved <= tolerance:
            return Iterated(now, done, True)
    return Iterated(now, most_steps, False)

"""What a grid join ships: one term a relation, its size times the shares of the grid attributes it lacks."""

from __future__ import annotations

import math
from collections.abc import Mapping, Sequence
from dataclasses import dataclass

import numpy as np

from gridweave.plans.spec import JoinSpec


@dataclass(frozen=True)
class CostExpression:
    """The terms of a join over chosen grid attributes."""

    spec: JoinSpec
    grid: tuple[str, ...]

    def lacking(self, relation: str) -> tuple[str, ...]:
        """Grid attributes along which a relation is replicated."""
        return tuple(a for a in self.grid if a not in self.spec.schemas[relation])

    def replication(self, relation: str, shares: Mapping[str, float]) -> float:
        return math.prod(shares.get(a, 1) for a in self.lacking(relation))

    def terms(self, shares: Mapping[str, float]) -> dict[str, float]:
        return {r: self.spec.size(r) * self.replication(r, shares) for r in self.spec.relations}

    def evaluate(self, shares: Mapping[str, float]) -> float:
        return sum(self.terms(shares).values())

    def attribute_sums(self, shares: Mapping[str, float]) -> dict[str, float]:
        """For each grid attribute the sum of the terms of the relations that lack it; equal at an inner optimum."""
        terms = self.terms(shares)
        return {a: sum(t for r, t in terms.items() if a not in self.spec.schemas[r]) for a in self.grid}

    def incidence(self) -> np.ndarray:
        """Grid attributes by relations, 1 where the relation lacks the attribute."""
        return np.array([[int(a not in self.spec.schemas[r]) for r in self.spec.relations] for a in self.grid], float).reshape(len(self.grid), -1)

    def pretty(self) -> str:
        """The sum in letters, such as ``R*d + S``."""
        return " + ".join("*".join([r, *(f"s({a})" for a in self.lacking(r))]) for r in self.spec.relations)


def cost_expression(spec: JoinSpec, grid: Sequence[str] | None = None) -> CostExpression:
    """Over all attributes where no grid is given."""
    return CostExpression(spec, tuple(spec.attributes if grid is None else grid))


# Costs of whole processes: the input of every step counts, its output doesn't.


def triangle_grid_cost(r: float, k: float) -> float:
    """Equal triangle in one round: rows read by the mappers and received by the reducers."""
    return 3 * r + 3 * r * k ** (1 / 3)


def triangle_cascade_cost(r: float, p: float) -> float:
    """Equal triangle by two joins: each input is read and received once, the intermediate result too."""
    return 6 * r + 2 * r * r * p


def triangle_break_even(r: float, p: float, exact: bool = False) -> float:
    """The k below which the grid ships less; ``exact`` counts mapper and reducer inputs of both plans."""
    fan_out = r * p
    return ((2 * fan_out + 3) / 3) ** 3 if exact else fan_out**3


def score_step_costs(scores: float, links: float, k: float) -> tuple[float, float]:
    """Reducer input of one hub-and-authority step: as a grid of k cells, and as two joins in turn.

    The cascade joins scores with links, whose result has a row a link, and that with the links again.
    """
    grid = k * scores + 2 * links if scores and k <= links / scores else score_step_stationary(scores, links, k)
    return grid, scores + 3 * links


def score_step_stationary(scores: float, links: float, k: float) -> float:
    """The grid's reducer input where its two replicated terms are equal, before any share is set to 1.

    Up to links / scores cells the scores' own share is then below 1: a bound below what whole cells receive.
    """
    return 2 * math.sqrt(k * scores * links) + links


def score_step_break_even(scores: float, links: float) -> float:
    """The k up to which the grid ships no more than the cascade; NaN where there is nothing to join."""
    return 1 + links / scores if scores else math.nan

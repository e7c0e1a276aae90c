"""From real shares to whole ones: with the product exactly k, near k, or by plain rounding."""

from __future__ import annotations

import itertools
import math
from collections.abc import Iterator, Mapping

from gridweave.plans.cost import CostExpression


def _factorings(k: int, n: int) -> Iterator[tuple[int, ...]]:
    """Ordered ways to write k as a product of n whole numbers."""
    if n == 0:
        if k == 1:
            yield ()
        return
    if n == 1:
        yield (k,)
        return
    small = [d for d in range(1, math.isqrt(k) + 1) if k % d == 0]
    for d in sorted({*small, *(k // d for d in small)}):
        for rest in _factorings(k // d, n - 1):
            yield (d, *rest)


def round_exact(cost: CostExpression, k: int) -> dict[str, int]:
    """The cheapest whole shares whose product is exactly k."""
    if not cost.grid:
        return {}
    best = min(_factorings(k, len(cost.grid)), key=lambda s: (cost.evaluate(dict(zip(cost.grid, s, strict=True))), s))
    return dict(zip(cost.grid, best, strict=True))


def round_near(cost: CostExpression, shares: Mapping[str, float], k: float, tolerance: float = 0.25) -> dict[str, int]:
    """Whole shares near the real ones whose product is within ``tolerance`` of k.

    Candidates are compared by cost over the cost that the real optimum scaled to their product would
    have, so that a smaller product is no advantage in itself; ties go to the product nearer to k.
    """
    if not cost.grid:
        return {}
    for width in (1, 2, 4, 8):
        choices = [sorted({v for v in range(math.floor(shares[a]) - width + 1, math.ceil(shares[a]) + width) if v >= 1}) for a in cost.grid]
        found = []
        for s in itertools.product(*choices):
            product = math.prod(s)
            if abs(product - k) <= tolerance * k:
                stretch = (product / k) ** (1 / len(cost.grid))
                ideal = cost.evaluate({a: max(1.0, shares[a] * stretch) for a in cost.grid})
                found.append((round(cost.evaluate(dict(zip(cost.grid, s, strict=True))) / ideal, 12), abs(product - k), s))
        if found:
            return dict(zip(cost.grid, min(found)[2], strict=True))
    return round_exact(cost, max(1, round(k)))


def round_nearest(shares: Mapping[str, float]) -> dict[str, int]:
    """Each share to the nearest whole number; nothing is promised of the product or the cost."""
    return {a: max(1, round(s)) for a, s in shares.items()}
